"""Local compression against zlib over regions packed by hand."""

import random
import zlib

from stowage.operators import compress


def test_regions_and_alone(spark):
    rng = random.Random(5)
    words = [rng.randbytes(6) for _ in range(40)]
    rows = [(d, i, b"".join(rng.choices(words, k=rng.randint(0, 60)))) for d in ("a", "b") for i in range(150)]
    df = spark.createDataFrame([(d, i, bytearray(c), len(c)) for d, i, c in rows], "dataset string, at long, content binary, size long").repartition(5)
    found = {r["dataset"]: r for r in compress.local(df, region=2000).collect()}
    alone = {r["dataset"]: r for r in compress.isolated(df).collect()}
    for d in ("a", "b"):
        regions, at = {}, 0
        for _, _, c in (r for r in rows if r[0] == d):
            regions[at // 2000] = regions.get(at // 2000, b"") + c
            at += len(c)
        small = sum(len(zlib.compress(x, 6)) for x in regions.values())
        assert (found[d]["regions"], found[d]["raw_bytes"], found[d]["compressed_bytes"]) == (len(regions), at, small)
        assert alone[d]["compressed_bytes"] == sum(len(zlib.compress(c, 6)) for x, _, c in rows if x == d) > small

"""Merging, chunking and caches against plain references."""

import random

import numpy as np
import pytest
from brute import lru, merge
from pyspark.sql import functions as F

from stowage.operators import cache, chunking, mchunk, traces


def recipe(spark, files):
    rows = [("d", f, p, s, fp) for f, chunks in files.items() for p, (s, fp) in enumerate(chunks)]
    return spark.createDataFrame(rows, "dataset string, file_id long, pos long, size int, fp string")


def cuts(df):
    out = {}
    for r in df.orderBy("file_id", "start").collect():
        out.setdefault(r["file_id"], []).append((r["start"], r["end"]))
    return out


@pytest.mark.parametrize("segment", [1 << 26, 20, 50])
def test_merge_equals_sequential(spark, segment):
    rng = random.Random(5)
    files = {f: [(rng.randint(1, 9), rng.choice("0123456789abcdef")) for _ in range(rng.randint(1, 60))] for f in range(6)}
    files[6] = [(3, "a")] * 40  # a constant run
    files[7] = [(2, "b"), (30, "c"), (1, "d")]  # a chunk over the maximum
    got = cuts(mchunk.merge(recipe(spark, files), 12, segment=segment))
    assert got == {f: merge(c, 6, 18) for f, c in files.items()}


@pytest.mark.parametrize("with_offset", [False, True])
def test_merge_over_many_segments(spark, monkeypatch, with_offset):
    """Long files, chunks of several segments, and position blocks of a few rows: the same units; no window holds a file."""
    monkeypatch.setattr(mchunk, "POSITIONS", 7)
    rng = random.Random(9)
    files = {f: [(rng.choice([1, 2, 3, 5, 9, 60, 130]) if rng.random() < 0.1 else rng.randint(1, 4), rng.choice("0123456789abcdef")) for _ in range(400)] for f in range(3)}
    df = recipe(spark, files)
    if with_offset:
        ends = {f: np.cumsum([0] + [s for s, _ in c]) for f, c in files.items()}
        rows = [(f, p, int(e)) for f, at in ends.items() for p, e in enumerate(at[:-1])]
        df = df.join(spark.createDataFrame(rows, "file_id long, pos long, offset long"), ["file_id", "pos"])
    found = mchunk.merge(df, 12, segment=40)
    assert cuts(found) == {f: merge(c, 6, 18) for f, c in files.items()}
    plan = mchunk.next_pointer(df, 12, segment=40)._jdf.queryExecution().optimizedPlan().toString()
    per_file = [x for x in plan.split("\n") if "windowspecdefinition(dataset" in x and "_b#" not in x.split("windowspecdefinition")[1] and "seg#" not in x]
    assert not per_file


def test_adaptive_covers_each_byte(spark):
    rng = random.Random(4)
    files = {f: [(rng.randint(1, 4), rng.choice("abcdef")) for _ in range(120)] for f in range(3)}
    files[3] = files[0][:60] + [(2, "z")] * 30 + files[0][60:]
    base = recipe(spark, files)
    number = lambda rows: rows.withColumn("seq", F.col("file_id") * 1_000_000 + F.col("start"))
    large, small = number(mchunk.merge(base, 24)), number(mchunk.merge(base, 6))
    for bucket in (16, 1 << 20):
        rows = mchunk.adaptive(base, small, large, bucket).orderBy("file_id", "start").collect()
        for f, chunks in files.items():
            mine = [(r["start"], r["end"]) for r in rows if r["file_id"] == f]
            assert mine[0][0] == 0 and mine[-1][1] == sum(s for s, _ in chunks) and all(a[1] == b[0] for a, b in zip(mine, mine[1:]))


def test_micro_cases(spark):
    files = {0: [(1, fp) for fp in "39172854"]}
    assert cuts(mchunk.merge(recipe(spark, files), 4))[0][0] == (0, 2)
    assert cuts(mchunk.merge(recipe(spark, files), 4, candidates="exclusive"))[0][0] == (0, 6)
    assert cuts(mchunk.merge(recipe(spark, {0: [(1, "x")] * 4}), 4))[0][0] == (0, 2)


def test_distances(spark):
    rng = np.random.default_rng(1)
    rows, want = [], []
    for stream in range(3):
        units = rng.integers(0, 12, 80).tolist()
        rows += [(stream, i + 1, u) for i, u in enumerate(units)]
        want.append(units)
    df = spark.createDataFrame(rows, "stream long, pos long, unit long")
    for found in (cache.reuse_distance(df), cache.reuse_distance_grid(df, 16)):
        got = {(r["stream"], r["pos"]): r["distance"] for r in found.collect()}
        for capacity in (1, 2, 5, 20):
            for stream, units in enumerate(want):
                hits = [got[stream, i + 1] is not None and got[stream, i + 1] < capacity for i in range(len(units))]
                assert hits == lru(units, capacity)


def test_replay_agrees(spark):
    df = spark.createDataFrame([(0, i + 1, u) for i, u in enumerate("abcabc")], "stream long, pos long, unit string")
    hits = lambda c, p="lru": sum(r["hit"] for r in cache.replay(df, c, p).collect())
    assert (hits(2), hits(3), hits(2, "opt"), hits(0, "infinite")) == (0, 3, 2, 3)


def policies(units, capacity, policy):
    """Hits by the definition of each policy."""
    held, hits = [], 0
    for i, u in enumerate(units):
        if u in held:
            hits += 1
            if policy == "lru":
                held.remove(u)
                held.append(u)
            continue
        held.append(u)
        if len(held) > capacity:
            later = lambda x: units.index(x, i + 1) if x in units[i + 1 :] else len(units)  # noqa: B023, E731
            held.remove(max(held, key=later) if policy == "opt" else held[0])
    return hits


@pytest.mark.parametrize("policy", ["lru", "fifo", "opt"])
def test_replay_policies(spark, policy):
    rng = random.Random(6)
    streams = [[rng.choice("abcdefgh") for _ in range(60)] for _ in range(5)]
    df = spark.createDataFrame([(i, p + 1, u) for i, us in enumerate(streams) for p, u in enumerate(us)], "stream long, pos long, unit string")
    got = {r["stream"]: r["n"] for r in cache.replay(df, 4, policy).groupBy("stream").agg(F.sum(F.col("hit").cast("long")).alias("n")).collect()}
    want = [policies(us, 4, policy) for us in streams]
    # Farthest-next-use ties between units never used again change no hit.
    assert [got[i] for i in range(5)] == want


def test_distances_of_split_batches(spark):
    """Streams that go on over Arrow batches, and the choice of the grid, give the same curve."""
    rng = random.Random(3)
    rows = [(s, i, f"u{rng.randrange(30)}", 1, False, i // 100) for s in range(4) for i in range(700 if s == 1 else 90)]
    trace = spark.createDataFrame(rows, "dataset long, seq long, fp string, size int, first_ref boolean, interval int")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = sorted(map(str, cache.read_lru(trace, [1, 4, 16]).collect()))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "64")
    try:
        assert sorted(map(str, cache.read_lru(trace, [1, 4, 16]).collect())) == want
        grid = cache.curve(cache.distances(trace, "fp", block=128), [1, 4, 16], "read")
        assert sorted(map(str, grid.collect())) == want
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    for s in range(4):
        units = [u for x, _, u, *_ in rows if x == s]
        last = [i for x, i, *_, k in rows if x == s and k == max(r[5] for r in rows if r[0] == s)]
        hits = lru(units, 4)
        assert any(f"stream={s}, " in r and "cache_units=4, " in r and f"hits={sum(hits[i] for i in last)}, " in r for r in want)


def test_sampled_index(spark):
    """Against a plain walk over the trace."""
    rng = random.Random(8)
    seen, rows = set(), []
    for i in range(400):
        fp = f"f{rng.randrange(80)}"
        rows.append(("d", i, fp, int(fp[1:]) // 8, fp not in seen))
        seen.add(fp)
    trace = spark.createDataFrame(rows, "dataset string, seq long, fp string, container_id int, first_ref boolean")
    hooks = {r["fp"] for r in trace.select("fp").distinct().where(cache.one_in(F.col("fp"), 4)).collect()}
    held, hits = [], 0
    for _, _, fp, unit, first in rows:
        if not first and unit in held:
            hits += 1
        elif not first and fp not in hooks:
            continue
        held = [u for u in held if u != unit] + [unit]
        held = held[-3:]
    assert [(r["refs"], r["hits"]) for r in cache.sampled_index(trace, 3, 4).collect()] == [(400, hits)]


def test_hot_chunks_keep_all_references(spark):
    """A chunk with half of all references, and one with a few: flags and locations as by definition."""
    rng = random.Random(1)
    rows = [(i, "hot" if rng.random() < 0.5 else f"c{rng.randrange(40)}", i // 7, i // 3) for i in range(2000)]
    trace = spark.createDataFrame(rows, "seq long, fp string, container_id int, region_id int")
    first = {}
    for i, fp, *where in rows:
        first.setdefault(fp, (i, *where))
    assert sorted((r["seq"], r["first_ref"]) for r in traces.mark_first(trace).collect()) == [(i, first[fp][0] == i) for i, fp, *_ in rows]
    assert sorted((r["seq"], r["container_id"], r["region_id"]) for r in traces.first_location(trace).collect()) == [(i, *first[fp][1:]) for i, fp, *_ in rows]


def test_chunker(spark):
    data = random.Random(2).randbytes(20_000)
    ends = chunking.cuts(data, 256)
    sizes = np.diff([0, *ends])
    assert ends[-1] == len(data) and sizes.max() <= 384 and sizes[:-1].min() >= 128
    pieces = lambda d: {d[a:b] for e in [chunking.cuts(d, 256)] for a, b in zip([0, *e], e)}
    moved = pieces(data) & pieces(b"x" + data)
    assert len(moved) > 0.8 * len(ends)  # an insertion moves few cuts
    assert chunking.cuts(b"", 256) == []


def test_content_chunks_cover_files(spark):
    df = spark.createDataFrame([("d", 1, "é" * 3000), ("d", 2, None), ("d", 3, "")], "dataset string, file_id long, content string")
    rows = chunking.content_defined(df, "content", 512, sub_avg=64)
    sums = rows.groupBy("file_id").agg(F.sum("size").alias("s")).collect()
    assert [(r["file_id"], r["s"]) for r in sums] == [(1, 6000)]
    assert rows.where(F.aggregate("subs", F.lit(0), lambda a, x: a + x["size"]) != F.col("size")).count() == 0

"""What the third round's findings asked for."""

import os

import pytest

from stowage.plans import durable, registry
from tests.test_round2 import DIR, LARGER

pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")
BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def test_parts_are_merged_as_wholes(spark):
    """Files that alternate, sub-chunks or none, equal, missing and empty chunks, batches of any size: what merging one size after the other finds."""
    import random

    from stowage.operators import accuracy, dedup, mchunk

    draw, rows = random.Random(5), []
    size = {"a": 1, "b": 2, "c": 3, "d": 5, "e": 9, "z": 0, None: 2}
    for dataset in ("x", "y", None, "w"):
        at, pos = {f: 0 for f in range(4)}, {f: 0 for f in range(4)}
        for _ in range(120):
            f = draw.choice(range(3)) if dataset != "y" else 3
            for _ in range(draw.choice([1, 1, 9])):
                subs = draw.choices([*"abcde"] if f else [*size], k=draw.choice([1, 2, 5]))
                n = sum(size[s] for s in subs)
                rows.append((dataset, f, pos[f], at[f], n, "".join(s or "-" for s in subs), [(s, size[s]) for s in subs]))
                at[f], pos[f] = at[f] + n, pos[f] + 1
    recipe = spark.createDataFrame(rows, "dataset string, file_id long, pos long, offset long, size int, fp string, subs array<struct<fp:string,size:int>>").coalesce(1)
    subs = recipe.selectExpr("dataset", "file_id", "pos as up", "posexplode(subs) as (sub, s)").selectExpr("dataset", "file_id", "up * 100 + sub as pos", "s.size as size", "s.fp as fp")
    targets = [4, 8, 16, 24, 32, 64, 200]
    merger = mchunk.parts_merger(targets, 4, 24)
    own = ("refs", "uniques", "logical_bytes", "unique_bytes", "ratio", "net")
    want = {}
    for t in targets:
        base = subs if mchunk.plan_unit(t, 4, 24) == "sub" else recipe.drop("subs", "offset")
        units = base.where("fp is not null") if t in (4, 24) else mchunk.merge(base, t)
        want |= {(r["dataset"], t): tuple(r[c] for c in own) for r in dedup.net_measured(units, by=("dataset",)).where("dataset is not null").collect()}
    assert len(want) == 3 * len(targets)
    for batch in ("10000", "7", "1"):
        spark.conf.set(BATCH, batch)
        try:
            found = {(r["dataset"], r["target_bytes"]): tuple(r[c] for c in own) for r in dedup.net_of_sizes(recipe.mapInArrow(*merger), targets, copies=True).collect()}
        finally:
            spark.conf.unset(BATCH)
        # Native chunks count the bytes of sub-chunks without fingerprint too, so logical bytes differ by level here.
        pick = lambda rows, of: {k: [v[own.index(c)] for c in of] for k, v in rows.items() if k[0] is not None}
        assert pick(found, ("refs", "uniques", "unique_bytes")) == pick(want, ("refs", "uniques", "unique_bytes"))
    clean = recipe.where("file_id > 0 and dataset is not null")
    old = accuracy.unit_sweep(clean.drop("subs"), subs.where("file_id > 0 and dataset is not null"), targets, 4, 24)
    assert sorted(map(str, accuracy.sweep_of(clean.mapInArrow(*merger), targets).collect())) == sorted(map(str, old.collect()))


@pytest.mark.parametrize("key", ["m40_reconstruction", "w14_reconstruction", "w15_unit_sweep"])
def test_units_of_series_are_cut_in_one_pass(spark, key):
    """Neither chunks nor sub-chunks of the series are written or shuffled before they are merged."""
    before = len(durable._WRITTEN)
    plan = registry.queries()[key](spark, LARGER)._jdf.queryExecution().executedPlan().toString()
    assert len(durable._WRITTEN) == before
    shuffled = [x for x in plan.splitlines() if "Exchange hashpartitioning" in x]
    assert shuffled and not any("seg#" in x or "unit#" in x for x in shuffled) and "Window [max(" not in plan
    assert plan.count("MapInArrow") <= 3


def test_counts_are_compared_with_the_truth(spark, monkeypatch):
    """Estimates are those of the sketch itself, and a sketch that misses chunks or has too much is found out."""
    from pyspark.sql import functions as F
    from stowage.operators import accuracy

    names = ["", "a", "abc", "abcd", "abcde", "\u00e9\u4e2d"] + [f"{i * 7919:x}" for i in range(300)]
    rows = spark.createDataFrame([(x,) for i, x in enumerate(names) for _ in range(1 + i % 5)], "fp string")
    sketch = rows.agg(F.count_min_sketch("fp", F.lit(0.05), F.lit(0.9), F.lit(7)).alias("s"), F.count("*").alias("refs"))
    jvm = spark.sparkContext._jvm
    own = jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(jvm.java.io.ByteArrayInputStream(sketch.first()["s"]))
    found = accuracy.sketched(rows.groupBy("fp").agg(F.count("*").alias("n")), sketch, "fp", 0.05, 0.9).collect()
    assert {r["fp"]: r["estimate"] for r in found} == {x: own.estimateCount(x) for x in names} and any(r["estimate"] > r["n"] for r in found)
    assert all(r["refs"] == rows.count() for r in found)

    run = lambda: registry.queries()["o_a04_approximate"](spark, DIR).first()
    assert tuple(run()) == (True, True, True)
    make = F.count_min_sketch
    few = lambda c, *how: make(F.when(F.substring(c, 1, 1) != "0", F.col(c)), *how)
    alike = lambda c, *how: make(F.concat(F.substring(c, 1, 0), F.lit("x")), *how)
    for wrong in (few, alike):
        monkeypatch.setattr(F, "count_min_sketch", wrong)
        assert run()["counts_near"] is False


def test_weeks_hold_the_lines_of_all_suppliers(spark, tmp_path):
    """No supplier's lines are left out, neither by the query nor by its SQL; both sides read one shuffle of the chunks."""
    from tests.test_oracles import TABLES
    from tests.test_round2 import plain, same, views

    c = views(LARGER)
    for t in TABLES:
        c.execute(f"copy (from {t} {'where l_suppkey % 10 <> 0' if t == 'lineitem' else ''}) to '{tmp_path}/{t}.parquet'")
    pairs = "select distinct l_partkey as p, date_diff('day', date '1995-01-02', o_orderdate::date) // 7 as w from lineitem join orders on l_orderkey = o_orderkey join part on p_partkey = l_partkey"
    for at in (str(tmp_path), LARGER):
        want = views(at).execute(f"with x as ({pairs}) select count(*) as again, a.w as week from x a join x b on a.p = b.p and b.w = a.w + 1 group by 2").fetchall()
        assert len(want) > 100 and same(spark, "o_j08_self_join", at) == plain(want)
    df = registry.queries()["o_j08_self_join"](spark, LARGER)
    df.collect()
    assert "ReusedExchange" in df._jdf.queryExecution().executedPlan().toString()

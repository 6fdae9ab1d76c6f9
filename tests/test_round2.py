"""What the second round's findings asked for."""

import os

import duckdb
import pytest

from stowage.plans import registry
from tests.test_oracles import TABLES, plain

DIR, LARGER = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")


def views(at):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{at}/{t}.parquet')")
    return c


def same(spark, key, at):
    df = registry.queries()[key](spark, at)
    names = sorted(df.columns)
    found = plain([tuple(r[n] for n in names) for r in df.collect()])
    assert found == plain(views(at).execute(f"select {', '.join(chr(34) + n + chr(34) for n in names)} from ({registry.oracle_sql()[key]})").fetchall())
    return found


@pytest.mark.parametrize("key", ["m32_net_outside", "m33_net_closed_form", "m34_breakeven", "m54_sweep_sizes", "o_j04_theta_join", "o_s01_rate", "o_x01_sql_functions", "o_x03_sweep_sizes"])
def test_results_come_from_the_tables(spark, key):
    small, large = same(spark, key, DIR), same(spark, key, LARGER)
    assert small and large and (small != large or key == "o_j04_theta_join" and len(small) > 1000)


def test_weeks_before_the_first_monday(spark, tmp_path):
    """Week numbers are cut towards zero, as in SQL."""
    c = views(DIR)
    for t in TABLES:
        rows = "select * replace (o_orderdate - interval 1900 day as o_orderdate) from orders" if t == "orders" else f"from {t}"
        c.execute(f"copy ({rows}) to '{tmp_path}/{t}.parquet'")
    same(spark, "o_j08_self_join", tmp_path)


def test_sketches_are_not_kept_per_chunk(spark):
    """No plan holds a count-min sketch beside a distinct count."""
    plan = registry.queries()["o_a04_approximate"](spark, DIR)._jdf.queryExecution().optimizedPlan().toString()
    line = next(x for x in plan.splitlines() if "count_min_sketch" in x or "countminsketchagg" in x.lower())
    assert "count(distinct" not in line.lower()
    same(spark, "o_a04_approximate", DIR)


def test_files_in_parts_are_cut_as_wholes(spark, monkeypatch):
    """Chunks run over the edges of parts; no task needs a file in one cell."""
    import random

    from pyspark.sql import functions as F
    from stowage.operators import accuracy, backups, chunking

    draw = random.Random(1)
    texts = [("ab"[i % 2], i, "".join(draw.choices("abcdef \n", k=draw.choice([0, 1, 40, 3000])))) for i in range(60)] + [("c", 1, None), ("a", 7, "x" * 5000)]
    members = spark.createDataFrame(texts, "dataset string, member long, text string")
    whole, parts = backups.series(members, 4), backups.parts(members, 4).drop("member")
    recipe = lambda files, **how: sorted(map(tuple, chunking.content_defined(files.drop("mtime"), "content", **how).select("dataset", "file_id", "pos", "offset", "size", "fp", "subs").collect()))
    assert "collect_list" not in parts._jdf.queryExecution().optimizedPlan().toString()
    for held in (chunking.HELD, 1):
        monkeypatch.setattr(chunking, "HELD", held)
        for how in ({"avg": 512, "sub_avg": 64}, {"avg": 300, "sub_avg": 20}, {"avg": 40}):
            assert recipe(parts, group="dataset", **how) == recipe(whole, **how)
        assert sorted(accuracy.truth(parts, [64, 256], "dataset").collect()) == sorted(accuracy.truth(whole, [64, 256]).collect())
    for r in whole.collect():
        assert chunking.cuts(bytes(r["content"]), 512)[-1:] == [x["end"] for x in chunking.content_defined(whole.where((F.col("dataset") == r["dataset"]) & (F.col("file_id") == r["file_id"])), "content", 512).selectExpr("max(offset + size) as end").collect() if x["end"]]


def test_sampled_index_streams_its_rows(spark):
    """A stream goes on over batches; several streams in one task stay apart."""
    from stowage.operators import cache

    rows = [("ab"[i % 2], i, f"f{i * 7 % 50}", i * 7 % 50 // 5, i < 50) for i in range(600)]
    df = spark.createDataFrame(rows, "dataset string, seq long, fp string, container_id long, first_ref boolean")
    want = {tuple(r) for r in cache.sampled_index(df, 2, 4).collect()}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        out = cache.sampled_index(df.repartition(5), 2, 4)
        assert {tuple(r) for r in out.collect()} == want and len(want) == 2 and all(r[1] == 300 and 0 < r[3] < r[2] for r in want)
        assert "FlatMapGroups" not in out._jdf.queryExecution().optimizedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_merging_scans_no_file_per_row(spark):
    """A frame to the end of the file costs the square of its chunks."""
    from stowage.operators import mchunk

    rows = spark.range(50).selectExpr("'a' as dataset", "1L as file_id", "id as pos", "id * 100 as offset", "100 as size", "sha1(string(id)) as fp")
    plan = mchunk.next_pointer(rows, 400)._jdf.queryExecution().optimizedPlan().toString().lower()
    assert "window" in plan and "unboundedfollowing" not in plan
    assert sum(r["size"] for r in mchunk.merge(rows, 400).collect()) == 5000


def test_sizes_from_one_pass_equal_one_after_the_other(spark):
    """Empty chunks, chunks without fingerprint, equal fingerprints and files of many batches; several datasets in a task."""
    import random

    from stowage.operators import accuracy, dedup, mchunk

    draw, size = random.Random(3), {"w": 0, "z": 0, "a": 1, "b": 2, "c": 3, "d": 5, "e": 40, None: 2}
    texts = {(d, f): draw.choices([*"abcde"] if f % 3 else [*size], k=draw.choice([1, 4, 7, 90])) for d in "xy" for f in range(12)}
    texts |= {("x", 90): "zw", ("x", 91): "zcw", ("y", 92): "b" * 300, ("y", 93): ["e", None, "e"], ("y", 94): "azw", ("y", 95): "awz", ("y", 96): [None]}
    rows = spark.createDataFrame([(d, f, p, size[fp], fp) for (d, f), text in texts.items() for p, fp in enumerate(text)], "dataset string, file_id long, pos long, size int, fp string")
    targets = [2, 4, 8, 16, 32, 64, 128]
    own = ("refs", "uniques", "logical_bytes", "unique_bytes", "ratio", "overhead_bytes", "net")
    want = {(r["dataset"], t): tuple(r[c] for c in own) for t in targets for r in dedup.net_measured(mchunk.merge(rows, t), by=("dataset",)).collect()}
    for batch in ("10000", "7", "1"):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
        try:
            found = dedup.net_of_sizes(mchunk.merge_sizes(rows, targets), targets).collect()
        finally:
            spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
        assert {(r["dataset"], r["target_bytes"]): tuple(r[c] for c in own) for r in found} == want
    whole = rows.where("fp is not null")
    assert sorted(accuracy.native_sweep(whole, targets, 8).collect()) == sorted(accuracy.unit_sweep(whole, whole, targets, 8, 8).collect())


def test_all_units_shuffle_the_order_lines_once(spark, tmp_path):
    """A sweep over the order lines neither repeats its shuffles per size nor writes a copy; lines that tie in number are in their SQL's order."""
    from stowage.plans import durable

    before = len(durable._WRITTEN)
    plan = registry.queries()["m39_all_units"](spark, LARGER)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("lineitem.parquet") == 1 and plan.count("Exchange hashpartitioning") <= 6 and len(durable._WRITTEN) == before
    c = views(DIR)
    for t in TABLES:
        rows = "select * replace (1 as l_linenumber, l_orderkey // 50 as l_orderkey) from lineitem" if t == "lineitem" else f"from {t}"
        c.execute(f"copy ({rows}) to '{tmp_path}/{t}.parquet'")
    same(spark, "m39_unit_sweep", tmp_path)
    one = registry.queries()["m39_unit_sweep"](spark, str(tmp_path)).first()
    assert [(r["raw"], r["net"]) for r in registry.queries()["m39_all_units"](spark, str(tmp_path)).collect() if r["target_bytes"] == 32768] == [(one["ratio"], one["net"])]

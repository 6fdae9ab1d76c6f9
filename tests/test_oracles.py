"""Registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

from stowage.plans import registry

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
KEYS = ["m05_concat", "m13_summary", "m19_churn", "m24_dedup_distribution", "m33_net_inside", "m38_mchunk", "m41_pristine_cut", "m45_write_locality", "w20_region_rollup", "b05_outside_measured", "o_x01_sql_functions", "o_x03_chunk_text", "o_s02_csv",
        "m08_by_dedup", "m35_compare_units", "m38a_exclusive", "m38a_closest", "m43_after_gc", "m50_sampled", "b06_chunk_lru", "b10_fragmented", "b11_sampled_vs_all", "w12_datasets", "w06_series_churn", "w21_planted",
        "o_s01_trace_files", "o_st02_sessions", "o_st06_late_rows", "o_x04_cogroup", "o_w03_frames", "o_a05_moments"]
pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{DIR}/{t}.parquet')")
    return c


def plain(rows):
    return sorted(str([round(float(x), 5) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x) for x in r]) for r in rows)


@pytest.mark.parametrize("key", KEYS)
def test_query(spark, con, key):
    df = registry.queries()[key](spark, DIR)
    names = sorted(df.columns)
    want = con.execute(f"select {', '.join(chr(34) + n + chr(34) for n in names)} from ({registry.oracle_sql()[key]})").fetchall()
    assert plain([tuple(r[n] for n in names) for r in df.collect()]) == plain(want)


def test_written_tables_can_be_cleared(spark):
    from stowage.plans import durable

    durable.clear(spark)
    kept = durable.written(spark.range(5), "test")
    assert kept.count() == 5 and durable.clear(spark) == 1 and durable.clear(spark) == 0


def test_quantiles_by_windows_and_by_ranges(spark, monkeypatch):
    """Both ways to sum, negative values, zero weights and empty groups."""
    from stowage.operators import distributions

    rows = [(g, (i * 37) % 101 - 20 + i / 7, i % 5) for g in "ab" for i in range(200)] + [("c", 1.0, 0)]
    df = spark.createDataFrame(rows, "g string, v double, w int")
    want = {}
    for g in "ab":
        mine = sorted((v, w) for x, v, w in rows if x == g and w)
        total, run = sum(w for _, w in mine), 0
        for v, w in mine:
            run += w
            if run >= total * 0.3:
                want[g] = v
                break
    for limit in (1 << 60, 0):
        monkeypatch.setattr(distributions, "WINDOW_ROWS", limit)
        assert {r["g"]: r["value"] for r in distributions.weighted_quantile(df, "v", "w", 0.3, ("g",)).collect()} == want
        one = distributions.weighted_quantile(df.where("g = 'a'"), "v", "w", 0.3).collect()
        assert [r["value"] for r in one] == [want["a"]]


def test_no_wide_window_or_product(spark):
    plan = registry.queries()["m27_dedup_ratio"](spark, DIR)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "ReadSchema" in plan


def test_sweeps_are_whole(spark):
    run = lambda key: registry.queries()[key](spark, DIR).collect()
    units = lambda first: [first << i for i in range(11)]
    one, sweep = run("m39_unit_sweep")[0], run("m39_all_units")
    assert sorted(r["target_bytes"] for r in sweep) == units(1024)
    assert [(r["raw"], r["net"]) for r in sweep if r["target_bytes"] == 32768] == [(one["ratio"], one["net"])]
    by = {}
    for r in run("w15_unit_sweep"):
        by.setdefault(r["dataset"], []).append(r["target_bytes"])
    assert len(by) > 4 and all(sorted(u) == units(1024 if k == "database" else 128) for k, u in by.items())


def test_edits_and_groupings_are_whole(spark):
    run = lambda key: registry.queries()[key](spark, DIR).collect()
    edits = run("w22_edit_spacing")
    assert {r["edit_pct"] for r in edits} == {0, 5, 10, 40, 100}
    found = run("w10_all_groupings")
    strip = lambda r: tuple(v for k, v in sorted(r.asDict().items()) if k != "grouping")
    assert {r["grouping"] for r in found} == {"customer", "supplier", "series", "generation"}
    assert sorted(strip(r) for r in found if r["grouping"] == "customer") == sorted(strip(r) for r in run("w10_dedup_dist"))

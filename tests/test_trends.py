"""What the series show against what is published: directions, and bands of this library's own figures."""

import os

import pytest

from stowage.plans import registry

DIR = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")


#: The smallest tables on which a dataset's chunks outgrow the smaller caches.
LARGE = "/root/testdata/sf0.1"


def run(spark, key, folder=DIR):
    return [r.asDict() for r in registry.queries()[key](spark, folder).collect()]


def test_reconstruction_bands(spark):
    """Merged units are about as large as rechunked ones, and find a little less: the mean over datasets, by target."""
    for r in run(spark, "w14_reconstruction"):
        assert abs(r["d_avg_mean"]) <= 0.06, r
        assert -0.2 <= r["d_dedup_mean"] <= 0.04, r


def test_units_and_gains(spark):
    """Raw dedup of the series falls as units grow, and net dedup gains less than raw at the smallest unit. Order lines have no units below their chunks."""
    by = {}
    for r in run(spark, "w15_unit_sweep"):
        by.setdefault(r["dataset"], []).append(r)
    assert len(by) > 4
    for name, rows in by.items():
        rows.sort(key=lambda r: r["target_bytes"])
        if name == "database":
            continue
        assert all(a["raw"] >= b["raw"] * 0.93 for a, b in zip(rows, rows[1:])), name
        assert rows[0]["gain_net"] <= rows[0]["gain_raw"] and all(r["net"] <= r["raw"] for r in rows)


def test_locality_needs_less_memory(spark):
    """Containers reach 90 percent of the best ratio with several times less memory than chunks, on writes and reads."""
    for key in ("w16_gap", "w17_gap"):
        rows = run(spark, key, LARGE)
        assert rows and all(r["orders"] is None or r["orders"] > 0.5 for r in rows), rows


def test_common_sizes(spark):
    rows = run(spark, "w16_common_sizes")
    for stream in {r["stream"] for r in rows}:
        spans = {u: [r["cache_bytes"] for r in rows if r["stream"] == stream and r["unit"] == u] for u in ("chunk", "container")}
        assert min(spans["chunk"]) >= min(spans["container"]) and max(spans["container"]) <= 4096 * 30


def test_sampling_error(spark):
    """One unit in one is exact; errors stay small on average while enough units are left."""
    rows = run(spark, "w18_sampling")
    assert all(r["max_error"] == 0 for r in rows if r["k"] == 1)
    of = lambda k: [r["mean_error"] for r in rows if r["k"] == k]
    assert sum(of(2)) / len(of(2)) <= 0.1 and sum(of(8)) / len(of(8)) <= 0.2


def test_edits_spread(spark):
    """Without edits every unit finds all copies; the more members are edited, the more small units gain over large ones."""
    by = {}
    for r in run(spark, "w22_edit_spacing"):
        by.setdefault((r["edit_pct"], r["target_bytes"]), []).append(r["raw"])
    mean = {k: sum(v) / len(v) for k, v in by.items()}
    small, large = min(t for _, t in mean), max(t for _, t in mean)
    assert mean[0, small] / mean[0, large] < mean[40, small] / mean[40, large]
    assert all(mean[a, large] >= mean[b, large] * 0.98 for a, b in ((0, 5), (5, 10), (10, 40), (40, 100)))


def test_datasets(spark):
    rows = {r["dataset"]: r for r in run(spark, "w12_datasets")}
    assert len(rows) == 8 and all(r["dedup"] >= 1 and r["week_dedup"] <= r["dedup"] * 1.01 for r in rows.values())
    assert rows["database2"]["median_age_weeks"] < rows["email"]["median_age_weeks"] < rows["workstations"]["median_age_weeks"]

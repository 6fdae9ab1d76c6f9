"""The worked figures of the overhead model, and histogram buckets."""

import pytest
from pyspark.sql import functions as F

from stowage.operators import distributions, overhead


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first()["x"]


@pytest.mark.parametrize(("d", "size", "want"), [(10.0, 8192, 9.612767), (10.0, 2048, 8.6123)])
def test_net_inside(spark, d, size, want):
    assert one(spark, overhead.net_inside(F.lit(d), overhead.factor(F.lit(size)))) == pytest.approx(want, rel=1e-3)


def test_losses(spark):
    f = overhead.factor(F.lit(8192))
    assert one(spark, 1 - overhead.net_outside(F.lit(10.0), f) / 10) == pytest.approx(0.00364875, abs=1e-6)
    assert one(spark, 1 - overhead.net_inside(F.lit(10.0), f) / 10) == pytest.approx(0.0387, abs=1e-3)


def test_breakeven_and_pole(spark):
    f = overhead.factor(F.lit(2048))
    assert one(spark, overhead.breakeven(F.lit(10.0), f)) == pytest.approx(11.856018, abs=1e-6)
    assert one(spark, overhead.breakeven(F.lit(70.0), f)) is None
    assert one(spark, overhead.breakeven_limit(f)) == pytest.approx(69.2667, abs=1e-3)


@pytest.mark.parametrize("d", [1.5, 10.0, 40.0])
def test_breakeven_makes_space_equal(spark, d):
    f = overhead.factor(F.lit(2048))
    small = overhead.breakeven(F.lit(d), f)
    gap = overhead.space(F.lit(1.0), 1 / small, 2 * f) - overhead.space(F.lit(1.0), 1 / F.lit(d), f)
    assert one(spark, gap) == pytest.approx(0, abs=1e-9)


def test_raw_from_net_inverts(spark):
    f = overhead.factor(F.lit(1024))
    assert one(spark, overhead.raw_from_net(overhead.net_inside(F.lit(7.5), f), f)) == pytest.approx(7.5)


def test_histogram(spark):
    df = spark.createDataFrame([(0,), (1,), (2,), (3,), (4,), (-5,), (None,)], "v long")
    rows = {r["bucket"]: (r["n"], r["cdf"]) for r in distributions.hist_cdf(df, "v").collect()}
    assert rows == {-1: (1, 0.2), 0: (1, 0.4), 1: (2, 0.8), 2: (1, 1.0)}


def test_weighted_quantile(spark):
    df = spark.createDataFrame([(1, 1), (2, 1), (3, 10), (9, 0)], "v long, w long")
    assert distributions.weighted_quantile(df, "v", "w").first()["value"] == 3

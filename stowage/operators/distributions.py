"""Histograms, cumulative distributions and weighted quantiles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stowage.operators.traces import number
from stowage.plans.durable import written

#: Distinct values up to this many are summed by one window a group, more by range partitions.
WINDOW_ROWS = 1 << 20


def log2_bucket(value: Column) -> Column:
    """floor(log2) of a positive number by the length of its whole part in binary; -1 for zero and fractions below one, null for negatives."""
    whole = F.floor(value).cast("long")
    return F.when(value < 0, None).when(whole < 1, -1).otherwise(F.length(F.bin(whole)) - 1).cast("int")


def hist_cdf(df: DataFrame, value: str, weight: str | None = None, by: tuple[str, ...] = (), base: int = 2, width: float | None = None) -> DataFrame:
    """Buckets with count, weight, share p and cumulative share, per group.

    Log buckets to base 2 or 10, or linear ones of ``width``. Null and negative
    values have no bucket. A group of zero weight has null shares.
    """
    v = F.col(value)
    if width is not None:
        bucket, low, high = F.floor(v / width).cast("int"), F.col("bucket") * width, (F.col("bucket") + 1) * width
    elif base == 10:
        bucket = F.when(v < 0, None).when(F.floor(v) < 1, -1).otherwise(F.length(F.floor(v).cast("long").cast("string")) - 1).cast("int")
        low, high = F.when(F.col("bucket") < 0, 0.0).otherwise(F.pow(F.lit(10.0), "bucket")), F.pow(F.lit(10.0), F.col("bucket") + 1)
    else:
        bucket, low, high = log2_bucket(v), F.when(F.col("bucket") < 0, 0.0).otherwise(F.pow(F.lit(2.0), "bucket")), F.pow(F.lit(2.0), F.col("bucket") + 1)
    w = F.col(weight) if weight else F.lit(1)
    counted = df.withColumn("bucket", bucket).where("bucket is not null").groupBy(*by, "bucket").agg(F.count("*").alias("n"), F.sum(w).cast("double").alias("weight"))
    # Windows only over buckets: at most some dozen rows a group.
    group = Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))
    total = F.nullif(F.sum("weight").over(group), F.lit(0.0))
    running = F.sum("weight").over(group.orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
    return counted.select(
        *by, "bucket", low.cast("double").alias("lo"), ((low + high) / 2).cast("double").alias("mid"), high.cast("double").alias("hi"), "n", "weight",
        F.round(F.col("weight") / total, 6).alias("p"), F.round(running / total, 6).alias("cdf"),
    )


def weighted_quantile(df: DataFrame, value: str, weight: str, q: float = 0.5, by: tuple[str, ...] = (), exact: bool = True) -> DataFrame:
    """The smallest value at which the cumulative weight reaches share ``q``.

    Exact: over distinct values, written once; their running sums are windows
    while the values are few, else sums over range partitions. Otherwise
    interpolated inside the log bucket that holds it. Rows without positive weight don't count.
    """
    rows = df.where((F.col(weight) > 0) & F.col(value).isNotNull())
    if not exact:
        in_groups = Window.partitionBy(*by).orderBy("b").rowsBetween(Window.unboundedPreceding, 0)
        buckets = rows.withColumn("b", log2_bucket(F.col(value))).groupBy(*by, "b").agg(F.sum(weight).alias("w"), F.min(value).alias("lo"), F.max(value).alias("hi"))
        # At most about 60 buckets a group, so these windows are small.
        at = buckets.withColumn("run", F.sum("w").over(in_groups)).withColumn("total", F.sum("w").over(Window.partitionBy(*by)))
        inside = F.col("lo") + (F.col("hi") - F.col("lo")) * (F.col("total") * q - F.col("run") + F.col("w")) / F.col("w")
        return at.where(F.col("run") >= F.col("total") * q).groupBy(*by).agg(F.min_by(inside, "b").alias("value"))
    counted = written(rows.groupBy(*by, F.col(value).alias("v")).agg(F.sum(weight).alias("w")), "values")
    if counted.count() <= WINDOW_ROWS:
        group = Window.partitionBy(*by)
        summed = counted.withColumn("run", F.sum("w").over(group.orderBy("v").rowsBetween(Window.unboundedPreceding, 0))).withColumn("total", F.sum("w").over(group))
    else:
        ordered = number(counted, (*by, "v"), "w")
        groups = ordered.groupBy(*by).agg(F.min(F.col("end_byte") - F.col("w")).alias("start"), F.sum("w").alias("total"))
        summed = (ordered.join(groups, list(by)) if by else ordered.crossJoin(F.broadcast(groups))).withColumn("run", F.col("end_byte") - F.col("start"))
    return summed.where(F.col("run") >= F.col("total") * q).groupBy(*by).agg(F.min("v").alias("value"))


def summary(df: DataFrame, value: str, by: tuple[str, ...] = ()) -> DataFrame:
    """Count, mean, median and the fullest log bucket (the smaller one on ties)."""
    rows = df.where(F.col(value).isNotNull())
    counted = rows.withColumn("b", log2_bucket(F.col(value))).groupBy(*by, "b").agg(F.count("*").alias("n"))
    mode = counted.groupBy(*by).agg(F.max_by("b", F.struct("n", -F.col("b"))).alias("mode_bucket"))
    stats = rows.groupBy(*by).agg(F.count("*").alias("n"), F.round(F.avg(value), 6).alias("mean"), F.round(F.percentile(value, F.lit(0.5)), 6).alias("median"))
    return stats.join(mode, list(by)) if by else stats.crossJoin(F.broadcast(mode))  # one row each

"""Fleet metrics from daily reports and file tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stowage.operators.distributions import hist_cdf, weighted_quantile


def share(part: Column, whole: Column) -> Column:
    """Rounded quotient; null where the whole is zero."""
    return F.round(part / F.nullif(whole.cast("double"), F.lit(0.0)), 6)


def valid_systems(systems: DataFrame, as_of: str, min_age_months: int = 3, min_used: float = 0.025) -> DataFrame:
    """Systems (first_seen, used, capacity) in service longer than ``min_age_months`` and fuller than ``min_used``."""
    return systems.where((F.add_months("first_seen", min_age_months) < F.lit(as_of).cast("date")) & (F.col("used") > F.col("capacity") * min_used))


def week_snapshot(reports: DataFrame, week_start: str) -> DataFrame:
    """The last report of each system in the week that starts at ``week_start``."""
    start = F.lit(week_start).cast("date")
    inside = reports.where((F.col("day") >= start) & (F.col("day") < F.date_add(start, 7)))
    row = F.max_by(F.struct(*[c for c in reports.columns if c != "system_id"]), "day").alias("r")
    return inside.groupBy("system_id").agg(row).select("system_id", "r.*")


def file_size(files: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return hist_cdf(files, "size_bytes", weight="size_bytes", by=by)


def file_count(files: DataFrame, system: str = "system_id", by: tuple[str, ...] = ()) -> DataFrame:
    return hist_cdf(files.groupBy(*by, system).agg(F.count("*").alias("n_files")), "n_files", by=by)


def dir_count(files: DataFrame, system: str = "system_id", by: tuple[str, ...] = ()) -> DataFrame:
    return hist_cdf(files.groupBy(*by, system).agg(F.count_distinct("dir").alias("n_dirs")), "n_dirs", by=by)


def files_per_dir(files: DataFrame, system: str = "system_id", by: tuple[str, ...] = ()) -> DataFrame:
    counts = files.groupBy(*by, system).agg(F.count("*").alias("n"), F.count_distinct("dir").alias("d"))
    return hist_cdf(counts.withColumn("ratio", F.try_divide("n", "d")), "ratio", by=by)


def file_age(files: DataFrame, as_of: Column) -> DataFrame:
    """Age in days by bytes."""
    return hist_cdf(files.withColumn("age_days", F.datediff(as_of, "mtime")), "age_days", weight="size_bytes")


def median_age(files: DataFrame, as_of: Column) -> DataFrame:
    """Median age by bytes, in weeks, and the retention it implies: twice that."""
    median = weighted_quantile(files.withColumn("age_days", F.datediff(as_of, "mtime")), "age_days", "size_bytes")
    return median.select(F.round(F.col("value") / 7, 6).alias("median_age_weeks"), F.round(2 * F.col("value") / 7, 6).alias("implied_retention_weeks"))


def weekly_churn(reports: DataFrame, mode: str = "freed", denominator: str = "start") -> DataFrame:
    """Share of stored data freed or written per week and system; null while nothing was stored.

    ``mode`` is freed, written or min of both; the denominator is what was
    stored when the week began, or the mean of its begin and end.
    """
    weeks = reports.groupBy("system_id", F.date_trunc("week", "day").cast("date").alias("week")).agg(F.sum("written").alias("written"), F.sum("freed").alias("freed"))
    past = Window.partitionBy("system_id").orderBy("week").rowsBetween(Window.unboundedPreceding, -1)
    start = F.coalesce(F.sum(F.col("written") - F.col("freed")).over(past), F.lit(0))
    stock = weeks.withColumn("stock_start", start)
    moved = {"freed": F.col("freed"), "written": F.col("written"), "min": F.least("freed", "written")}[mode]
    base = F.col("stock_start") if denominator == "start" else F.col("stock_start") + (F.col("written") - F.col("freed")) / 2
    churn = F.when(base > 0, F.round(moved / base, 6))
    return stock.select("system_id", "week", "stock_start", "written", "freed", churn.alias("churn"))


def implied_retention(churn: Column) -> Column:
    """Weeks that data stay when a share ``churn`` goes each week."""
    return F.round(1 / F.nullif(churn, F.lit(0.0)), 6)


def write_ratio(reports: DataFrame, include_replication: bool = False) -> DataFrame:
    """Written share of the I/O of each system."""
    sums = reports.groupBy("system_id").agg(F.sum("written").alias("written"), (F.sum("read") + (F.sum("replicated") if include_replication else 0)).alias("read"))
    return sums.select("system_id", "written", "read", share(F.col("written"), F.col("written") + F.col("read")).alias("write_share"))


def replication(reports: DataFrame, end: str, days: int = 7) -> DataFrame:
    """Replicated over written bytes of systems that replicated in the last ``days`` before ``end``; may exceed one."""
    last = F.lit(end).cast("date")
    recent = reports.where((F.col("day") <= last) & (F.col("day") > F.date_sub(last, days)))
    sums = recent.groupBy("system_id").agg(F.sum("written").alias("written"), F.sum("replicated").alias("replicated")).where("replicated > 0")
    return sums.select("system_id", "written", "replicated", share(F.col("replicated"), F.col("written")).alias("replicated_share"))


def fullness(systems: DataFrame) -> DataFrame:
    """Systems (used, capacity) by tenths of their fullness, capped at one."""
    return hist_cdf(systems.withColumn("full", F.least(F.lit(1.0), F.col("used") / F.col("capacity"))), "full", width=0.1)


def compare(df: DataFrame, by: str, value: str) -> DataFrame:
    """Count, mean and median of a metric per class."""
    return df.groupBy(by).agg(F.count(value).alias("n"), F.round(F.avg(value), 6).alias("mean"), F.round(F.percentile(value, F.lit(0.5)), 6).alias("median"))


def ingest_projection(reports: DataFrame, growth: float = 2.0, every_years: int = 2, years: int = 6, dedup: float = 10.0) -> DataFrame:
    """Mean weekly ingest of the fleet, projected, with and without inline dedup."""
    weeks = reports.groupBy(F.date_trunc("week", "day").alias("week")).agg(F.sum("written").alias("kb"))
    now = weeks.agg(F.avg("kb").alias("kb"))
    grown = now.select("kb", F.explode(F.sequence(F.lit(0), F.lit(years))).alias("year"))
    factor = F.pow(F.lit(growth), F.col("year") / every_years)
    return grown.select("year", F.round(F.col("kb") * factor, 3).alias("weekly_kb"), F.round(F.col("kb") * factor / dedup, 3).alias("weekly_kb_dedup"))

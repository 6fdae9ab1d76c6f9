"""Dataset traces: recipes with chunk metadata, in one global order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stowage.plans.durable import written
from stowage.plans.rules import choose_join

#: Chunks with this share of all references are hot, and dealt to this many tasks each.
HOT_SHARE, SALTS = 0.01, 64


def build(recipe: DataFrame, chunks: DataFrame, strategy: str = "merge") -> DataFrame:
    """References with the metadata of their chunks: by sort-merge, or by a lookup side built in memory."""
    meta = chunks.drop("size")
    if strategy == "lookup":
        return choose_join(recipe, meta, "fp", "left")
    return recipe.join(meta.hint("merge"), "fp", "left")


def number(df: DataFrame, order: tuple[str, ...], size: str | None = None, partitions: int | None = None) -> DataFrame:
    """Adds seq (0, 1, ..) in the global order of ``order``, and end_byte, the running sum of ``size``.

    The order is fixed by writing range partitions; each partition's totals
    (one row apiece) give its offset. No window spans the data.
    """
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    kept = written(ordered, "ordered").withColumn("_part", F.shiftright("_at", 33))
    totals = kept.groupBy("_part").agg(F.count("*").alias("_n"), F.sum(size or F.lit(0)).alias("_bytes"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("_part", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}0") for c in ("_n", "_bytes")])
    local = Window.partitionBy("_part").orderBy("_at")
    out = kept.join(F.broadcast(offsets), "_part")  # one row per range partition
    out = out.withColumn("seq", F.col("_n0") + F.row_number().over(local) - 1)
    if size:
        out = out.withColumn("end_byte", F.col("_bytes0") + F.sum(size).over(local.rowsBetween(Window.unboundedPreceding, 0)))
    return out.drop("_at", "_part", "_n0", "_bytes0")


def concat(trace: DataFrame, by: tuple[str, ...] = ("mtime", "file_id", "pos")) -> DataFrame:
    """Files one after the other by time: seq and end_byte over the whole dataset."""
    return number(trace, by, "size")


def _with_first(trace: DataFrame, first: Column) -> DataFrame:
    """Adds what ``first`` (an aggregate) finds of each chunk to all its references, as _first.

    References of hot chunks, of which there are at most 1/HOT_SHARE, are dealt by
    a salt as well, and the hot chunks' rows are repeated for each salt.
    """
    by_chunk = trace.groupBy("fp").agg(first.alias("_first"), F.count("*").alias("_n"))
    marked = by_chunk.crossJoin(F.broadcast(by_chunk.agg((F.sum("_n") * HOT_SHARE).alias("_least")))).withColumn("_hot", F.col("_n") >= F.col("_least")).drop("_n", "_least")
    salted = marked.withColumn("_salt", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    hot = F.broadcast(marked.where("_hot").select("fp", "_hot"))
    salt = F.when(F.col("_hot"), F.pmod(F.xxhash64("seq"), F.lit(SALTS)).cast("int")).otherwise(0)
    return trace.join(hot, "fp", "left").withColumn("_salt", salt).drop("_hot").join(salted.drop("_hot"), ["fp", "_salt"]).drop("_salt")


def mark_first(trace: DataFrame) -> DataFrame:
    """Adds first_ref."""
    return _with_first(trace, F.min("seq")).withColumn("first_ref", F.col("seq") == F.col("_first")).drop("_first")


def first_location(trace: DataFrame, columns: tuple[str, ...] = ("container_id", "region_id")) -> DataFrame:
    """Gives every reference the location of its chunk's first appearance."""
    return _with_first(trace.withColumn("_at", F.struct(*columns)).drop(*columns), F.min_by("_at", "seq")).drop("_at").select("*", "_first.*").drop("_first")


def intervals(trace: DataFrame, n: int, by: str = "bytes") -> DataFrame:
    """Adds interval 0..n-1: equal shares of bytes or of references of the numbered trace."""
    value = "end_byte" if by == "bytes" else "seq"
    total = trace.agg(F.max(value).alias("total"))  # one row
    at = F.col("end_byte") - F.col("size") if by == "bytes" else F.col("seq")
    whole = F.col("total") if by == "bytes" else F.col("total") + 1
    return trace.crossJoin(F.broadcast(total)).withColumn("interval", F.least(F.lit(n - 1), F.floor(at * n / whole)).cast("int")).drop("total")


def n_intervals(recipe: DataFrame) -> int:
    """About as many intervals as backups: the rounded dedup ratio, at least 1."""
    from stowage.operators.dedup import ratio

    return max(1, round(ratio(recipe).first()["ratio"] or 1))


def portion(trace: DataFrame, which: str | tuple[int, int] = "last") -> DataFrame:
    """The last interval, all, or a range of intervals."""
    if which == "all":
        return trace
    if which == "last":
        last = trace.agg(F.max("interval").alias("_last"))
        return trace.crossJoin(F.broadcast(last)).where("interval = _last").drop("_last")
    return trace.where(F.col("interval").between(*which))

"""Plan builders: ordinary functions that choose a strategy from sizes and say which."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Largest estimated size of a broadcast side.
BROADCAST_BYTES = 64 * 1024 * 1024


def plan_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a side's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def choose_join(left: DataFrame, right: DataFrame, on: str, how: str = "inner") -> DataFrame:
    """Broadcasts ``right`` while its estimate is small; else a shuffled hash join."""
    return left.join(F.broadcast(right) if plan_bytes(right) <= BROADCAST_BYTES else right.hint("shuffle_hash"), on, how)


def choose_distance_algo(rows_per_stream: int, block: int) -> str:
    """One task per stream while streams are short, else the block grid."""
    return "stream" if rows_per_stream <= block else "grid"


def heavy_hitters(df: DataFrame, key: str, share: float = 0.01) -> DataFrame:
    """Keys that hold at least ``share`` of all rows: at most 1/share of them, found after partial counts."""
    total = df.agg(F.count("*").alias("total"))
    counts = df.groupBy(key).agg(F.count("*").alias("n"))
    return counts.crossJoin(F.broadcast(total)).where(F.col("n") >= F.col("total") * share).select(key, "n")

"""Disk layouts: pristine packing, snapshots, and fragmentation by cleaning."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stowage.operators import traces

CONTAINER, REGION = 4 * 1024 * 1024, 128 * 1024


def pristine(trace: DataFrame, container: int = CONTAINER, region: int = REGION, policy: str = "cut") -> DataFrame:
    """LAYOUT of the first appearances of a numbered trace with first_ref, packed in order.

    ``cut`` divides the running total of bytes; ``next_fit`` opens a new
    container when the next chunk doesn't fit, which is one sequential pass.
    """
    firsts = trace.where("first_ref").select("fp", "size", F.col("seq").alias("at"))
    packed = traces.number(firsts, ("at",), "size")
    start = F.col("end_byte") - F.col("size")
    if policy == "cut":
        return packed.select("fp", "size", F.col("seq").alias("slot"), F.floor(start / container).alias("container_id"), F.floor(start / region).alias("region_id"))

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq")
        out = {}
        for name, cap in (("container_id", container), ("region_id", region)):
            number, room, ids = -1, 0, []
            for s in pdf["size"]:
                if s > room:
                    number, room = number + 1, max(cap, s)
                room -= s
                ids.append(number)
            out[name] = ids
        return pd.DataFrame({"fp": pdf["fp"], "size": pdf["size"], "slot": pdf["seq"], **out})

    # Next fit has no shortcut: each stream is a task, as each stream is packed by itself on a system.
    return packed.groupBy(F.lit("all")).applyInPandas(fit, "fp string, size int, slot long, container_id long, region_id long")


def from_snapshot(trace: DataFrame, layout: DataFrame) -> DataFrame:
    """References with the location that a snapshot recorded for their chunk."""
    return trace.drop("container_id", "region_id").join(layout.select("fp", "container_id", "region_id"), "fp", "left")


def live_share(layout: DataFrame, live: DataFrame) -> DataFrame:
    """Per container: bytes, live bytes and their share."""
    marked = layout.join(live.select("fp").distinct().withColumn("live", F.lit(1)), "fp", "left")
    sums = marked.groupBy("container_id").agg(F.sum("size").alias("bytes"), F.coalesce(F.sum(F.col("size") * F.col("live")), F.lit(0)).alias("live_bytes"))
    return sums.withColumn("live_share", F.round(F.col("live_bytes") / F.col("bytes"), 6))


def after_gc(layout: DataFrame, live: DataFrame, min_live: float = 0.5, container: int = CONTAINER, region: int = REGION) -> DataFrame:
    """One cleaning round of this library's model: live chunks of sparse containers move to new ones at the end."""
    shares = live_share(layout, live)
    kept = layout.join(live.select("fp").distinct(), "fp", "left_semi").join(shares.select("container_id", "live_share"), "container_id")
    stay = kept.where(F.col("live_share") >= min_live).select("fp", "size", "slot", "container_id", "region_id")
    last = layout.agg((F.max("container_id") + 1).alias("c0"), (F.max("region_id") + 1).alias("r0"), (F.max("slot") + 1).alias("s0"))
    moved = traces.number(kept.where(F.col("live_share") < min_live).select("fp", "size", F.col("slot").alias("old")), ("old",), "size")
    start = F.col("end_byte") - F.col("size")
    moved = moved.crossJoin(F.broadcast(last)).select(
        "fp", "size", (F.col("s0") + F.col("seq")).alias("slot"), (F.col("c0") + F.floor(start / container)).alias("container_id"), (F.col("r0") + F.floor(start / region)).alias("region_id")
    )
    return stay.unionByName(moved)


def fragmentation(located: DataFrame, stream: str, unit: str = "container_id", order: str = "seq") -> DataFrame:
    """Per stream: units per MB, mean run length, and the share of references in the same or the next unit as the one before."""
    w = Window.partitionBy(stream).orderBy(order)
    before = F.lag(unit).over(w)
    marked = located.select(stream, unit, "size", (before.isNull() | (before != F.col(unit))).cast("int").alias("change"), (F.abs(F.col(unit) - before) <= 1).cast("int").alias("near"))
    return marked.groupBy(stream).agg(
        F.count("*").alias("refs"), F.round(F.count_distinct(unit) / (F.sum("size") / 1048576), 6).alias("units_per_mb"),
        F.round(F.count("*") / F.sum("change"), 6).alias("run_length"), F.round(F.coalesce(F.sum("near"), F.lit(0)) / F.nullif(F.count("near"), F.lit(0)), 6).alias("locality"),
    )

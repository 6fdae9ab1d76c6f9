"""How near merged units and sampled curves come to the truth."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.operators import chunking, dedup, mchunk, overhead


def truth(files: DataFrame, units: list[int], group: str | None = None) -> DataFrame:
    """Dedup and mean size after chunking the full content at each unit, all in one pass over it."""
    # Fingerprints as bytes take half the room in a shuffle.
    return _by_unit(chunking.content_defined(files, "content", units, group=group).drop("subs").withColumn("fp", F.unhex("fp")))


def _by_unit(recipe: DataFrame) -> DataFrame:
    return _rounded(dedup.net_measured(recipe, by=("dataset", "target_bytes")))


def _rounded(r: DataFrame) -> DataFrame:
    return r.select("dataset", "target_bytes", F.round(F.col("logical_bytes") / F.col("refs"), 3).alias("avg_size"), F.col("ratio").alias("raw"), "net")


def _figures(recipe: DataFrame, unit: int) -> DataFrame:
    return _by_unit(recipe.withColumn("target_bytes", F.lit(unit)))


def unit_sweep(native: DataFrame, subs: DataFrame, units: list[int], sub: int, native_size: int) -> DataFrame:
    """Raw and net dedup of (dataset) at each unit, rebuilt from sub-chunk and native recipes, with gains per halving."""
    parts = []
    for u in units:
        base = subs if mchunk.plan_unit(u, sub, native_size) == "sub" else native
        parts.append(_figures(base if u in (sub, native_size) else mchunk.merge(base, u), u))
    return dedup.halving_gain(reduce(DataFrame.unionByName, parts))


def native_sweep(native: DataFrame, units: list[int], native_size: int, order: tuple[str, ...] = ("pos",)) -> DataFrame:
    """``unit_sweep`` of recipes without sub-chunks, in one pass for all units: one shuffle of the chunks by file, one of the units."""
    return dedup.halving_gain(_rounded(dedup.net_of_sizes(mchunk.merge_sizes(native, units, native_size, order), units)))


def series_sweep(files: DataFrame, units: list[int], sub: int, native_size: int, group: str) -> DataFrame:
    """``unit_sweep`` of files in parts, in one pass for all units over their chunks and sub-chunks: one shuffle, of the different units."""
    merger = mchunk.parts_merger(units, sub, native_size, files.schema["dataset"].dataType.simpleString())
    return sweep_of(chunking.content_defined(files, "content", native_size, sub_avg=sub, group=group, onward=merger), units)


def sweep_of(merged: DataFrame, units: list[int]) -> DataFrame:
    return dedup.halving_gain(_rounded(dedup.net_of_sizes(merged, units, copies=True)))


def reconstruction(files: DataFrame, units: list[int], sub: int, native_size: int, group: str) -> DataFrame:
    """Merged against rechunked: dedup (net, as overhead counts) and mean size, with relative errors."""
    merged = series_sweep(files, units, sub, native_size, group)
    t = truth(files, units, group).select("dataset", "target_bytes", F.col("net").alias("truth_dedup"), F.col("avg_size").alias("truth_avg"))
    j = merged.select("dataset", "target_bytes", F.col("net").alias("merged_dedup"), F.col("avg_size").alias("merged_avg")).join(t, ["dataset", "target_bytes"])
    return j.withColumn("d_dedup", F.round(F.col("merged_dedup") / F.col("truth_dedup") - 1, 6)).withColumn("d_avg", F.round(F.col("merged_avg") / F.col("truth_avg") - 1, 6))


def sampling(exact: DataFrame, sampled: DataFrame) -> DataFrame:
    """Largest and mean absolute difference of two curves at their common sizes."""
    j = exact.select("stream", "cache_units", F.col("hit_ratio").alias("x")).join(sampled.select("stream", "cache_units", F.col("hit_ratio").alias("y")), ["stream", "cache_units"])
    gap = F.abs(F.col("x") - F.col("y"))
    return j.groupBy("stream").agg(F.count("*").alias("sizes"), F.max(gap).alias("max_error"), F.round(F.avg(gap), 6).alias("mean_error"))


#: An integer that takes hash() from its own seed to 0, where count-min sketches begin to hash.
SEED_ZERO = -1693959553


def sketched(counts: DataFrame, sketch: DataFrame, key: str, eps: float, confidence: float) -> DataFrame:
    """Adds to each row of ``counts`` what the count-min sketch of ``key`` (a string), cell s of the one row of ``sketch``, estimates; the row's other cells come too.

    A key has one cell in each row of the sketch, and the least of them is its count. The cells
    are a broadcast of fixed size, 2 / eps for each halving of what confidence leaves.
    """
    depth, width = math.ceil(-math.log(1 - confidence) / math.log(2)), math.ceil(2 / eps)
    header = 20 + 8 * depth  # version, total, depth, width, and a number for each row
    number = F.conv(F.hex(F.substring("s", F.lit(header + 1) + F.col("_cell") * 8, F.lit(8))), 16, 10).cast("long")
    others = [c for c in sketch.columns if c != "s"]
    cells = sketch.withColumn("_cell", F.explode(F.sequence(F.lit(0), F.lit(depth * width - 1)))).select("_cell", number.alias("_held"), *others)
    seed = F.lit(SEED_ZERO)
    first, second = F.hash(seed, key).cast("long"), F.hash(seed, key, key).cast("long")
    # Sums wrap around as 32-bit integers.
    at = lambda i: F.pmod(first + i * second + (1 << 31), F.lit(1 << 32)) - (1 << 31)
    dealt = counts.withColumn("_cell", F.explode(F.array(*[(i * width + F.abs(at(i) % width)).cast("int") for i in range(depth)])))
    return dealt.join(F.broadcast(cells), "_cell").groupBy(*counts.columns).agg(F.min("_held").alias("estimate"), *[F.first(c).alias(c) for c in others])

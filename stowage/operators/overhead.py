"""Metadata overhead of dedup, as column arithmetic."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Bytes of metadata per physical chunk and per reference.
METADATA = 30


def factor(avg_size: Column, metadata: int = METADATA) -> Column:
    return F.lit(float(metadata)) / F.nullif(avg_size.cast("double"), F.lit(0.0))


def net_outside(d: Column, f: Column) -> Column:
    """Net dedup when recipes are kept elsewhere: metadata of stored chunks only."""
    return d / (1 + f)


def net_inside(d: Column, f: Column) -> Column:
    """Net dedup when recipes count too: one copy of metadata for stored chunks and D for references."""
    return d / (1 + f * (1 + d))


def raw_from_net(net: Column, f: Column) -> Column:
    """Inverse of net_inside; null where no raw ratio gives so much."""
    return F.when(1 - f * net > 0, net * (1 + f) / (1 - f * net))


def breakeven(d2: Column, f2: Column, r: float = 2.0) -> Column:
    """Raw dedup needed at a unit ``r`` times smaller to take no more space; null past the pole."""
    below = 1 + f2 - (r - 1) * f2 * d2
    return F.when(below > 0, d2 * (1 + r * f2) / below)


def breakeven_limit(f2: Column, r: float = 2.0) -> Column:
    """Raw dedup from which a smaller unit can't pay."""
    return (1 + f2) / ((r - 1) * f2)


def space(logical: Column, physical: Column, f: Column) -> Column:
    return physical + f * (logical + physical)


def compare_units(by_unit: DataFrame) -> DataFrame:
    """Of (dataset, unit, avg_size, raw): space per logical byte, and whether the smaller unit next to each pays."""
    f = factor(F.col("avg_size"))
    spaced = by_unit.withColumn("space_share", F.round(space(F.lit(1.0), 1 / F.col("raw"), f), 6))
    up = Window.partitionBy("dataset").orderBy("unit")
    return spaced.select("dataset", "unit", "raw", "space_share", (F.lag("space_share").over(up) <= F.col("space_share")).alias("halving_pays"))

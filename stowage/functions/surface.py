"""Functions of the methods for SQL users: SQL functions, pandas UDFs and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, DoubleType, LongType

from stowage.operators import chunking

#: SQL functions over (raw dedup, overhead share of the unit); null where the divisor is 0.
SQL_FUNCTIONS = {
    "net_dedup_inside": "(d double, f double) returns double return d / nullif(1 + f * (1 + d), 0)",
    "net_dedup_outside": "(d double, f double) returns double return d / nullif(1 + f, 0)",
    "payoff_limit": "(f double) returns double return (1 + f) / nullif(f, 0)",
}


@F.pandas_udf(LongType())
def log_bucket(values: pd.Series) -> pd.Series:
    """Lower bound of the power-of-two bucket of a value; 0 for 0, null for null and negative values."""
    return pd.Series([None if pd.isna(v) or v < 0 else (1 << int(v).bit_length()) >> 1 for v in values], dtype="Int64")


@F.pandas_udf(DoubleType())
def weighted_median(values: pd.Series, weights: pd.Series) -> float:
    """The smallest value that at least half of the weight doesn't exceed; for groups that fit a task."""
    rows = pd.DataFrame({"v": values, "w": weights}).dropna().sort_values("v")
    if not rows["w"].sum() > 0:
        return None
    return float(rows["v"][rows["w"].cumsum() * 2 >= rows["w"].sum()].iloc[0])


@F.pandas_udf(BinaryType())
def float_bytes(vectors: pd.Series) -> pd.Series:
    """Vectors as their little-endian 32-bit floats; null for null."""
    return vectors.map(lambda v: None if v is None else np.asarray(v, "<f4").tobytes())


class SweepSizes:
    """Cache sizes from ``low`` to ``high`` in powers of two."""

    def eval(self, low: int, high: int) -> Iterator[tuple[int]]:
        while low is not None and high is not None and 0 < low <= high:
            yield (low,)
            low *= 2


class ChunkText:
    """Content-defined chunks of one text: pos, offset, size. Null and empty texts have none."""

    def eval(self, text: str, avg: int) -> Iterator[tuple[int, int, int]]:
        start = 0
        for pos, end in enumerate(chunking.cuts((text or "").encode(), avg)):
            yield pos, start, end - start
            start = end


def register(spark: SparkSession) -> None:
    """Makes all of them known to the session's SQL."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {name}{body}")
    spark.udf.register("log_bucket", log_bucket)
    spark.udf.register("weighted_median", weighted_median)
    spark.udtf.register("sweep_sizes", F.udtf(SweepSizes, returnType="cache_bytes long"))
    spark.udtf.register("chunk_text", F.udtf(ChunkText, returnType="pos long, offset long, size long"))

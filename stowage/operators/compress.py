"""Local compression of unique chunks: packed into regions, or each alone."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.operators import traces


def local(chunks: DataFrame, region: int = 128 * 1024, level: int = 6) -> DataFrame:
    """Of unique chunks (dataset, at, size, content): raw and compressed bytes per dataset, regions packed in the order of ``at``."""
    placed = traces.number(chunks, ("dataset", "at"), "size")
    first = placed.groupBy("dataset").agg(F.min(F.col("end_byte") - F.col("size")).alias("origin"))
    placed = placed.join(F.broadcast(first), "dataset")  # one row per dataset
    packed = placed.withColumn("region", F.floor((F.col("end_byte") - F.col("size") - F.col("origin")) / region))

    def squeeze(pdf: pd.DataFrame) -> pd.DataFrame:
        data = b"".join(pdf.sort_values("seq")["content"])
        return pd.DataFrame({"dataset": [pdf["dataset"].iloc[0]], "raw": [len(data)], "small": [len(zlib.compress(data, level))]})

    regions = packed.select("dataset", "region", "seq", "content").groupBy("dataset", "region").applyInPandas(squeeze, "dataset string, raw long, small long")
    return _ratio(regions, "regions")


def isolated(chunks: DataFrame, level: int = 6) -> DataFrame:
    """Each chunk compressed by itself."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            yield pd.DataFrame({"dataset": pdf["dataset"], "raw": pdf["content"].map(len), "small": [len(zlib.compress(c, level)) for c in pdf["content"]]})

    return _ratio(chunks.select("dataset", "content").mapInPandas(run, "dataset string, raw long, small long"), "regions")


def _ratio(rows: DataFrame, name: str) -> DataFrame:
    out = rows.groupBy("dataset").agg(F.count("*").alias(name), F.sum("raw").alias("raw_bytes"), F.sum("small").alias("compressed_bytes"))
    return out.withColumn("ratio", F.round(F.col("raw_bytes") / F.nullif(F.col("compressed_bytes"), F.lit(0)), 6))

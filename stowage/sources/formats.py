"""Writing and reading tables in other formats than one Parquet folder."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: Options that keep every value of a round trip: nulls apart from empty strings, line ends inside fields.
OPTIONS = {
    "csv": {"header": "true", "nullValue": "\\N", "emptyValue": "", "multiLine": "true", "escape": '"'},
    "json": {"ignoreNullFields": "false"},
    "orc": {},
    "parquet": {},
}


def save(df: DataFrame, path: str, kind: str, by: tuple[str, ...] = (), order: tuple[str, ...] = ()) -> None:
    """Writes ``df``, partitioned by columns of few values and sorted inside files, so that scans skip."""
    rows = df.sortWithinPartitions(*by, *order) if order else df
    out = rows.write.format(kind).options(**OPTIONS[kind])
    (out.partitionBy(*by) if by else out).save(path)


def load(df: DataFrame, path: str, kind: str) -> DataFrame:
    """Reads what ``save`` wrote of ``df``, with its columns and types."""
    return df.sparkSession.read.schema(df.schema).format(kind).options(**OPTIONS[kind]).load(path).select(df.columns)

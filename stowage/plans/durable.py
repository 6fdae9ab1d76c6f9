"""Tables written once to the shared checkpoint folder, to cut lineage and fix an order."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

#: Only for local sessions that name no folder, as in tests.
FALLBACK = "/tmp/checkpoints"


def folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. A session on a cluster has to name one: a machine's own folder isn't shared."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or FALLBACK).rstrip("/")


def uri(spark: SparkSession, path: str) -> str:
    """``path`` with the scheme of the session's default file system, for readers outside Spark."""
    context = spark.sparkContext
    whole = context._jvm.org.apache.hadoop.fs.Path(path)
    whole = whole.getFileSystem(context._jsc.hadoopConfiguration()).makeQualified(whole).toUri()
    return f"{whole.getScheme()}://{whole.getAuthority() or ''}{whole.getPath()}"


#: Paths of the tables that this process wrote.
_WRITTEN: list[str] = []


def clear(spark: SparkSession) -> int:
    """Deletes the tables that this process wrote, and says how many; call it when no result that reads them is needed any more."""
    context, n = spark.sparkContext, 0
    while _WRITTEN:
        path = context._jvm.org.apache.hadoop.fs.Path(_WRITTEN.pop())
        n += bool(path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True))
    return n


def written(df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
    """Writes ``df`` once as Parquet below the shared folder and reads it back with its schema."""
    spark = df.sparkSession
    path = f"{folder(spark)}/{name}-{uuid.uuid4().hex}"
    _WRITTEN.append(path)
    df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)

"""Structured Streaming: telemetry windows, inline dedup, and caches kept per write stream."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    return spark.readStream.schema(EVENT).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def weekly(stream: DataFrame, late: str = "1 day", size: str = "7 days", slide: str | None = None) -> DataFrame:
    """KB written, read, replicated and freed per system in tumbling or sliding windows."""
    kb = F.round(F.col("value") * 1024).cast("long")
    of = lambda *kinds: F.coalesce(F.sum(F.when(F.col("event_type").isin(*kinds), kb)), F.lit(0)).alias
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(window.alias("w"), F.pmod("user_id", F.lit(100)).alias("system_id")).agg(
        of("click", "purchase")("written"), of("view")("read"), of("signup")("replicated"), of("error")("freed")
    )


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """I/O sessions per system."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), F.pmod("user_id", F.lit(100)).alias("system_id")).agg(F.count("*").alias("n"))


def inline_dedup(chunks: DataFrame, late: str | None = None) -> DataFrame:
    """Only the first of equal fingerprints; within the watermark if given."""
    return chunks.withWatermark("mtime", late).dropDuplicatesWithinWatermark(["fp"]) if late else chunks.dropDuplicates(["fp"])


def replicated_within(written: DataFrame, replicated: DataFrame, hours: int = 24) -> DataFrame:
    """Writes joined to replications of the same system in the hours after."""
    w = written.withWatermark("ts", "1 day").select(F.col("ts").alias("w_ts"), F.col("system_id").alias("w_system"), "event_id")
    r = replicated.withWatermark("ts", "1 day").select(F.col("ts").alias("r_ts"), F.col("system_id").alias("r_system"), F.col("event_id").alias("r_event"))
    return w.join(r, F.expr(f"w_system = r_system and r_ts between w_ts and w_ts + interval {hours} hours"))


def online_lru(accesses: DataFrame, capacity: int) -> DataFrame:
    """References and hits of one LRU cache per stream (stream, pos, unit); the state is the cache alone."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        units, refs, hits = state.get if state.exists else ([], 0, 0)
        cache = OrderedDict.fromkeys(units)
        for u in pd.concat(list(parts)).sort_values("pos")["unit"]:
            refs += 1
            hits += u in cache
            cache[u] = None
            cache.move_to_end(u)
            if len(cache) > capacity:
                cache.popitem(last=False)
        state.update((list(cache), refs, hits))
        yield pd.DataFrame({"stream": [key[0]], "refs": [refs], "hits": [hits]})

    return accesses.groupBy("stream").applyInPandasWithState(step, "stream long, refs long, hits long", "units array<string>, refs long, hits long", "update", GroupStateTimeout.NoTimeout)


def kept(stream: DataFrame, path: str, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there now; each batch's rows replace or follow the table's, in files.

    A batch writes its own folder, so that one that runs again writes the same rows to the same place.
    """

    def save(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/{batch if mode != 'complete' else 'all'}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}-progress").trigger(availableNow=True).foreachBatch(save).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(path)


def merged(chunks: DataFrame, path: str) -> str:
    """Adds each batch's references (fp, event_id) to a table of stored fingerprints; unknown ones are new rows, known ones more references."""

    def merge(rows: DataFrame, batch: int) -> None:
        part = rows.groupBy("fp").agg(F.min("event_id").alias("event_id"), F.count("*").alias("refs"))
        part.write.mode("overwrite").parquet(f"{path}/batch={batch}")

    query = chunks.writeStream.option("checkpointLocation", f"{path}-progress").trigger(availableNow=True).foreachBatch(merge).start()
    query.awaitTermination()
    return path


def landed(stream: DataFrame, path: str) -> DataFrame:
    """Runs an appending stream over what is there now into Parquet files, and reads them."""
    query = stream.writeStream.outputMode("append").format("parquet").option("checkpointLocation", f"{path}-progress").trigger(availableNow=True).start(path)
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)

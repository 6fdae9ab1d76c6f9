"""Cache curves of writes and reads by stack distances, and direct replay."""

from __future__ import annotations

import heapq
from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stowage.operators.traces import number
from stowage.plans.durable import written
from stowage.plans.rules import choose_distance_algo

#: Rows that one task holds of a stream at most.
BLOCK = 1 << 20
FINGERPRINT_BYTES = 30


def one_in(unit: Column, k: int) -> Column:
    """True for one unit in ``k``, by the md5 of its name: the same units in every run and in SQL."""
    return F.pmod(F.conv(F.substring(F.md5(unit.cast("string")), 1, 8), 16, 10).cast("long"), F.lit(k)) == 0


def algorithm(trace: DataFrame, stream: str, block: int = BLOCK) -> str:
    """stream while every stream of the trace fits a task, else grid."""
    return choose_distance_algo(trace.groupBy(stream).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0, block)


def accesses(trace: DataFrame, unit: str, stream: str = "dataset", k: int = 1, way: str = "stream") -> DataFrame:
    """stream, pos (1, 2, ..), unit, size, first_ref, interval, last (of the stream's last interval) of each reference, of one unit in ``k``.

    Streams that fit a task are numbered in it; the ``grid`` way numbers range
    partitions. ``k`` leaves out units, not intervals: the last one is the whole trace's.
    """
    rows = trace.select(F.col(stream).alias("stream"), "seq", F.col(unit).alias("unit"), "size", "first_ref", "interval")
    kept = rows.where(one_in(F.col("unit"), k)) if k > 1 else rows
    in_stream = Window.partitionBy("stream")
    if way == "stream" and k == 1:
        return kept.withColumns({"pos": F.row_number().over(in_stream.orderBy("seq")).cast("long"), "last": F.col("interval") == F.max("interval").over(in_stream)}).drop("seq")
    if way == "stream":
        numbered = kept.withColumn("pos", F.row_number().over(in_stream.orderBy("seq")).cast("long"))
    else:
        ordered = number(kept.withColumnRenamed("seq", "_at"), ("stream", "_at"))
        first = ordered.groupBy("stream").agg(F.min("seq").alias("_first"))
        numbered = ordered.join(first, "stream").withColumn("pos", F.col("seq") - F.col("_first") + 1).drop("_at", "_first")
    ends = rows.groupBy("stream").agg(F.max("interval").alias("_end"))
    return numbered.drop("seq").join(ends, "stream").withColumn("last", F.col("interval") == F.col("_end")).drop("_end")


def with_prev(rows: DataFrame) -> DataFrame:
    """Adds prev, the position of the unit's access before (0: none)."""
    w = Window.partitionBy("stream", "unit").orderBy("pos")
    return rows.withColumn("prev", F.coalesce(F.lag("pos").over(w), F.lit(0).cast("long")))


def dominance(values: np.ndarray) -> np.ndarray:
    """For each i, how many j < i have values[j] <= values[i]; log n vectorised passes."""
    n = len(values)
    rank = np.empty(n, np.int64)
    rank[np.argsort(values, kind="stable")] = np.arange(n)
    order, out = np.arange(n), np.zeros(n, np.int64)
    for b in reversed(range(max(1, int(n).bit_length()))):
        r = rank[order]
        bit, node = (r >> b) & 1, r >> (b + 1)
        zeros = np.cumsum(1 - bit) - (1 - bit)
        change = np.r_[True, node[1:] != node[:-1]] if n else np.zeros(0, bool)
        first = np.maximum.accumulate(np.where(change, np.arange(n), 0))
        out[order] += np.where(bit == 1, zeros - zeros[first], 0)
        order = order[np.argsort(r >> b, kind="stable")]
    return out


def stream_distances(streams: np.ndarray, units: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """prev and distance (-1: first access) of whole streams, one after the other in the order of their accesses.

    Positions are counted over all streams at once: accesses of streams before
    precede every one of a stream, so that they drop out of its count.
    """
    n = len(streams)
    starts = np.flatnonzero(np.r_[True, streams[1:] != streams[:-1]]) if n else np.zeros(0, np.int64)
    base = np.repeat(starts, np.diff(np.r_[starts, n]))
    order = np.lexsort((np.arange(n), units, base))
    again = np.r_[False, (units[order][1:] == units[order][:-1]) & (base[order][1:] == base[order][:-1])] if n else np.zeros(0, bool)
    prev = np.zeros(n, np.int64)
    prev[order[again]] = order[np.flatnonzero(again) - 1] - base[order[again]] + 1
    return prev, np.where(prev > 0, dominance(base + prev) - base - prev, -1)


def reuse_distance(rows: DataFrame) -> DataFrame:
    """Adds prev and distance: distinct units since the unit's access before; null at first accesses.

    Streams are dealt to tasks; a task solves as many whole ones at a time as its
    batches hold, so neither many short streams nor one of a block costs extra passes.
    """
    names = rows.columns

    def solve(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def solved(pdf: pd.DataFrame) -> pd.DataFrame:
            prev, distance = stream_distances(pd.factorize(pdf["stream"])[0], pd.factorize(pdf["unit"])[0])
            return pdf.assign(prev=prev, distance=pd.array(distance, "Int64")).assign(distance=lambda x: x["distance"].where(prev > 0))[[*names, "prev", "distance"]]

        held: list[pd.DataFrame] = []
        for pdf in parts:
            if not len(pdf):
                continue
            # The last stream of a batch may go on in the next one.
            cut = int((pdf["stream"] != pdf["stream"].iloc[-1]).to_numpy().nonzero()[0].max(initial=-1)) + 1
            if held and held[-1]["stream"].iloc[-1] != pdf["stream"].iloc[0]:
                yield solved(pd.concat(held))
                held = []
            if cut:
                yield solved(pd.concat([*held, pdf.iloc[:cut]]))
                held = []
            held.append(pdf.iloc[cut:])
        if held:
            yield solved(pd.concat(held))

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.schema) + ", prev long, distance long"
    return rows.repartition("stream").sortWithinPartitions("stream", "pos").mapInPandas(solve, schema)


def distances(trace: DataFrame, unit: str, stream: str = "dataset", k: int = 1, block: int = BLOCK) -> DataFrame:
    """Accesses with their distances: in one task per stream, or by the grid when some stream is longer than ``block``."""
    way = algorithm(trace, stream, block)
    rows = accesses(trace, unit, stream, k, way)
    return reuse_distance(rows) if way == "stream" else reuse_distance_grid(rows, block)


def reuse_distance_grid(rows: DataFrame, block: int = BLOCK) -> DataFrame:
    """The same for streams of any length, in blocks of positions.

    distance(i) = #{j < i: prev(j) <= prev(i)} - prev(i). First accesses
    (prev 0) are counted by a running sum. Of the others, pairs in one block of
    positions are solved inside it; pairs of earlier blocks are counted by whole
    blocks of prev from a small grid, and inside the one block of prev that
    holds prev(i).
    """
    marked = with_prev(rows).withColumn("pb", F.floor(F.col("pos") / block)).withColumn("qb", F.floor(F.col("prev") / block))
    marked = written(marked, "accesses")

    def inside(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        again = pdf["prev"].to_numpy() > 0
        own = np.zeros(len(pdf), np.int64)
        own[again] = dominance(pdf["prev"].to_numpy()[again])
        firsts = np.cumsum(~again) - ~again
        return pd.DataFrame({"stream": pdf["stream"], "pos": pdf["pos"], "own": own, "firsts": firsts.astype(np.int64)})

    kind = rows.schema["stream"].dataType.simpleString()
    a = marked.select("stream", "pos", "prev", "pb").groupBy("stream", "pb").applyInPandas(inside, f"stream {kind}, pos long, own long, firsts long")

    def across(pdf: pd.DataFrame) -> pd.DataFrame:
        # In the order of prev, count those with a smaller prev whose block of positions is earlier.
        pdf = pdf.sort_values("prev")
        earlier = dominance(pdf["pb"].to_numpy())
        same = pdf.groupby("pb").cumcount().to_numpy()
        return pd.DataFrame({"stream": pdf["stream"], "pos": pdf["pos"], "strip": earlier - same})

    again = marked.where("prev > 0")
    b = again.select("stream", "pos", "prev", "pb", "qb").groupBy("stream", "qb").applyInPandas(across, f"stream {kind}, pos long, strip long")
    cells = again.groupBy("stream", "pb", "qb").agg(F.count("*").alias("n"))
    # The grid in two prefix sums: over earlier blocks of positions, then over smaller blocks of prev.
    blocks = marked.select("stream", "pb").distinct()
    full = blocks.join(cells.select("stream", "qb").distinct(), "stream").join(cells, ["stream", "pb", "qb"], "left").fillna(0, ["n"])
    down = F.sum("n").over(Window.partitionBy("stream", "qb").orderBy("pb").rowsBetween(Window.unboundedPreceding, -1))
    left = F.sum("above").over(Window.partitionBy("stream", "pb").orderBy("qb").rowsBetween(Window.unboundedPreceding, -1))
    grid = full.withColumn("above", F.coalesce(down, F.lit(0))).withColumn("whole", F.coalesce(left, F.lit(0))).select("stream", "pb", "qb", "whole")
    starts = marked.groupBy("stream", "pb").agg(F.sum((F.col("prev") == 0).cast("long")).alias("f"))
    starts = starts.select("stream", "pb", F.coalesce(F.sum("f").over(Window.partitionBy("stream").orderBy("pb").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("f0"))
    out = marked.join(a, ["stream", "pos"]).join(b, ["stream", "pos"], "left").join(grid, ["stream", "pb", "qb"], "left").join(starts, ["stream", "pb"])
    count = F.col("own") + F.col("strip") + F.col("whole") + F.col("firsts") + F.col("f0") - F.col("prev")
    return out.withColumn("distance", F.when(F.col("prev") > 0, count)).drop("pb", "qb", "own", "strip", "whole", "firsts", "f0")


def curve(distances: DataFrame, sizes: list[int], mode: str = "write", by: tuple[str, ...] = ("stream",), warm: str = "all_but_last", scale: int = 1) -> DataFrame:
    """HITS at each size (in units) over the last interval, all before it warming the cache, or with ``warm="none"`` over everything.

    On writes a first appearance of a chunk is always a miss, whatever is
    cached. ``scale`` multiplies the sizes of a sampled run.
    """
    if warm not in ("all_but_last", "none"):
        raise ValueError(warm)
    rows = distances.where("last") if warm == "all_but_last" else distances
    new = F.col("first_ref") if mode == "write" else F.lit(False)
    # One row per group and distance before the sizes multiply it.
    counted = rows.groupBy(*by, new.alias("new"), "distance").agg(F.count("*").alias("n"))
    tried = counted.withColumn("cache_units", F.explode(F.array(*[F.lit(s) for s in sizes])))
    hit = ~F.col("new") & (F.col("distance") < F.col("cache_units"))
    out = tried.groupBy(*by, "cache_units").agg(
        F.sum("n").alias("refs"), F.coalesce(F.sum(F.when(hit, F.col("n"))), F.lit(0)).alias("hits"), F.coalesce(F.sum(F.when(F.col("new"), F.col("n"))), F.lit(0)).alias("new_misses"),
        F.coalesce(F.sum(F.when(F.col("distance").isNull() | (F.col("distance") >= F.col("cache_units")), F.col("n"))), F.lit(0)).alias("unit_loads"),
    )
    out = out.withColumn("cache_units", F.col("cache_units") * scale).withColumn("dup_misses", F.col("refs") - F.col("hits") - F.col("new_misses"))
    return out.select(
        *by, F.lit(mode).alias("mode"), F.col("cache_units").cast("long").alias("cache_units"), "refs", "hits", "dup_misses", "new_misses", "unit_loads",
        F.round(F.col("hits") / F.col("refs"), 6).alias("hit_ratio"), F.round(F.col("hits") / F.nullif(F.col("hits") + F.col("dup_misses"), F.lit(0)), 6).alias("duplicates_identified"),
    )


def write_lru(trace: DataFrame, sizes: list[int], stream: str = "dataset", k: int = 1, **options) -> DataFrame:
    return curve(distances(trace, "fp", stream, k), _scaled(sizes, k), "write", scale=k, **options)


def write_locality(trace: DataFrame, sizes: list[int], stream: str = "dataset", unit: str = "container_id", k: int = 1, **options) -> DataFrame:
    return curve(distances(trace, unit, stream, k), _scaled(sizes, k), "write", scale=k, **options)


def read_lru(trace: DataFrame, sizes: list[int], stream: str = "dataset", k: int = 1, **options) -> DataFrame:
    return curve(distances(trace, "fp", stream, k), _scaled(sizes, k), "read", scale=k, **options)


def read_locality(trace: DataFrame, sizes: list[int], stream: str = "dataset", unit: str = "container_id", k: int = 1, **options) -> DataFrame:
    return curve(distances(trace, unit, stream, k), _scaled(sizes, k), "read", scale=k, **options)


def _scaled(sizes: list[int], k: int) -> list[int]:
    return sorted({max(1, s // k) for s in sizes})


def ceiling(trace: DataFrame, stream: str = "dataset") -> DataFrame:
    """Most write hits of the last interval: all but first appearances."""
    rows = trace.join(trace.groupBy(stream).agg(F.max("interval").alias("interval")), [stream, "interval"], "left_semi")
    return rows.groupBy(stream).agg(F.count("*").alias("refs"), F.sum(F.col("first_ref").cast("long")).alias("uniques")).withColumn("ceiling", F.round(1 - F.col("uniques") / F.col("refs"), 6))


def loads(hits: DataFrame, unit_bytes: int, requested: str = "refs", ref_bytes: int = 8192) -> DataFrame:
    """Bytes loaded over bytes requested."""
    return hits.withColumn("read_amplification", F.round(F.col("unit_loads") * unit_bytes / (F.col(requested) * ref_bytes), 6))


def sweep_sizes(spark: SparkSession, unit_bytes: int, low: int, high: int) -> DataFrame:
    """Cache sizes in bytes by powers of two from low to high, and in whole units; sizes under a unit are left out."""
    steps = max(1, (high // low).bit_length())
    sizes = spark.range(steps).select((F.lit(low) * F.pow(F.lit(2), "id")).cast("long").alias("cache_bytes"))
    return sizes.withColumn("cache_units", F.floor(F.col("cache_bytes") / unit_bytes)).where((F.col("cache_units") >= 1) & (F.col("cache_bytes") <= high))


def unit_bytes(mode: str, unit: str, refs_per_unit: int = 512, container: int = 4 << 20, region: int = 128 << 10, chunk: int = 8192) -> int:
    """Memory of a cached unit: fingerprints on writes, data on reads."""
    if mode == "write":
        return FINGERPRINT_BYTES * (1 if unit == "fp" else refs_per_unit)
    return {"fp": chunk, "region_id": region}.get(unit, container)


def size_for(hits: DataFrame, target: float, by: tuple[str, ...] = ("stream",)) -> DataFrame:
    """The smallest cache that reaches share ``target`` of the best hit ratio on its curve."""
    best = hits.groupBy(*by).agg(F.max("hit_ratio").alias("best"))
    return hits.join(best, list(by)).where(F.col("hit_ratio") >= F.col("best") * target).groupBy(*by).agg(F.min("cache_units").alias("cache_units"), F.first("best").alias("best"))


def replay(rows: DataFrame, capacity: int, policy: str = "lru") -> DataFrame:
    """Adds hit by simulating one cache size per stream: lru, fifo, opt (farthest next use) or infinite."""
    names = rows.columns

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        units, hits = pdf["unit"].tolist(), []
        if policy == "opt":
            nxt, last = [0] * len(units), {}
            for i in range(len(units) - 1, -1, -1):
                nxt[i], last[units[i]] = last.get(units[i], len(units) + i), i
            held: dict = {}
            farthest: list[tuple[int, int, object]] = []  # next uses, stale ones too
            for i, u in enumerate(units):
                hits.append(u in held)
                held[u] = nxt[i]
                heapq.heappush(farthest, (-nxt[i], i, u))
                while len(held) > capacity:
                    use, _, old = heapq.heappop(farthest)
                    if held.get(old) == -use:
                        del held[old]
        else:
            cache: OrderedDict = OrderedDict()
            for u in units:
                hits.append(u in cache)
                if u in cache:
                    if policy == "lru":
                        cache.move_to_end(u)
                else:
                    cache[u] = True
                    if policy != "infinite" and len(cache) > capacity:
                        cache.popitem(last=False)
        return pdf.assign(hit=hits)[[*names, "hit"]]

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.schema) + ", hit boolean"
    return rows.groupBy("stream").applyInPandas(run, schema)


def sampled_index(trace: DataFrame, capacity: int, k: int = 16, stream: str = "dataset", unit: str = "container_id") -> DataFrame:
    """Hits when only one fingerprint in ``k`` is indexed and its hit loads the whole unit into an LRU cache."""
    rows = trace.select(F.col(stream).alias("stream"), "seq", F.col(unit).alias("unit"), "first_ref", one_in(F.col("fp"), k).alias("hook"))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # Rows come by stream and in order: what is held is the cache and one stream's counts.
        now, refs, duplicates, hits = None, 0, 0, 0
        cache: OrderedDict = OrderedDict()
        row = lambda: pd.DataFrame({"stream": [now], "refs": [refs], "duplicates": [duplicates], "hits": [hits]})
        for pdf in parts:
            for name, first, unit_id, hook in zip(pdf["stream"].tolist(), pdf["first_ref"].tolist(), pdf["unit"].tolist(), pdf["hook"].tolist()):
                if name != now:
                    if refs:
                        yield row()
                    now, refs, duplicates, hits, cache = name, 0, 0, 0, OrderedDict()
                refs += 1
                duplicates += not first
                if first:
                    cache[unit_id] = True  # being written, hence in memory
                elif unit_id in cache:
                    hits += 1
                elif hook:
                    cache[unit_id] = True
                else:
                    continue
                cache.move_to_end(unit_id)
                if len(cache) > capacity:
                    cache.popitem(last=False)
        if refs:
            yield row()

    kind = rows.schema["stream"].dataType.simpleString()
    ordered = rows.repartition("stream").sortWithinPartitions("stream", "seq").select("stream", "unit", "first_ref", "hook")
    return ordered.mapInPandas(run, f"stream {kind}, refs long, duplicates long, hits long")

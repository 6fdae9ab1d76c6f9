"""Cutting file content into chunks: content-defined, fixed-size, and in SQL functions."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 32
#: Bytes hashed at a time, bytes held of a file that comes in parts, and rows of a batch.
STRETCH, HELD, ROWS = 1 << 15, 1 << 21, 1 << 16
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def window_hashes(data: np.ndarray) -> np.ndarray:
    """A mixed hash of the WINDOW bytes that end at each position, by doubling partial sums."""
    h = (data.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    span = 1
    while span < WINDOW:
        power = np.uint64(pow(int(_MULTIPLIER), span, 1 << 64))
        h[span:] += h[:-span] * power
        span *= 2
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def cuts(data: bytes, avg: int, low: int | None = None, high: int | None = None) -> list[int]:
    """Ends of chunks: from each start, after the byte of highest hash among those that make low..high bytes."""
    low, high = low or max(1, avg // 2), high or avg + avg // 2
    n = len(data)
    if not n:
        return []
    hashes = window_hashes(np.frombuffer(data, np.uint8))
    out, at = [], 0
    while n - at > low:
        end = min(n, at + high)
        at += low + int(np.argmax(hashes[at + low - 1 : end]))
        out.append(at)
    if at < n:
        out.append(n)
    return out


def _hashes(data: np.ndarray) -> np.ndarray:
    """window_hashes in stretches that stay in a processor's cache."""
    out = np.empty(len(data), np.uint64)
    for at in range(0, len(data), STRETCH):
        before = min(at, WINDOW - 1)
        out[at : at + STRETCH] = window_hashes(data[at - before : at + STRETCH])[before:]
    return out


def _span(avg: int, low: int | None = None, high: int | None = None) -> tuple[int, int]:
    return low or max(1, avg // 2), high or avg + avg // 2


def _follow(hashes: np.ndarray, at: int, n: int, low: int, high: int, last: bool) -> list[int]:
    """Ends of chunks from ``at`` on, as ``cuts`` has them; unless these bytes are the last, only those that more bytes can't change."""
    out = []
    while n - at > low and (last or at + high <= n):
        at += low + int(hashes[at + low - 1 : min(n, at + high)].argmax())
        out.append(at)
    if last and at < n:
        out.append(n)
    return out


class _File:
    """A file whose content comes in parts: what of it isn't cut yet, and where the open chunk of each unit begins."""

    def __init__(self, key: list[pa.Array], units: int):
        self.key, self.parts, self.held, self.base = key, [], 0, 0
        self.at, self.pos = [0] * units, [0] * units

    def add(self, data: bytes) -> None:
        self.parts.append(data)
        self.held += len(data)

    def cut(self, spans: list[tuple[int, int]], last: bool) -> Iterator[tuple[int, memoryview, np.ndarray, list[int]]]:
        """Per unit: the held bytes, their hashes, and the bounds of its chunks inside them, the first chunk's start included."""
        data = memoryview(b"".join(self.parts))
        hashes = _hashes(np.frombuffer(data, np.uint8))
        for u, (low, high) in enumerate(spans):
            start = self.at[u] - self.base
            ends = _follow(hashes, start, len(data), low, high, last)
            if ends:
                yield u, data, hashes, [start, *ends]
                self.at[u], self.pos[u] = self.base + ends[-1], self.pos[u] + len(ends)
        # The bytes before an open chunk that its first windows reach back to stay.
        cut = max(0, min(self.at) - self.base - WINDOW + 1)
        self.parts, self.held, self.base = [bytes(data[cut:])], len(data) - cut, self.base + cut


def content_defined(files: DataFrame, content: str, avg: int | list[int], low: int | None = None, high: int | None = None, sub_avg: int | None = None, group: str | None = None, onward: tuple[Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], str] | None = None) -> DataFrame:
    """RECIPE rows of each file: file columns, pos, offset, size, fp, and sub-chunks as (fp, size) inside each chunk.

    Null content is an empty file, without rows. Without ``group`` each row is a
    file. With it, files come in parts: rows of equal file columns are one file,
    in their order, and a task holds all rows of a ``group``, one group after the
    other. Then no file is ever held whole. Several units in one pass: ``avg`` is a
    list, and rows get target_bytes. ``onward`` is a function that gets the rows where
    they are made, in order, and the schema of what it makes of them.
    """
    keys = [c for c in files.columns if c != content]
    units = avg if isinstance(avg, list) else [avg]
    spans = [_span(u, low, high) for u in units]
    inner = _span(sub_avg) if sub_avg else None
    enough = max(HELD, 4 * max(high for _, high in spans))

    def subs_of(data: memoryview, hashes: np.ndarray, start: int, end: int) -> list[int]:
        if inner[0] < WINDOW:  # windows that reach out of the chunk count
            return [start + e for e in cuts(data[start:end], sub_avg)]
        return _follow(hashes, start, end, *inner, True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names: list[list[pa.Array]] = []
        counts: list[int] = []
        target, pos, offset, size, fp = [], [], [], [], []
        subs, sub_fp, sub_size = [0], [], []

        def cut(file: _File, last: bool) -> None:
            for u, data, hashes, bounds in file.cut(spans, last):
                n = len(bounds) - 1
                names.append(file.key)
                counts.append(n)
                target.append(np.full(n, units[u], np.int32))
                pos.append(np.arange(file.pos[u], file.pos[u] + n))
                at = np.array(bounds)
                offset.append(at[:-1] + file.base)
                size.append(np.diff(at).astype(np.int32))
                for s, e in zip(bounds, bounds[1:]):
                    fp.append(hashlib.sha1(data[s:e]).hexdigest())
                    if inner:
                        b = s
                        for x in subs_of(data, hashes, s, e):
                            sub_fp.append(hashlib.sha1(data[b:x]).hexdigest())
                            sub_size.append(x - b)
                            b = x
                    subs.append(len(sub_fp))

        def ready() -> pa.RecordBatch:
            repeat = pa.array(np.repeat(np.arange(len(counts)), counts))
            fields = [pa.concat_arrays([k[i] for k in names]).take(repeat) for i in range(len(keys))]
            lists = pa.ListArray.from_arrays(pa.array(subs, pa.int32()), pa.StructArray.from_arrays([pa.array(sub_fp, pa.string()), pa.array(sub_size, pa.int32())], ["fp", "size"]))
            numbers = [pa.array(np.concatenate(x)) for x in ([target] if isinstance(avg, list) else []) + [pos, offset, size]]
            out = pa.RecordBatch.from_arrays([*fields, *numbers, pa.array(fp, pa.string()), lists], names=[*keys, *columns])
            for x in (names, counts, target, pos, offset, size, fp, sub_fp, sub_size):
                x.clear()
            subs[:] = [0]
            return out

        files: dict[tuple, _File] = {}
        now = None
        for batch in batches:
            columns_of = [batch.column(k) for k in keys]
            plain = [c.to_pylist() for c in columns_of]
            which = plain[keys.index(group)] if group else None
            for i, value in enumerate(batch.column(content)):
                if group and which[i] != now:
                    for file in files.values():
                        cut(file, True)
                    files, now = {}, which[i]
                key = tuple(c[i] for c in plain) if group else ()
                file = files.get(key)
                if file is None:
                    file = files[key] = _File([c.slice(i, 1) for c in columns_of], len(units))
                if value.is_valid:
                    file.add(value.as_py())
                if not group or file.held >= enough:
                    cut(file, not group)
                if not group:
                    files = {}
                if len(fp) + len(sub_fp) >= ROWS:
                    yield ready()
        for file in files.values():
            cut(file, True)
            if len(fp) + len(sub_fp) >= ROWS:
                yield ready()
        if fp:
            yield ready()

    columns = [*(["target_bytes"] if isinstance(avg, list) else []), "pos", "offset", "size", "fp", "subs"]
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in files.schema if f.name != content)
    more = "target_bytes int, " if isinstance(avg, list) else ""
    data = files.select(*keys, F.col(content).cast("binary").alias(content))
    if onward:
        then, made = onward
        return data.mapInArrow(lambda batches: then(run(batches)), made)
    return data.mapInArrow(run, f"{schema}, {more}pos long, offset long, size int, fp string, subs array<struct<fp:string,size:int>>")


def collect(files: DataFrame, content: str, avg: int, sub_avg: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Recipe, unique chunk metadata, and sub-chunks of unique chunks only."""
    rows = content_defined(files, content, avg, sub_avg=sub_avg)
    recipe = rows.drop("subs")
    chunks = rows.groupBy("fp").agg(F.first("size").alias("size"), F.first("subs").alias("subs"))
    subs = chunks.select(F.col("fp").alias("parent_fp"), F.posexplode("subs").alias("sub_pos", "s")).select("parent_fp", "sub_pos", F.col("s.fp").alias("fp"), F.col("s.size").alias("size"))
    return recipe, chunks.drop("subs"), subs


def fixed(files: DataFrame, content: str, size: int) -> DataFrame:
    """Chunks of one size (the last shorter), in DataFrame functions."""
    data = F.coalesce(F.col(content).cast("binary"), F.lit(b""))
    starts = F.when(F.octet_length(data) > 0, F.sequence(F.lit(0), F.octet_length(data) - 1, F.lit(size)))
    rows = files.withColumn("_d", data).select(*[c for c in files.columns if c != content], "_d", F.posexplode(starts).alias("pos", "offset"))
    piece = F.substring("_d", F.col("offset") + 1, F.lit(size))
    return rows.withColumn("size", F.octet_length(piece)).withColumn("fp", F.sha1(piece)).withColumn("pos", F.col("pos").cast("long")).withColumn("offset", F.col("offset").cast("long")).drop("_d")


def window_hash_words(files: DataFrame, content: str, mask: str = "0") -> DataFrame:
    """Content-defined cuts in SQL functions: a piece ends after each word whose md5 starts with ``mask``."""
    words = F.split(F.coalesce(F.col(content), F.lit("")), " ")
    keys = [c for c in files.columns if c != content]
    marked = files.select(*keys, F.posexplode(F.transform(words, lambda w: F.struct(w.alias("w"), F.md5(w).startswith(mask).alias("cut")))).alias("at", "x"))
    from pyspark.sql import Window

    before = Window.partitionBy(*keys).orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    piece = F.coalesce(F.sum(F.col("x.cut").cast("int")).over(before), F.lit(0))
    cut = marked.withColumn("pos", piece.cast("long")).groupBy(*keys, "pos").agg(F.array_sort(F.collect_list(F.struct("at", "x.w"))).alias("l"))
    text = F.array_join(F.transform("l", lambda x: x["w"]), " ")
    return cut.select(*keys, "pos", F.octet_length(text).cast("long").alias("size"), F.sha1(text).alias("fp"))

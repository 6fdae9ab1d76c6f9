"""Coarser dedup units rebuilt from fingerprints alone.

The cut that follows a start depends on that start only: it is the highest
fingerprint among the base chunks that end in [start + min, start + max].
A range-frame window finds it for every possible start at once; what remains is
to follow the pointers from each file's head, segment by segment. No window holds
a whole file: all are cut by segments of bytes, with the rows that a segment's
starts can reach beyond its end.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from hashlib import sha1
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SEGMENT = 1 << 26  # bytes of a file that one task follows
POSITIONS = 1 << 22  # positions of a recipe without offsets that one task sums
KEYS = ("dataset", "file_id")


def plan_unit(target: int, sub: int = 1024, native: int = 8192) -> str:
    """Which stored level a target is rebuilt from: itself, sub-chunks below the native size, native chunks above."""
    if target in (sub, native):
        return "sub" if target == sub else "native"
    return "sub" if target < native else "native"


def offsets(recipe: DataFrame) -> DataFrame:
    """Adds end, the offset after each base chunk of its file: from the chunk's offset, or by sums over blocks of positions."""
    if "offset" in recipe.columns:
        return recipe.withColumn("end", (F.col("offset") + F.col("size")).cast("long"))
    rows = recipe.withColumn("_b", F.floor(F.col("pos") / POSITIONS))
    before = Window.partitionBy(*KEYS).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    blocks = rows.groupBy(*KEYS, "_b").agg(F.sum("size").alias("_s")).select(*KEYS, "_b", F.coalesce(F.sum("_s").over(before), F.lit(0)).alias("_o"))
    inside = F.sum("size").over(Window.partitionBy(*KEYS, "_b").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("_i", inside).join(blocks, [*KEYS, "_b"]).withColumn("end", (F.col("_o") + F.col("_i")).cast("long")).drop("_b", "_i", "_o")


def _preference(select: str, fp: Column, end: Column, target: int, start: Column) -> Column:
    """What the chosen break point maximises; ties go to the earliest."""
    if select == "max_fp":
        return F.struct(fp.alias("k"), (-end).alias("e"))
    if select == "max_hash":
        return F.struct(F.sha1(fp).alias("k"), (-end).alias("e"))
    if select == "last":
        return F.struct(end.alias("k"), (-end).alias("e"))
    raise ValueError(select)


def next_pointer(recipe: DataFrame, target: int, low: int | None = None, high: int | None = None, candidates: str = "inclusive", select: str = "max_fp", segment: int = SEGMENT) -> DataFrame:
    """(file, seg, at, next, size, fp) for every possible start ``at``: 0, and each base end with its chunk.

    ``next`` is -1 where nothing ends the minimum or more after a start: what is
    left of the file is its last unit. One shuffle, by (file, segment).
    """
    low, high = low or target // 2, high or target + target // 2
    rows = offsets(recipe).select(*KEYS, "fp", F.col("size").cast("long").alias("size"), "end")
    # A chunk is copied to every segment with starts that it can end: those high bytes before, or a whole large chunk before.
    own = F.floor(F.col("end") / segment)
    reach = F.greatest(F.least(F.col("end") - high, F.col("end") - F.col("size") - low), F.lit(0))
    first = F.least(F.floor(reach / segment), own)
    place = lambda seg, end, chunk: F.struct(seg.alias("seg"), end.alias("at"), chunk.alias("chunk"))
    copies = F.transform(F.sequence(first, own), lambda x: place(x, F.col("end"), F.lit(True)))
    head = F.array(place(F.lit(0).cast("long"), F.lit(0).cast("long"), F.lit(False)))  # of the file's first bytes
    is_first = (F.col("end") == F.col("size")) & (F.col("size") > 0)
    both = rows.select(*KEYS, "fp", "size", own.alias("_own"), F.explode(F.when(is_first, F.concat(head, copies)).otherwise(copies)).alias("c")).select(*KEYS, "fp", "size", "_own", "c.*")
    w = Window.partitionBy(*KEYS, "seg").orderBy("at")
    frame = w.rangeBetween(low, high)
    of_chunks = lambda c: F.when(F.col("chunk"), c)
    if select == "min_fp":
        best = F.min(of_chunks(F.struct(F.col("fp").alias("k"), F.col("at").alias("e")))).over(frame)["e"]
    elif select == "closest_to_target":
        inner, outer = F.max(of_chunks(F.col("at"))).over(w.rangeBetween(low, target)), F.min(of_chunks(F.col("at"))).over(w.rangeBetween(target, high))
        best = F.when(outer.isNull() | (F.col("at") + target - inner <= outer - F.col("at") - target), inner).otherwise(outer)
    else:
        best = -F.max(of_chunks(_preference(select, F.col("fp"), F.col("at"), target, F.col("at")))).over(frame)["e"]
    # Backwards the frame grows row by row; forwards each row would scan all that follow it.
    backwards = Window.partitionBy(*KEYS, "seg").orderBy(F.col("at").desc())
    beyond = F.min(of_chunks(F.col("at"))).over(backwards.rangeBetween(Window.unboundedPreceding, -low))
    found = both.withColumns({"best": best, "reach": beyond}).where(~F.col("chunk") | (F.col("seg") == F.col("_own")))
    if candidates == "exclusive":  # the chunk that reaches the minimum is no candidate unless it is the only one
        found = _exclusive(found.drop("best"), rows, high)
    return found.select(*KEYS, "seg", "at", F.coalesce("best", "reach", F.lit(-1).cast("long")).alias("next"), of_chunks(F.col("size")).alias("size"), of_chunks(F.col("fp")).alias("fp"))


def _exclusive(starts: DataFrame, rows: DataFrame, high: int) -> DataFrame:
    """Starts with the best end after their reach: an interval join inside each file, bucketed by the span of the maximum."""
    points = rows.select(*KEYS, F.col("end").alias("e"), F.col("fp").alias("k")).withColumn("b", F.floor(F.col("e") / high))
    near = starts.select(*KEYS, "at", "reach").withColumn("b", F.explode(F.array(F.floor(F.col("at") / high), F.floor(F.col("at") / high) + 1)))
    joined = near.join(points, [*KEYS, "b"]).where((F.col("e") > F.col("reach")) & (F.col("e") <= F.col("at") + high))
    best = joined.groupBy(*KEYS, "at").agg((-F.max(F.struct("k", (-F.col("e")).alias("e")))["e"]).alias("best"))
    return starts.join(best, [*KEYS, "at"], "left")


def walk(pointers: DataFrame, segment: int = SEGMENT, long_files: bool = True) -> DataFrame:
    """Base chunks (file, end, size, fp) with the end of the unit that holds them, -1 for a file's last.

    Files are cut into segments. Each segment maps its possible entries (the ends
    of pointers that begin in an earlier one) to exits; the maps of a file are
    composed, then each segment is followed once from its true entry. Without
    files of several segments, all are entered at 0.
    """
    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in pointers.schema if f.name in KEYS)

    def follow(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # Rows come in the order of their offsets. A unit is one search, and the state one number: where the open unit ends.
        key, cur = None, 0
        for pdf in parts:
            if not len(pdf):
                continue
            at, to, entry = (pdf[c].to_numpy() for c in ("at", "next", "entry"))
            change = np.zeros(len(pdf), bool)
            for c in ("dataset", "file_id", "seg"):
                x = pdf[c].to_numpy()
                change[1:] |= x[1:] != x[:-1]
            begins = np.flatnonzero(np.r_[True, change[1:]])
            unit = np.empty(len(pdf), np.int64)
            for begin, end in zip(begins, np.r_[begins[1:], len(pdf)]):
                mine = (pdf["dataset"].iat[begin], pdf["file_id"].iat[begin], pdf["seg"].iat[begin])
                if mine != key:
                    key, cur = mine, entry[begin]
                i = begin
                while cur >= 0:
                    j = i + int(np.searchsorted(at[i:end], cur, side="right"))
                    unit[i:j] = cur  # chunks that end up to there
                    if j == i or at[j - 1] != cur:
                        i = j
                        break
                    i, cur = j, to[j - 1]
                unit[i:end] = cur
            yield pd.DataFrame({"dataset": pdf["dataset"], "file_id": pdf["file_id"], "end": at, "size": pdf["size"], "fp": pdf["fp"], "unit": unit})[pdf["fp"].notna().to_numpy()]

    out = f"{kinds}, end long, size long, fp string, unit long"
    order = (*KEYS, "seg", "at")
    if not long_files:
        ready = pointers.withColumn("entry", F.lit(0).cast("long"))
        return ready.repartition(*KEYS, "seg").sortWithinPartitions(*order).select("dataset", "file_id", "seg", "at", "next", "entry", "size", "fp").mapInPandas(follow, out)

    def exits(pdf: pd.DataFrame) -> pd.DataFrame:
        end = (int(pdf["seg"].iloc[0]) + 1) * segment
        pdf = pdf.sort_values("at", ascending=False)
        to: dict[int, int] = {}
        rows = []
        for at, nxt, entered in zip(pdf["at"], pdf["next"], pdf["entered"]):
            to[at] = to.get(nxt, nxt) if nxt < end else nxt
            if entered or at == 0:
                rows.append((at, to[at]))
        first = pdf.iloc[0]
        return pd.DataFrame({"dataset": first["dataset"], "file_id": first["file_id"], "at": [r[0] for r in rows], "exit": [r[1] for r in rows]})

    def entries(pdf: pd.DataFrame) -> pd.DataFrame:
        to, at, found = dict(zip(pdf["at"], pdf["exit"])), 0, []
        while at in to:
            found.append(at)
            at = to[at]
        return pd.DataFrame({"dataset": pdf["dataset"].iloc[0], "file_id": pdf["file_id"].iloc[0], "entry": found})

    # Only files of several segments need maps: every file's first segment is entered at 0.
    long = pointers.where("seg > 0").select(*KEYS).distinct()
    over = pointers.select(*KEYS, "seg", "at", "next").join(long, list(KEYS), "left_semi")
    entered = over.select(*KEYS, F.floor(F.col("next") / segment).alias("to"), F.col("next").alias("at"), "seg").where("to > seg").select(*KEYS, F.col("to").alias("seg"), "at", F.lit(True).alias("entered")).distinct()
    marked = over.join(entered, [*KEYS, "seg", "at"], "left").withColumn("entered", F.coalesce("entered", F.lit(False)))
    maps = marked.groupBy(*KEYS, "seg").applyInPandas(exits, f"{kinds}, at long, exit long")
    starts = maps.groupBy(*KEYS).applyInPandas(entries, f"{kinds}, entry long").withColumn("seg", F.floor(F.col("entry") / segment))
    # A segment that no unit begins in lies inside one: it has the next entry's end. One row per segment of long files.
    ahead = Window.partitionBy(*KEYS).orderBy("seg").rowsBetween(0, Window.unboundedFollowing)
    segments = over.select(*KEYS, "seg").distinct().join(starts, [*KEYS, "seg"], "left").select(*KEYS, "seg", F.coalesce(F.min("entry").over(ahead), F.lit(-1).cast("long")).alias("entry"))
    ready = pointers.join(segments, [*KEYS, "seg"], "left").withColumn("entry", F.coalesce("entry", F.lit(0).cast("long")))
    return ready.repartition(*KEYS, "seg").sortWithinPartitions(*order).select("dataset", "file_id", "seg", "at", "next", "entry", "size", "fp").mapInPandas(follow, out)


def emit(chunks: DataFrame) -> DataFrame:
    """MCHUNK rows: each unit's bounds, members, and SHA-1 over its members' fingerprints in order; pos is the unit's start."""
    members = F.transform(F.array_sort(F.collect_list(F.struct("end", "fp"))), lambda x: x["fp"])
    rows = chunks.groupBy(*KEYS, "unit").agg(F.max("end").alias("end"), F.sum("size").alias("size"), F.count("*").alias("n_members"), F.sha1(F.array_join(members, "")).alias("fp"))
    start = F.col("end") - F.col("size")
    return rows.select(*KEYS, start.alias("pos"), start.alias("start"), "end", "size", "n_members", "fp")


def merge(recipe: DataFrame, target: int, low: int | None = None, high: int | None = None, candidates: str = "inclusive", select: str = "max_fp", within_parent: bool = False, segment: int = SEGMENT) -> DataFrame:
    """Units of about ``target`` bytes from base chunks (dataset, file_id, pos, size, fp, and offset where known).

    ``within_parent`` keeps units inside native chunks: it needs parent_pos.
    Chunks without fingerprint are left out.
    """
    size = F.col("size").cast("long").alias("size")
    if within_parent:
        rows = recipe.select("dataset", F.concat_ws("/", "file_id", "parent_pos").alias("file_id"), "pos", size, "fp")
    else:
        rows = recipe.select(*KEYS, "pos", size, "fp", *[c for c in recipe.columns if c == "offset"])
    # Whether any file is longer than a segment decides the plan: one sum per file, or the largest offset.
    longest = F.max(F.col("offset") + F.col("size")) if "offset" in rows.columns else F.max("_s")
    sizes = rows if "offset" in rows.columns else rows.groupBy(*KEYS).agg(F.sum("size").alias("_s"))
    long_files = (sizes.agg(longest).first()[0] or 0) >= segment
    return emit(walk(next_pointer(rows, target, low, high, candidates, select, segment), segment, long_files))


def _highest(levels: list[np.ndarray], lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Largest of levels[0] in each range [lo, hi), none of them empty; levels[k] holds the largest of every 2**k in a row and is added as needed."""
    k = np.frexp(hi - lo)[1] - 1
    while len(levels) <= k.max(initial=0):
        half = 1 << (len(levels) - 1)
        levels.append(np.maximum(levels[-1][:-half], levels[-1][half:]))
    out = np.empty(len(lo), np.int64)
    for level in np.unique(k):
        at = k == level
        out[at] = np.maximum(levels[level][lo[at]], levels[level][hi[at] - (1 << level)])
    return out


def _next_units(size: np.ndarray, ends: np.ndarray, stop: np.ndarray, levels: list[np.ndarray], low: int, high: int, opened: np.ndarray) -> np.ndarray:
    """First row after the unit that begins at each row, as ``merge`` cuts by max_fp; -1 where rows still to come may change it.

    ``ends`` runs over all files, ``stop`` is the row after each row's file,
    ``opened`` marks rows of files that may go on.
    """
    n = len(size)
    start = ends - size
    lo, hi = np.minimum(np.searchsorted(ends, start + low), stop), np.minimum(np.searchsorted(ends, start + high, side="right"), stop)
    cut = np.minimum(lo, n - 1)
    some = np.flatnonzero(hi > lo)
    cut[some] = n - 1 - _highest(levels, lo[some], hi[some]) % n
    # Empty chunks at a cut belong to the unit before it, those that a file begins with are a unit.
    after = np.where(size > 0, ends[cut], start)
    out = np.minimum(np.searchsorted(ends, after, side="right"), stop)
    rest = (lo >= stop) & (size > 0)
    out[rest] = stop[rest]
    unsure = rest | (ends[stop - 1] <= np.where(size > 0, np.maximum(after, start + high), start))
    out[opened & unsure] = -1
    return out


def _digests(fp: pa.Array, starts: np.ndarray, stops: np.ndarray) -> list[bytes]:
    """SHA-1 over the fingerprints of rows [start, stop): they lie one after the other in their buffer, where nulls take no byte."""
    at, data = np.frombuffer(fp.buffers()[1], np.int32)[fp.offset : fp.offset + len(fp) + 1], memoryview(fp.buffers()[2] or b"")
    return [sha1(data[x:y]).digest() for x, y in zip(at[starts].tolist(), at[stops].tolist())]


def _cut_sizes(size: np.ndarray, fp: pa.Array, head: np.ndarray, opened: np.ndarray, bounds: dict[int, tuple[int, int] | None], begins: dict[int, list[int]], edges: list[int]) -> tuple[pa.Table, dict[int, list[int]]]:
    """Units of every bound of the rows of some files, one file after the other: (at: first row, of: its bounds as bits, size, fp), and where each walk stopped.

    ``head`` marks a file's first row, ``opened`` rows of files that may go on. A bound, by its bit,
    has a walk from each of its begins to the edge; it stops before where more rows may change it.
    """
    n = len(size)
    ends, heads = np.cumsum(size), np.flatnonzero(head)
    stop = np.append(heads, n)[np.searchsorted(heads, np.arange(n), side="right")]
    rank = pc.rank(fp, sort_keys="ascending", null_placement="at_start", tiebreaker="dense").to_numpy().astype(np.int64)
    levels = [rank * n + (n - 1 - np.arange(n))]  # of equal fingerprints the earliest
    units, stopped = [], {}
    for bit, bound in bounds.items():
        if bound is None:
            starts, stopped[bit] = np.concatenate([np.arange(x, edge) for x, edge in zip(begins[bit], edges)]), edges
            nexts = starts + 1
        else:
            to = _next_units(size, ends, stop, levels, *bound, opened)
            hops, found, stopped[bit] = to.tolist(), [], []
            for at, edge in zip(begins[bit], edges):
                while at < edge and hops[at] >= 0:
                    found.append(at)
                    at = hops[at]
                stopped[bit].append(at)
            starts = np.array(found, np.int64)
            nexts = to[starts]
        units.append((starts * (n + 1) + nexts, np.full(len(starts), 1 << bit)))
    keys, which = np.unique(np.concatenate([k for k, _ in units]), return_inverse=True)
    of = np.bincount(which, np.concatenate([b for _, b in units]), len(keys)).astype(np.int64)
    valid = fp.is_valid().to_numpy(zero_copy_only=False)
    members, held_bytes = np.append(0, np.cumsum(valid)), np.append(0, np.cumsum(np.where(valid, size, 0)))
    s, e = keys // (n + 1), keys % (n + 1)
    kept = members[e] > members[s]
    s, e, of = s[kept], e[kept], of[kept]
    alike = np.lexsort((held_bytes[e] - held_bytes[s], of))  # rows that differ by fingerprint only take less in a shuffle
    s, e, of = s[alike], e[alike], of[alike]
    digests = _digests(fp, s, e)
    if (size == 0).any():  # of chunks that end together, which one unit holds, the order is by fingerprint, as in emit
        several, by_end = np.flatnonzero(e - s > 1), fp.take(pa.array(np.lexsort((rank, ends, np.cumsum(head)))))
        for i, digest in zip(several.tolist(), _digests(by_end, s[several], e[several])):
            digests[i] = digest
    return pa.table({"at": s, "of": of, "size": held_bytes[e] - held_bytes[s], "fp": pa.array(digests, pa.binary())}), stopped


def _counted(units: pa.Table, dataset: pa.Array) -> list[pa.RecordBatch]:
    """Equal units as one row with their number n."""
    rows = units.append_column("dataset", dataset).group_by(["dataset", "of", "size", "fp"]).aggregate([([], "count_all")]).rename_columns({"count_all": "n"})
    return rows.select(["dataset", "of", "size", "n", "fp"]).to_batches()


def _bounds(targets: list[int], native: int | None) -> dict[int, tuple[int, int] | None]:
    """Bounds of a unit's size by the target's bit; base chunks stay as they are at their own."""
    return {i: None if t == native else (t // 2, t + t // 2) for i, t in enumerate(targets)}


def merge_sizes(recipe: DataFrame, targets: list[int], native: int | None = None, order: tuple[str, ...] = ("pos",)) -> DataFrame:
    """The units that ``merge`` makes at each of ``targets``, all from one pass over files in ``order``: (dataset, of, size, n, fp).

    Bit i of ``of`` is set where the unit is one of targets[i]: a unit common to
    several targets is one row, and equal ones of a batch are one row with their
    number n. At the ``native`` target base chunks stay as they are. Equal units have
    equal fp (SHA-1 as bytes). A file's chunks pass through one task one batch
    after the other; what is held is a batch and the longest unit.
    """
    bounds = _bounds(targets, native)
    rows = recipe.withColumn("_head", F.row_number().over(Window.partitionBy(*KEYS).orderBy(*order)) == 1).sortWithinPartitions(*KEYS, *order)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, begin = None, dict.fromkeys(bounds, 0)
        for batch in chain(batches, [None]):
            if batch is not None and not batch.num_rows:
                continue
            parts = [x for x in (held, batch) if x is not None]
            if not parts:
                continue
            table = pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
            n, head = table.num_rows, table["_head"].to_numpy(zero_copy_only=False)
            heads = np.flatnonzero(head)
            opened = np.arange(n) >= (n if batch is None else int(heads[-1]) if len(heads) else 0)
            units, stopped = _cut_sizes(table["size"].fill_null(0).to_numpy(), table["fp"].cast(pa.binary()), head, opened, bounds, {i: [x] for i, x in begin.items()}, [n])
            yield from _counted(units, table["dataset"].take(units["at"]))
            done = min(x for x, in stopped.values())
            held, begin = table.slice(done) if done < n else None, {i: x - done for i, (x,) in stopped.items()}

    kind = recipe.schema["dataset"].dataType.simpleString()
    return rows.select("dataset", "_head", F.col("size").cast("long").alias("size"), "fp").mapInArrow(cut, f"dataset {kind}, of long, size long, n long, fp binary")


class _Level:
    """Base chunks of one level of files that come in parts: of each file the rows that aren't cut at every bound yet."""

    def __init__(self, bounds: dict[int, tuple[int, int] | None]):
        self.bounds, self.held = bounds, {}

    def cut(self, new: dict, last: bool = False) -> pa.Table | None:
        """Units of ``new`` rows, (fingerprints, sizes) of each file, and held ones, as far as more rows can't change them; of all that is held if these are the ``last``."""
        rows = {f: [x for x in (self.held.get(f, (None,))[:2], new.get(f)) if x and x[0] is not None and len(x[1])] for f in ([*self.held, *(f for f in new if f not in self.held)] if last else new)}
        files = [f for f, pieces in rows.items() if pieces and (last or len(new[f][1]))]
        if not files or not self.bounds:
            return None
        counts = [sum(len(size) for _, size in rows[f]) for f in files]
        edges = np.cumsum(counts).tolist()
        first = [e - c for e, c in zip(edges, counts)]
        fp, size = pa.concat_arrays([x for f in files for x, _ in rows[f]]), np.concatenate([x for f in files for _, x in rows[f]])
        head = np.zeros(len(size), bool)
        head[first] = True
        open_at = lambda f, i: self.held[f][2][i] if f in self.held else 0
        begins = {i: [x + open_at(f, i) for f, x in zip(files, first)] for i in self.bounds}
        units, stopped = _cut_sizes(size, fp, head, np.full(len(size), not last), self.bounds, begins, edges)
        for k, f in enumerate(files):
            done = min(x[k] for x in stopped.values())
            self.held[f] = fp.slice(done, edges[k] - done), size[done : edges[k]], {i: x[k] - done for i, x in stopped.items()}
        return units


def parts_merger(targets: list[int], sub: int, native: int, kind: str = "string") -> tuple[Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], str]:
    """``merge_sizes`` of the chunks and sub-chunks that ``chunking.content_defined`` makes of files in parts, as its ``onward``; ``kind`` is the type of dataset.

    A task has all chunks of a dataset, whose files may alternate, one dataset after the
    other. Every target is merged from the level that ``plan_unit`` names, from fingerprints
    and sizes only. What is held is a batch, and of each file of one dataset the longest
    unit: neither chunks nor sub-chunks are shuffled or written.
    """
    bounds = {"sub": {}, "native": {}}
    for own, at in (("sub", sub), ("native", native)):
        bounds[own] = {i: b for i, b in _bounds(targets, at).items() if plan_unit(targets[i], sub, native) == own}

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, levels = None, {}

        def units(new: dict[str, dict], last: bool = False) -> Iterator[pa.RecordBatch]:
            for own, level in levels.items():
                found = level.cut(new.get(own, {}), last)
                if found is not None and len(found):
                    yield from _counted(found, now.take(pa.array(np.zeros(len(found), np.int64))))

        for batch in batches:
            dataset, file, size, fp, subs = (batch[c] for c in ("dataset", "file_id", "size", "fp", "subs"))
            which = dataset.dictionary_encode(null_encoding="encode").indices.to_numpy()
            runs = np.flatnonzero(np.r_[len(which) > 0, which[1:] != which[:-1]]).tolist()
            for begin, end in zip(runs, [*runs[1:], len(which)]):
                if now is None or dataset[begin].as_py() != now[0].as_py():
                    yield from units({}, True)
                    now, levels = dataset.slice(begin, 1), {own: _Level(b) for own, b in bounds.items() if b}
                names = file.slice(begin, end - begin).dictionary_encode()
                index = names.indices.to_numpy()
                new: dict[str, dict] = {own: {} for own in levels}
                for k, name in enumerate(names.dictionary.to_pylist()):
                    at = pa.array(begin + np.flatnonzero(index == k))
                    inner = subs.take(at).flatten() if "sub" in levels else None
                    for own, fps, sizes in (("native", fp.take(at), size.take(at)), *([("sub", inner.field("fp"), inner.field("size"))] if inner is not None else [])):
                        if own in levels:
                            new[own][name] = fps.cast(pa.binary()), sizes.cast(pa.int64()).fill_null(0).to_numpy()
                yield from units(new)
        yield from units({}, True)

    return cut, f"dataset {kind}, of long, size long, n long, fp binary"


def merge_fixed_count(recipe: DataFrame, k: int) -> DataFrame:
    """Every k base chunks of a file, whatever they hold."""
    unit = recipe.withColumn("mpos", F.floor(F.col("pos") / k))
    members = F.transform(F.array_sort(F.collect_list(F.struct("pos", "fp"))), lambda x: x["fp"])
    return unit.groupBy(*KEYS, "mpos").agg(F.sum("size").cast("long").alias("size"), F.count("*").alias("n_members"), F.sha1(F.array_join(members, "")).alias("fp")).withColumnRenamed("mpos", "pos")


def adaptive(recipe: DataFrame, small: DataFrame, large: DataFrame, bucket: int = 1 << 20) -> DataFrame:
    """Large units, but small ones inside large units that border a change between new and repeated data.

    ``small`` and ``large`` are MCHUNK rows of the same files, with seq for the
    global order. Overlaps are found by buckets of bytes, neighbours by their bounds.
    """
    first = large.groupBy("fp").agg(F.min("seq").alias("first_seq"))
    marked = large.join(first, "fp").withColumn("new", F.col("seq") == F.col("first_seq"))
    before = marked.select(*KEYS, F.col("end").alias("start"), F.col("new").alias("_before"))
    after = marked.select(*KEYS, F.col("start").alias("end"), F.col("new").alias("_after"))
    sides = marked.join(before, [*KEYS, "start"], "left").join(after, [*KEYS, "end"], "left")
    edge = F.col("new") & (F.coalesce(~F.col("_before"), F.lit(False)) | F.coalesce(~F.col("_after"), F.lit(False)))
    marked = sides.withColumn("edge", edge)
    kept = marked.where("not edge").select(*KEYS, "start", "end", "size", "fp")
    in_buckets = lambda rows: rows.withColumn("_b", F.explode(F.sequence(F.floor(F.col("start") / bucket), F.floor((F.col("end") - 1) / bucket))))
    s, e = in_buckets(small.where("size > 0")).alias("s"), in_buckets(marked.where("edge and size > 0")).alias("l")
    low, high = F.greatest("s.start", "l.start"), F.least("s.end", "l.end")
    # A pair that shares several buckets counts in the one where its overlap begins.
    inside = s.join(e, [*KEYS, "_b"]).where((low < high) & (F.floor(low / bucket) == F.col("_b")))
    # Small units that overlap an edge unit are clipped: no byte counts twice or gets lost.
    clip = high - low
    return kept.unionByName(inside.select(*KEYS, low.alias("start"), high.alias("end"), clip.alias("size"), F.when(clip == F.col("s.size"), F.col("s.fp")).otherwise(F.sha1(F.concat_ws("-", F.col("s.fp"), clip))).alias("fp")))

"""Near-duplicate documents: Jaccard join on word n-grams with prefix filters under several token orders.

Two documents of J >= t share a token among the first n - ceil(t n) + 1 of each
under *every* global order, and one more for each token that a prefix is longer.
Candidates must do so under three: all orders put tokens that are frequent by a
fixed-size count sketch last and differ in the hash that breaks ties. What passes is verified
exactly on 64-bit shingle hashes.

Copies (equal sets) become one node first. Within a block of candidates, links
to one leader are tried before links between different components, so a large
group of near copies is joined in about as many comparisons as it has members;
all remaining pairs of different components are then verified, so components
are exact. Null and empty texts have no shingles and stay alone. Repeated
doc_id rows are judged by their own text. Rows without doc_id link like others
but name no component; one of such rows alone has a null id. An empty table
gives none; other columns are left out.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stowage.llm.components import connected
from stowage.plans.durable import written

SKETCH_BITS, CHUNK = 21, 1 << 14
HIST, FULL = 128, 65_535
WORDS_KEPT, SLICE = 100_000, 500
BITMAP_BITS = 1 << 25
#: Odd multipliers: of the words in a shingle, and of the orders.
_C = np.uint64(0x9E3779B97F4A7C15)
_ORDERS = (np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9), np.uint64(0xD6E8FEB86659FD93))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > WORDS_KEPT:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def shingles(text: bytes | None, n: int, words: _Words) -> np.ndarray:
    """Sorted distinct hashes of the n-word shingles; a shorter text is one shingle, no words none."""
    found = text.lower().split() if text else []  # bytes: A-Z only, and exactly the six ASCII spaces
    if not found:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(words.__getitem__, found), np.uint64, len(found))
    k = min(n, len(h))
    acc = h[: len(h) - k + 1].copy()
    for i in range(1, k):
        acc = acc * _C + h[i : len(h) - k + 1 + i]
    return np.unique(_mix(acc + np.uint64(k)))


def _node(found: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(found.tobytes(), digest_size=8).digest(), "little", signed=True)


def prefix_size(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1


def long_prefix(n: int, percent: int) -> tuple[int, int]:
    """Size of a longer prefix, and how many of its tokens any linked set shares: one more token, one more shared."""
    more = (prefix_size(n, percent) - 1) // 2
    return prefix_size(n, percent) + more, 1 + more


def prefix(found: np.ndarray, counts: np.ndarray, order: int, percent: int) -> np.ndarray:
    """The first tokens of a set under one order, sorted: rare before frequent, ties by hash."""
    p, _ = long_prefix(len(found), percent)
    seen = counts[(found >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)]
    key = (seen.astype(np.uint64) << np.uint64(57)) | (_mix(found * _ORDERS[order]) >> np.uint64(7))
    return found[np.argsort(key)[:p]]


def _slices(parts: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Array, list[bytes | None]]]:
    """doc_id and texts of batches, in slices small enough that their texts and sets take little memory."""
    for batch in parts:
        for at in range(0, batch.num_rows, SLICE):
            piece = batch.slice(at, SLICE)
            yield piece.column("doc_id").cast(pa.int64()), piece.column("text").to_pylist()


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    """Arrays of hashes as one column of lists of longs."""
    offsets = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
    values = np.concatenate(arrays) if arrays else np.zeros(0, np.uint64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values.view(np.int64)))


def _batch(**columns: pa.Array) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))


def _members(n: int):
    long = pa.int64()

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, sketch = _Words(), np.zeros(1 << SKETCH_BITS, np.uint8)
        for ids, texts in _slices(parts):
            sizes, nodes = [], []
            for t in texts:
                found = shingles(t, n, words)
                slots = (found >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)
                sketch[slots] += sketch[slots] < 255  # two shingles of a text in one slot count once
                sizes.append(len(found))
                nodes.append(_node(found) if len(found) else None)
            k = len(sizes)
            yield _batch(doc_id=ids, n_shingles=pa.array(sizes, long), node=pa.array(nodes, long), chunk=pa.array(np.full(k, -1)), counts=pa.nulls(k, pa.binary()))
        for c in range(0, 1 << SKETCH_BITS, CHUNK):
            part = sketch[c : c + CHUNK]
            if part.any():
                yield _batch(doc_id=pa.nulls(1, long), n_shingles=pa.array([0], long), node=pa.nulls(1, long), chunk=pa.array([c // CHUNK], long), counts=pa.array([zlib.compress(part.tobytes(), 1)], pa.binary()))

    return run


def _add(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Sums of count chunks, one row per chunk and task."""
    total: dict[int, np.ndarray] = {}
    for pdf in parts:
        for c, b in zip(pdf["chunk"], pdf["counts"]):
            v = np.frombuffer(zlib.decompress(b), np.uint8).astype(np.uint32)
            total[c] = total[c] + v if c in total else v
    yield pd.DataFrame({"chunk": list(total), "counts": [v.tobytes() for v in total.values()]})


def _sketch(rows: DataFrame) -> np.ndarray:
    """Bit lengths of the corpus counts per slot: a fixed number of bytes whatever the corpus."""
    chunks = (1 << SKETCH_BITS) // CHUNK
    summed = rows.where("chunk >= 0").select("chunk", "counts").repartition(min(64, chunks), "chunk").mapInPandas(_add, "chunk long, counts binary")
    out = np.zeros(1 << SKETCH_BITS, np.uint32)
    for r in summed.toLocalIterator():
        out[r["chunk"] * CHUNK : (r["chunk"] + 1) * CHUNK] = np.frombuffer(r["counts"], np.uint32)
    return np.ceil(np.log2(out + 1.0)).astype(np.uint8)


def _only(docs: DataFrame, ids: DataFrame) -> tuple[DataFrame, Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]]:
    """Rows of ``docs`` that may be in ``ids``: by a semi join, or through a bitmap of fixed size while that is sparse.

    The bitmap is looked up by the function that comes with the rows, which the
    Python step that follows calls: a step of its own would be one more process per task.
    """
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(BITMAP_BITS)) + 1
    if ids.count() > BITMAP_BITS // 8:
        wanted = ids.select(F.col("doc_id").alias("_id"))
        return docs.join(wanted, docs["doc_id"].eqNullSafe(wanted["_id"]), "left_semi"), iter
    rows = ids.select(slot("doc_id").alias("s")).groupBy(F.bitmap_bucket_number("s").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("bits")).collect()
    bits = np.zeros(BITMAP_BITS // 8 + 4096, np.uint8)
    for r in rows:
        bits[(r["k"] - 1) * 4096 : r["k"] * 4096] = np.frombuffer(r["bits"], np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(bits)

    def held(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = shared.value
        for batch in parts:
            at = (batch.column("_k").to_numpy() - 1) * 32768 + batch.column("_p").to_numpy()
            yield batch.filter(pa.array((b[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1))

    return docs.withColumns({"_k": F.bitmap_bucket_number(slot("doc_id")), "_p": F.bitmap_bit_position(slot("doc_id"))}), held


def _shared(spread: DataFrame, percent: int) -> DataFrame:
    """Of (token, node, n), the rows whose token occurs in another set of a size that can link, of nodes with enough such tokens."""
    rows = spread.repartition("token").distinct()
    order = Window.partitionBy("token").orderBy("n", "node")
    below, above = F.lag("n").over(order), F.lead("n").over(order)
    near = F.coalesce(below * 100 >= F.col("n") * percent, F.lit(False)) | F.coalesce(F.col("n") * 100 >= above * percent, F.lit(False))
    rows = written(rows.withColumn("near", near).where("near").drop("near"), "shared")
    allowed = F.col("n") - F.ceil(F.col("n") * percent / 100)  # as in prefix_size, less one
    enough = rows.groupBy("node", "n").agg(F.count("*").alias("k")).where(F.col("k") >= 1 + F.floor(allowed / 2)).select("node")
    return rows.join(enough, "node", "left_semi")


def histogram(found: np.ndarray) -> np.ndarray:
    """Shingles per bin, at most FULL."""
    return np.minimum(np.bincount((found & np.uint64(HIST - 1)).astype(np.int64), minlength=HIST), FULL).astype(np.uint16)


def may_link(x: np.ndarray, y: np.ndarray, percent: int) -> np.ndarray:
    """Which rows of histograms can belong to linked sets; full bins bound nothing."""
    full = (x == FULL).any(axis=1) | (y == FULL).any(axis=1)
    x, y = x.astype(np.int64), y.astype(np.int64)
    common, total = np.minimum(x, y).sum(axis=1), x.sum(axis=1) + y.sum(axis=1)
    return full | (100 * common >= percent * (total - common))


def _verify(pairs: DataFrame, sets: DataFrame, texts: DataFrame, reps: DataFrame, n: int, percent: int) -> DataFrame:
    """Pairs (a, b) of nodes that link: by a histogram bound first, then exactly."""
    part = pairs.select("a", "b")
    for side in ("a", "b"):
        part = part.join(sets.select(F.col("node").alias(side), F.col("hist").alias(f"h{side}")), side)

    def bound(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            if len(pdf):
                pdf = pdf[may_link(*(np.frombuffer(b"".join(pdf[c]), np.uint16).reshape(-1, HIST) for c in ("ha", "hb")), percent)]
            yield pdf[["a", "b"]]

    close = written(part.mapInPandas(bound, "a long, b long"), "close")
    needed = close.select(F.col("a").alias("node")).union(close.select("b")).distinct()

    def tokens(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Words()
        for _, some in _slices(held(parts)):
            found = [shingles(t, n, words) for t in some]
            yield _batch(node=pa.array([_node(x) for x in found], pa.int64()), tokens=_lists(found))

    ids = reps.join(needed, "node", "left_semi").select(F.col("rep").alias("doc_id"))
    some_texts, held = _only(texts.where("length(text) > 0"), ids)
    arrays = some_texts.mapInArrow(tokens, "node long, tokens array<long>")
    arrays = written(arrays.join(needed, "node", "left_semi").dropDuplicates(["node"]), "arrays")
    full = close.join(arrays.select(F.col("node").alias("b"), F.col("tokens").alias("tb")), "b").join(arrays.select(F.col("node").alias("a"), F.col("tokens").alias("ta")), "a")

    # Decided in the JVM, pair by pair: batches of pairs of large sets would not fit a Python worker.
    common = F.size(F.array_intersect("ta", "tb")).cast("long")
    return full.withColumn("common", common).where(F.col("common") * 100 >= (F.size("ta") + F.size("tb") - F.col("common")) * percent).select("a", "b")


def link(docs: DataFrame, n: int = 3, percent: int = 90) -> DataFrame:
    """doc_id, n_shingles and component_id of every row of ``docs`` (doc_id, text and any others)."""
    spark = docs.sparkSession
    texts = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    rows = written(texts.mapInArrow(_members(n), "doc_id long, n_shingles long, node long, chunk long, counts binary"), "shingles")
    members = rows.where("chunk < 0").select("doc_id", "n_shingles", "node")
    counts = spark.sparkContext.broadcast(_sketch(rows))
    reps = written(members.where("node is not null").groupBy("node").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n_shingles").alias("n")), "nodes")

    def first_prefix(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, seen = _Words(), set()
        for _, some in _slices(parts):
            tokens, nodes, sizes, places = [], [], [], []
            for t in some:
                found = shingles(t, n, words)
                if len(found) and (node := _node(found)) not in seen:  # copies in one task count once
                    if len(seen) > WORDS_KEPT:
                        seen.clear()
                    seen.add(node)
                    p = prefix(found, counts.value, 0, percent)
                    tokens.append(p)
                    nodes.append(np.full(len(p), node, np.int64))
                    sizes.append(np.full(len(p), len(found), np.int32))
                    places.append(np.arange(len(p), dtype=np.int32))
            if tokens:
                yield _batch(token=pa.array(np.concatenate(tokens).view(np.int64)), node=pa.array(np.concatenate(nodes)), n=pa.array(np.concatenate(sizes)), place=pa.array(np.concatenate(places)))

    # First order: nodes that share a prefix token with another node of like size.
    first = written(_shared(texts.mapInArrow(first_prefix, "token long, node long, n int, place int"), percent), "blocks")
    wanted = reps.join(first.select("node").distinct(), "node", "left_semi").select(F.col("rep").alias("doc_id"))

    def digest(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Words()
        for _, some in _slices(held(parts)):
            sets = [s for s in (shingles(t, n, words) for t in some) if len(s)]
            second, third = (_lists([prefix(s, counts.value, k, percent) for s in sets]) for k in (1, 2))
            yield _batch(
                node=pa.array([_node(s) for s in sets], pa.int64()), n=pa.array([len(s) for s in sets], pa.int32()),
                second=second, third=third, hist=pa.array([histogram(s).tobytes() for s in sets], pa.binary()),
            )

    some_texts, held = _only(texts.where(F.length("text") > 0), wanted)
    sets = written(some_texts.mapInArrow(digest, "node long, n int, second array<long>, third array<long>, hist binary"), "sets")
    # The other orders: a node stays while it shares a prefix token with another one under each.
    for order in ("second", "third"):
        alive = _shared(sets.select(F.explode(order).alias("token"), "node", "n"), percent).select("node").distinct()
        sets = written(sets.join(alive, "node", "left_semi").dropDuplicates(["node"]), "sets")
    # Pairs meet in the plain prefix; the longer one has served the counts.
    first = written(first.where(F.col("place") <= F.col("n") - F.ceil(F.col("n") * percent / 100)).join(sets.select("node"), "node", "left_semi").join(reps.select("node", "copies"), "node"), "blocks")
    # Links to each block's leaders: the text with most copies, and the smallest node.
    lead = first.groupBy("token").agg(F.max_by("node", F.struct("copies", "node")).alias("most"), F.min("node").alias("least"))
    star = first.join(lead, "token").select("node", F.explode(F.array("most", "least")).alias("leader"))
    pairs = star.where("node <> leader").select(F.least("node", "leader").alias("a"), F.greatest("node", "leader").alias("b")).distinct()
    links = written(_verify(pairs, sets, texts, reps, n, percent), "links")
    parts = connected(links)
    # Then every pair of a block that lies in different components, under all three filters.
    split = first.join(parts, "node", "left").select("token", "node", "n", "place", F.coalesce("component", "node").alias("c"))
    mixed = split.groupBy("token").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo <> hi").select("token")
    split = written(split.join(mixed, "token", "left_semi"), "mixed")
    x, y = split.alias("x"), split.alias("y")
    near = (F.col("x.token") == F.col("y.token")) & (F.col("x.c") < F.col("y.c"))
    near &= (F.col("x.n") * 100 >= F.col("y.n") * percent) & (F.col("y.n") * 100 >= F.col("x.n") * percent)
    # At the first token that a pair shares, the rest of both sets must still hold what they have to share.
    must = F.ceil((F.col("x.n") + F.col("y.n")) * percent / (100 + percent))
    near &= F.least(F.col("x.n") - F.col("x.place"), F.col("y.n") - F.col("y.place")) >= must
    crossing = x.join(y, near).select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()
    for side in ("a", "b"):
        crossing = crossing.join(sets.select(F.col("node").alias(side), F.col("second").alias(f"second_{side}"), F.col("third").alias(f"third_{side}")), side)
    crossing = crossing.where(F.arrays_overlap("second_a", "second_b") & F.arrays_overlap("third_a", "third_b"))
    links = links.unionByName(_verify(crossing, sets, texts, reps, n, percent))
    placed = reps.join(connected(links), "node", "left").withColumn("component", F.coalesce("component", "node"))
    smallest = placed.groupBy("component").agg(F.min("rep").alias("component_id"))
    groups = placed.select("node", "component").join(smallest, "component").select("node", "component_id")
    return members.join(groups, "node", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))

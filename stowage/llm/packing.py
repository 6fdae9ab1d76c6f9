"""Best-fit packing by a configuration linear program over the length histogram.

Texts become pieces of at most ``capacity`` ids. The histogram of piece lengths
(at most ``capacity`` rows) is all the driver sees: multiplicative weights solve
the configuration program with patterns priced by knapsack tables, its solution is
rounded and solved again for the rest, and best fit decreasing packs the small
residue. Null texts are empty: one piece that holds the end mark alone.
"""

from __future__ import annotations

import math
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stowage.llm.byte_pairs import load_ranks, words
from stowage.plans.durable import written

CAPACITY, END, CACHE = 1024, 2, 400_000
#: Of the program: growth of the first weights with length, rate of their fall, distance from the best pattern.
FIRST_WEIGHT, RATE, NEAR = 1.1, 0.5, 0.002
#: Of the rounding: share of the program (and least sequences) left to best fit, gap to the bound that is good enough, tries.
RESIDUE, MIN_RESIDUE, GAP, STEPS = 0.05, 4.0, 0.0005, 3
SPECIAL = "<|endoftext|>"
Pattern = tuple[tuple[int, int], ...]  # (length, how many), lengths descending


class Coder:
    """Ids of words by ranks; remembers what it met."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.encoding = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.memo: dict[str, list[int]] = {}

    def word(self, w: str) -> list[int]:
        ids = self.memo.get(w)
        if ids is None:
            if len(self.memo) > CACHE:
                self.memo.clear()
            ids = self.memo[w] = self.encoding._core_bpe.encode_single_piece(w.encode("utf-8", "surrogatepass"))
        return ids

    def batch(self, lists: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of a batch, and each text's bounds in them."""
        lists = lists.combine_chunks() if isinstance(lists, pa.ChunkedArray) else lists
        bounds = lists.offsets.to_numpy().astype(np.int64)
        coded = lists.values.slice(bounds[0], bounds[-1] - bounds[0]).dictionary_encode()
        ids = [self.word(w) for w in coded.dictionary.to_pylist()]
        which, sizes = coded.indices.to_numpy().astype(np.int64), np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter((i for x in ids for i in x), np.uint32, int(sizes.sum()))
        return gather(flat, sizes, which), np.concatenate(([0], np.cumsum(sizes[which])))[bounds - bounds[0]]


def gather(flat: np.ndarray, sizes: np.ndarray, which: np.ndarray) -> np.ndarray:
    """Concatenates pieces ``which`` of ``flat``, whose pieces have ``sizes``."""
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1]
    long = sizes[which]
    ends = np.cumsum(long)
    total = int(ends[-1]) if len(ends) else 0
    return flat[np.arange(total) + np.repeat(starts[which] - ends + long, long)] if total else flat[:0]


def knapsack(prices: np.ndarray, lengths: np.ndarray, most: np.ndarray, capacity: int) -> tuple[np.ndarray, list[tuple[int, int, int, np.ndarray]]]:
    """Best value per room, and the takes that tell its pattern: bounded knapsack, copies split in powers of two."""
    best, takes = np.zeros(capacity + 1), []
    for i, (price, length, n) in enumerate(zip(prices, lengths, most)):
        n, k = min(int(n), capacity // int(length)), 1
        while n > 0:
            k = min(k, n)
            room, more = k * int(length), np.zeros(capacity + 1, bool)
            with_k = best[: capacity + 1 - room] + k * price
            more[room:] = with_k > best[room:]
            best[room:] = np.maximum(best[room:], with_k)
            takes.append((i, k, room, more))
            n, k = n - k, 2 * k
    return best, takes


def _pattern(takes: list[tuple[int, int, int, np.ndarray]], room: int) -> dict[int, int]:
    """Numbers of the lengths in the best pattern of a room, and how many."""
    out: dict[int, int] = {}
    for i, k, needs, more in reversed(takes):
        if more[room]:
            out[i], room = out.get(i, 0) + k, room - needs
    return out


def fractional(histogram: dict[int, int], capacity: int = CAPACITY, step: float = 1.0) -> tuple[dict[Pattern, float], float]:
    """Patterns with fractional multiplicities that cover the histogram, and a lower bound of any such total.

    Multiplicative weights: a length's weight falls exponentially with the share
    of its demand that is covered. One knapsack table prices all patterns; of
    those within NEAR of the best, some that share no length are taken, least
    covered lengths first, each until ``step`` of its scarcest demand. Once all
    lengths are covered, the sum is scaled to cover the least covered one exactly.
    Any prices bound the program from below: demand's worth over the best pattern's.
    """
    lengths = np.array(sorted(histogram), np.int64)
    need = np.array([histogram[int(x)] for x in lengths], float)
    covered, out, bound = np.zeros(len(lengths)), {}, float(lengths @ need) / capacity
    while len(lengths) and (covered / need).min() < 1:
        prices = (lengths / capacity) ** FIRST_WEIGHT * np.exp(-RATE * covered / need)
        prices /= prices.max()
        best, takes = knapsack(prices, lengths, need, capacity)
        bound = max(bound, float(prices @ need / best[capacity]))
        used, taken = np.zeros(len(lengths), bool), []
        for i in np.argsort(covered / need, kind="stable"):
            if not used[i] and prices[i] + best[capacity - lengths[i]] >= (1 - NEAR) * best[capacity]:
                pattern = _pattern(takes, capacity - int(lengths[i]))
                pattern[int(i)] = pattern.get(int(i), 0) + 1
                if not any(used[j] or k > need[j] for j, k in pattern.items()):
                    used[list(pattern)] = True
                    taken.append(pattern)
        for pattern in taken or [_pattern(takes, capacity)]:
            scarce = min(need[j] / k for j, k in pattern.items())
            amount = max(step * scarce, min(1.0, scarce))
            for j, k in pattern.items():
                covered[j] += amount * k
            key = tuple(sorted(((int(lengths[j]), k) for j, k in pattern.items()), reverse=True))
            out[key] = out.get(key, 0.0) + amount
    least = float((covered / need).min()) if len(lengths) else 1.0
    return {p: x / least for p, x in out.items()}, bound


def best_fit(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[Pattern, int]]:
    """Best fit decreasing on counts: bins that look alike are one group."""
    groups: list[dict[Pattern, int]] = [{} for _ in range(capacity + 1)]  # by room left
    for length in sorted(histogram, reverse=True):
        n = histogram[length]
        while n:
            room = next((r for r in range(length, capacity + 1) if groups[r]), None)
            if room is None:
                each = min(n, capacity // length)
                k = n // each
                pattern: Pattern = ((length, each),)
                groups[capacity - each * length][pattern] = groups[capacity - each * length].get(pattern, 0) + k
                n -= each * k
                continue
            pattern, count = next(iter(groups[room].items()))
            each = min(room // length, n)
            k = min(count, n // each)
            if k == count:
                del groups[room][pattern]
            else:
                groups[room][pattern] = count - k
            new = (*pattern, (length, each))
            groups[room - each * length][new] = groups[room - each * length].get(new, 0) + k
            n -= each * k
    return [(p, c) for g in groups for p, c in g.items()]


def rounded(histogram: dict[int, int], capacity: int = CAPACITY, step: float = 1.0) -> tuple[dict[Pattern, int], dict[int, int], float]:
    """Whole patterns of the program, the lengths that they leave, and the program's bound.

    Multiplicities are rounded down, to one at least, as far as the demand holds
    the whole pattern; patterns of long pieces come first, which keeps short ones
    for the end. The program is solved again for what is left until that is a
    small share of all.
    """
    whole: dict[Pattern, int] = {}
    left, bound = dict(histogram), 0.0
    size = lambda h: sum(k * n for k, n in h.items()) / capacity
    while left and size(left) > max(MIN_RESIDUE, RESIDUE * size(histogram)):
        found, low = fractional(left, capacity, step)
        bound = bound or low
        for pattern, amount in sorted(found.items(), reverse=True):
            k = min(max(1, int(amount + 1e-9)), *(left.get(length, 0) // n for length, n in pattern))
            if k > 0:
                whole[pattern] = whole.get(pattern, 0) + k
                for length, n in pattern:
                    left[length] -= n * k
        left = {k: n for k, n in left.items() if n}
    return whole, left, max(bound, size(histogram))


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[Pattern, int]]:
    """Patterns and whole multiplicities that hold the histogram exactly.

    The rounded program, with best fit decreasing for its residue only. Smaller
    steps of the weights are tried until the sequences are within GAP of the
    program's bound, STEPS at most; the fewest sequences count.
    """
    full = {((capacity, 1),): histogram[capacity]} if histogram.get(capacity) else {}
    short = {k: n for k, n in histogram.items() if n and k < capacity}
    found: list[tuple[Pattern, int]] | None = None
    for i in range(STEPS):
        whole, residue, bound = rounded(short, capacity, 0.5**i)
        this = [*whole.items(), *best_fit(residue, capacity)]
        if found is None or sum(n for _, n in this) < sum(n for _, n in found):
            found = this
        if sum(n for _, n in found) <= (1 + GAP) * math.ceil(bound - 1e-9):
            break
    return [*full.items(), *found]


def _places(patterns: list[tuple[Pattern, int]]) -> dict[int, np.ndarray]:
    """Per length, rows of (first rank, first sequence, pieces per sequence, offset of the first) in rank order."""
    out: dict[int, list] = {}
    used: dict[int, int] = {}
    sequence = 0
    for pattern, count in patterns:
        offset = 0
        for length, each in pattern:
            out.setdefault(length, []).append((used.get(length, 0), sequence, each, offset))
            used[length] = used.get(length, 0) + each * count
            offset += each * length
        sequence += count
    return {k: np.array(v, np.int64) for k, v in out.items()}


def pieces(docs: DataFrame, rank_path: str, pattern: str, json_path: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of all pieces, with task and rank among its pieces of that length."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, full = Coder(load_ranks(rank_path), pattern), None
        ranks, task = np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        for batch in parts:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                ids, ends = coder.batch(part.column("words"))
                rows: list[tuple] = []
                for doc, special, a, b in zip(part.column("doc_id").to_pylist(), part.column("special").to_pylist(), ends[:-1], ends[1:]):
                    own = ids[a:b]
                    if special is not None:  # a special token's string: only the tokenizer itself knows
                        if full is None:
                            os.environ["TOKENIZERS_PARALLELISM"] = "false"
                            from tokenizers import Tokenizer

                            full = Tokenizer.from_file(json_path)
                        own = np.array(full.encode(special, add_special_tokens=False).ids, np.uint32)
                    own = np.append(own, np.uint32(END)).astype("<u4")
                    cut = len(own) % capacity or capacity
                    for k, s in enumerate([0, *range(cut, len(own), capacity)]):
                        e = cut if s == 0 else s + capacity
                        rows.append((doc, k, s, e - s, zlib.crc32(own[s:e].tobytes()), task, int(ranks[e - s])))
                        ranks[e - s] += 1
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64()])], names=names)

    names = ["doc_id", "piece", "start", "length", "ids_crc32", "task", "rank"]
    special = F.when(F.instr("text", SPECIAL) > 0, F.col("text"))
    cut = docs.select("doc_id", words(F.col("text")).alias("words"), special.alias("special"))
    return cut.mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, task int, rank long")


def pack(docs: DataFrame, rank_path: str, pattern: str, json_path: str, capacity: int = CAPACITY) -> DataFrame:
    """Every piece of every row of ``docs`` (doc_id, text; others are left out) with its sequence_id and offset. An empty table gives none; null ids and repeated rows are packed like others."""
    cut = written(pieces(docs, rank_path, pattern, json_path, capacity), "pieces")
    counts = cut.groupBy("task", "length").agg(F.count("*").alias("n"))
    histogram = {int(r["length"]): int(r["n"]) for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    places = _places(plan(histogram, capacity))
    before = counts.select("task", "length", (F.sum("n").over(Window.partitionBy("length").orderBy("task")) - F.col("n")).alias("before"))
    ranked = cut.join(before, ["task", "length"]).withColumn("rank", F.col("rank") + F.col("before"))

    def lay(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            sequence, offset = np.zeros(len(pdf), np.int64), np.zeros(len(pdf), np.int64)
            length, rank = pdf["length"].to_numpy(), pdf["rank"].to_numpy()
            for k in np.unique(length):
                at, rows = np.flatnonzero(length == k), places[int(k)]
                row = rows[np.searchsorted(rows[:, 0], rank[at], side="right") - 1]
                t = rank[at] - row[:, 0]
                sequence[at], offset[at] = row[:, 1] + t // row[:, 2], row[:, 3] + t % row[:, 2] * k
            yield pdf.assign(sequence_id=sequence, offset=offset)

    fields = ["doc_id", "piece", "start", "length", "ids_crc32"]
    return ranked.select(*fields, "rank").mapInPandas(lay, "doc_id long, piece int, start long, length long, ids_crc32 long, rank long, sequence_id long, offset long").drop("rank")

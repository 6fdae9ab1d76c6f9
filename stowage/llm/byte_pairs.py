"""Byte-level BPE in Spark higher-order functions: ranked merges folded over the bytes of words.

Words are cut in the JVM by the tokenizer's pattern. Every word is encoded by a
fold over its bytes with a literal rank map: the neighbouring pair of lowest rank
merges until no pair forms a known piece. Distinct
words that are frequent in the whole input are folded once and looked up from a
literal table of bounded size; any other word is folded where it stands. The two
differ in work, never in ids. Decoding concatenates the pieces of the ids.

Null and empty texts have no ids and decode to no bytes. Repeated rows and null
doc_ids are rows like others; an empty table gives none. Columns named ``ids``,
``n_tokens`` or ``decoded`` are refused by name.
"""

from __future__ import annotations

import base64

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stowage.llm.checks import refuse
from stowage.plans.durable import written

#: Unicode White_Space, which \s means to the tokenizer but not to Java.
_WS = r"\t-\r \x85\xA0  -     　"
JAVA_PATTERN = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{_WS}\p{{L}}\p{{N}}]+|[{_WS}]+(?![^{_WS}])|[{_WS}]+"
#: Frequent words are dealt to this many maps; words over LONG bytes merge all places of a rank at once.
WORD_MAPS, LONG, PLACE_BITS = 1 << 18, 64, 7
#: Bound of the table of frequent words (of LONG bytes at most), which every task holds; it affects the work, not the ids.
MAX_FREQUENT, STEPS_PER_OCTAVE = 700_000, 8


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def words(text: Column) -> Column:
    """The matches of the tokenizer's pattern, in order; they cover the whole text."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(JAVA_PATTERN), F.lit(0))


def _let(value: Column, body) -> Column:
    return F.transform(F.array(value), body)[0]


def constant(table: DataFrame) -> Column:
    """The one value of a one-row table as a literal that keeps Spark's flat binary form.

    Such a literal reaches tasks as one block of bytes; one built from objects (array(...),
    from_json) takes a second or more to unpack in every task. Needs Spark's JVM, so not Connect.
    """
    jvm, kind = table.sparkSession._jvm, table._jdf.schema().apply(0).dataType()
    value = table._jdf.queryExecution().executedPlan().executeCollect()[0].copy().getArray(0)
    return Column(jvm.org.apache.spark.sql.classic.ExpressionUtils.column(jvm.org.apache.spark.sql.catalyst.expressions.Literal(value, kind)))


class RankMap:
    """Constant tables of a vocabulary: ids of bytes, rank of each pair of pieces, piece of each id in hex.

    A pair lies in the map of number a * factor + b, by its second id: with an odd
    factor and more maps (a power of two) than ids, no two pairs of a map share that.
    Their size is set by the vocabulary alone.
    """

    def __init__(self, spark: SparkSession, ranks: dict[bytes, int]):
        missing = [i for i in range(256) if bytes([i]) not in ranks]
        if missing:
            raise ValueError(f"the vocabulary lacks the single bytes {missing}")
        top = max(ranks.values())
        self.factor = max(1, min(40_503, ((1 << 31) - 1 - top) // (top + 1)) - 1 | 1)
        self.maps = 1 << top.bit_length()
        if top >= 1 << (31 - PLACE_BITS):
            raise ValueError(f"ranks over {(1 << (31 - PLACE_BITS)) - 1} don't fit the fold's numbers")
        maps: list[dict[int, int]] = [{} for _ in range(self.maps)]
        pieces = [""] * (top + 1)
        for piece, rank in ranks.items():
            pieces[rank] = piece.hex()
            for i in range(1, len(piece)):
                a, b = ranks.get(piece[:i]), ranks.get(piece[i:])
                if a is not None and b is not None:
                    maps[(a * self.factor + b) % self.maps][b] = rank
        kind = pa.schema([("pairs", pa.list_(pa.map_(pa.int32(), pa.int32()))), ("bytes", pa.list_(pa.int32())), ("pieces", pa.list_(pa.string()))])
        row = pa.Table.from_pylist([{"pairs": [list(m.items()) for m in maps], "bytes": [ranks[bytes([i])] for i in range(256)], "pieces": pieces}], kind)
        self.row = spark.createDataFrame(row)

    def bound(self, body) -> Column:
        """``body`` of the ids of bytes, and of a lookup (a, b) -> rank of the piece that they form, or null; each table is bound once."""

        def with_bytes(maps: Column) -> Column:
            rank = lambda a, b: F.try_element_at(F.get(maps, (a * F.lit(self.factor) + b).bitwiseAND(F.lit(self.maps - 1))), b)
            return _let(constant(self.row.select("bytes")), lambda of_byte: body(of_byte, rank))

        return _let(constant(self.row.select("pairs")), with_bytes)


def _state(ids: Column, done: Column) -> Column:
    return F.struct(ids.alias("ids"), done.alias("done"))


def fold(word: Column, of_byte: Column, rank) -> Column:
    """Ids of a word under bound tables: as often as some neighbouring pieces form a known one, the pair of lowest rank merges, the leftmost first."""
    single = F.transform(F.split(F.decode(F.encode(word, "UTF-8"), "ISO-8859-1"), ""), lambda c: F.get(of_byte, F.ascii(c)))
    rounds = F.sequence(F.lit(1), F.octet_length(word))

    def one(ids: Column) -> Column:
        """Merges the leftmost place of the lowest rank; rank and place are found as one number."""
        at = F.array_min(F.transform(ids, lambda x, i: F.shiftleft(rank(x, F.get(ids, i + 1)), PLACE_BITS) + i))

        def merged(low: Column) -> Column:
            place = low.bitwiseAND(F.lit((1 << PLACE_BITS) - 1))
            left = F.transform(ids, lambda x, i: F.when(i == place, F.shiftright(low, PLACE_BITS)).when(i == place + 1, F.lit(None)).otherwise(x))
            return _state(F.when(low.isNull(), ids).otherwise(F.filter(left, lambda x: x.isNotNull())), low.isNull())

        return _let(at, merged)

    def all_places(ids: Column) -> Column:
        """Merges all places of the lowest rank, from the left and without overlap."""
        taken = lambda f, i: F.coalesce(F.get(f, i) != "0", F.lit(False))

        def merged(ranks: Column, low: Column) -> Column:
            flags = F.array_join(F.transform(ranks, lambda r: F.when(r.eqNullSafe(low), "1").otherwise("0")), "")
            left = lambda f: F.transform(ids, lambda x, i: F.when(taken(f, i), low).when(taken(f, i - 1), F.lit(None)).otherwise(x))
            new = _let(F.split(F.regexp_replace(flags, "11", "20"), ""), lambda f: F.filter(left(f), lambda x: x.isNotNull()))
            return _state(F.when(low.isNull(), ids).otherwise(new), low.isNull())

        return _let(F.transform(ids, lambda x, i: rank(x, F.get(ids, i + 1))), lambda ranks: _let(F.array_min(ranks), lambda low: merged(ranks, low)))

    def run(step) -> Column:
        return F.aggregate(rounds, _state(single, F.lit(False)), lambda s, _: F.when(s["done"], s).otherwise(step(s["ids"])), lambda s: s["ids"])

    return F.when(F.octet_length(word) > LONG, run(all_places)).otherwise(run(one))


def frequent_words(texts: DataFrame, table: RankMap, most: int = MAX_FREQUENT) -> DataFrame:
    """word and ids of the distinct words of ``texts`` (text) from a count upwards, which is set so that at most ``most`` are there."""
    counted = texts.select(F.explode(words(F.col("text"))).alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    # Only words met twice, and not long, are written; steps of the logarithm tell the count from which the table fits.
    counted = written(counted.where((F.col("n") > 1) & (F.octet_length("word") <= LONG)).withColumn("step", F.floor(F.log2("n") * STEPS_PER_OCTAVE)), "words")
    least, total = None, 0
    for r in sorted(counted.groupBy("step").agg(F.count("*").alias("n")).collect(), key=lambda r: -r["step"]):
        total += r["n"]
        if total > most:
            break
        least = r["step"]
    chosen = counted.where(F.col("step") >= F.lit(least)) if least is not None else counted.where("false")
    spread = chosen.select("word").repartition(texts.sparkSession.sparkContext.defaultParallelism * 2, "word")
    return spread.select("word", table.bound(lambda of_byte, rank: fold(F.col("word"), of_byte, rank)).alias("ids"))


def word_map(found: DataFrame) -> Column:
    """An array of maps from words to ids, dealt by the low bits of their hash: one value of bounded size."""
    dealt = found.groupBy(F.hash("word").bitwiseAND(F.lit(WORD_MAPS - 1)).alias("k")).agg(F.collect_list(F.struct("word", "ids")).alias("entries"))
    every = found.sparkSession.range(0, WORD_MAPS, 1, 1).select(F.col("id").cast("int").alias("k")).join(dealt, "k", "left")
    rows = F.array_sort(F.collect_list(F.struct("k", F.coalesce("entries", F.array().cast(dealt.schema["entries"].dataType)).alias("entries"))))
    return constant(every.agg(F.transform(rows, lambda x: F.map_from_entries(x["entries"])).alias("maps")))


def encoded(docs: DataFrame, rank_path: str, most: int = MAX_FREQUENT, text: str = "text") -> DataFrame:
    """``docs`` with the ids of every row's text."""
    refuse(docs, "ids")
    table = RankMap(docs.sparkSession, load_ranks(rank_path))
    frequent = written(frequent_words(docs.select(F.col(f"`{text}`").alias("text")), table, most), "word-ids")

    def ids(of_byte: Column, rank) -> Column:
        def of_word(word: Column, maps: Column) -> Column:
            known = F.try_element_at(F.get(maps, F.hash(word).bitwiseAND(F.lit(WORD_MAPS - 1))), word)
            return F.coalesce(known, fold(word, of_byte, rank))

        return _let(word_map(frequent), lambda maps: F.flatten(F.transform(words(F.col(f"`{text}`")), lambda w: of_word(w, maps))))

    return docs.withColumn("ids", table.bound(ids))


def decoded(spark: SparkSession, ids: Column, rank_path: str) -> Column:
    """The bytes of an array of ids: its pieces, concatenated."""
    pieces = constant(RankMap(spark, load_ranks(rank_path)).row.select("pieces"))
    return F.unhex(_let(pieces, lambda p: F.array_join(F.transform(ids, lambda i: F.get(p, i)), "")))


def encode(docs: DataFrame, rank_path: str, most: int = MAX_FREQUENT) -> DataFrame:
    """doc_id, n_tokens and the digests of ids and decoded bytes of every row of ``docs`` (doc_id, text and any others)."""
    coded = encoded(docs.select("doc_id", "text"), rank_path, most)
    return coded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"),
        F.sha2(decoded(docs.sparkSession, F.col("ids"), rank_path), 256).alias("decoded_sha256"),
    )

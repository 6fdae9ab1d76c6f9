"""Line-first quality rules, in DataFrame functions only.

Every ``\\n``-split line is judged by itself, failing lines go, and a document
goes when it lost too much. Null texts count as empty; blank lines never fail. A
line of text has to end like a sentence, so headings fail as single lines. Null
ids and repeated rows are judged like others; an empty table gives none. Columns
named like a result or like the helpers _w, _l, _h, _r are refused by name;
others pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stowage.llm.checks import refuse

SPACES = r"[\x20\x09-\x0D]+"
SYMBOLS = r"[#*$%&|<>]"
UPPER = "[A-ZÀ-ÖØ-Þ]"
LOWER = "[a-zß-öø-ÿ]"
#: How a line of text ends: a mark, closing quotes or brackets, white space.
SENTENCE_END = "[.!?…。！？؟।:;][\"'”’»)\\]]*[\\x20\\x09-\\x0D]*\\z"
#: Phrases of page furniture that no article line carries.
BOILERPLATE = (
    r"(?i)(all rights reserved|terms of (use|service)|privacy policy|cookie (policy|settings)|"
    r"enable javascript|lorem ipsum|click here|read more|sign up for|powered by)"
)
MIN_WORDS, MAX_REPEAT_PERCENT, WINDOW = 20, 30, 8
MAX_LOST_PERCENT = 50
#: A line fails with at least this many marks per 100 words.
MAX_SYMBOL_PERCENT = 50
MIN_NAV_BARS = 2
RESULTS = "n_words word_chars n_symbols n_dup_lines n_repeat_words n_words_lost n_lines_removed clean_text base_failed kept".split()


def let(value: Column, body) -> Column:
    """Evaluates ``value`` once and gives it to ``body`` as a variable."""
    return F.transform(F.array(value), body)[0]


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(text, SPACES), "")


def _repeat_words(hashes: Column, window: int) -> Column:
    """Words covered by windows whose hash occurs twice or more."""

    def positions(p):
        twice = F.filter(p, lambda x, j: (F.get(p, j - 1)["h"] == x["h"]) | F.coalesce(F.get(p, j + 1)["h"] == x["h"], F.lit(False)))
        return F.sort_array(F.transform(twice, lambda x: x["i"]))

    def covered(q):
        gaps = F.transform(q, lambda x, k: F.least(F.lit(window), F.coalesce(F.get(q, k + 1) - x, F.lit(window))))
        return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, x: a + x)

    def count(hashes):
        ranked = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        repeated = let(let(ranked, positions), covered)
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0).cast("long")).otherwise(repeated)

    return let(hashes, count)


def line_fails(line: Column, n_words: Column) -> Column:
    """The per-line rules: sentence punctuation, navigation bars, symbols, shouting, boilerplate."""
    upper, lower = F.regexp_count(line, F.lit(UPPER)), F.regexp_count(line, F.lit(LOWER))
    return (n_words > 0) & (
        ~line.rlike(SENTENCE_END)
        | (F.regexp_count(line, F.lit(r"\|")) >= MIN_NAV_BARS)
        | (F.regexp_count(line, F.lit(SYMBOLS)) * 100 >= n_words * MAX_SYMBOL_PERCENT)
        | (upper > lower)
        | ((n_words <= 12) & line.rlike(BOILERPLATE))
    )


def apply_rules(docs: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """Adds the measures, ``base_failed``, ``kept``, ``n_lines_removed`` and ``clean_text`` to every document."""
    refuse(docs, *RESULTS, "_w", "_l", "_h", "_r")
    t = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    base = docs.withColumn("_w", words_of(t)).withColumn("_l", F.split(t, "\n", -1))

    def window_hashes(w: Column) -> Column:
        index = F.when(F.size(w) >= window, F.sequence(F.lit(1), F.size(w) - (window - 1))).otherwise(F.array().cast("array<int>"))
        return F.transform(index, lambda i: F.xxhash64(F.slice(w, i, window)))

    lines = F.transform("_l", lambda x: F.struct(x.alias("s"), F.size(words_of(x)).alias("n")))
    base = base.select(
        "*",
        # Bound as a variable: a filter pushed down here must not cut the text again for each window.
        let(F.col("_w"), window_hashes).alias("_h"),
        F.transform(lines, lambda x: F.struct(x["s"].alias("s"), x["n"].alias("n"), line_fails(x["s"], x["n"]).alias("bad"))).alias("_r"),
    )
    worded = F.transform(F.filter("_r", lambda x: x["n"] > 0), lambda x: x["s"])
    base = base.select(
        "*",
        F.size("_w").cast("long").alias("n_words"),
        F.aggregate("_w", F.lit(0).cast("long"), lambda a, w: a + F.length(w)).alias("word_chars"),
        F.regexp_count(t, F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        let(worded, lambda s: F.size(s) - F.size(F.array_distinct(s))).cast("long").alias("n_dup_lines"),
        _repeat_words(F.col("_h"), window).alias("n_repeat_words"),
        F.aggregate("_r", F.lit(0).cast("long"), lambda a, x: a + F.when(x["bad"], x["n"]).otherwise(0)).alias("n_words_lost"),
        F.size(F.filter("_r", lambda x: x["bad"])).cast("long").alias("n_lines_removed"),
        F.array_join(F.transform(F.filter("_r", lambda x: ~x["bad"]), lambda x: x["s"]), "\n").alias("clean_text"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PERCENT)
    return base.select(
        "*",
        failed.alias("base_failed"),
        (~failed & (F.col("n_words_lost") * 100 <= F.col("n_words") * MAX_LOST_PERCENT)).alias("kept"),
    ).drop("_w", "_l", "_h", "_r")


#: The same rules for DuckDB, over a view ``documents``.
ORACLE = rf"""
with d as (
  select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents
), win as (
  select doc_id, i, list_slice(w, i, i + {WINDOW - 1}) as s
  from (select doc_id, w, unnest(range(1, greatest(len(w) - {WINDOW - 2}, 1))) as i from d)
), twice as (
  select doc_id, unnest(list(i)) as i from win group by doc_id, s having count(*) > 1
), covered as (
  select doc_id, count(distinct p) as n from (select doc_id, unnest(range(i, i + {WINDOW})) as p from twice) group by doc_id
), lines as (
  select doc_id, s, len(regexp_extract_all(s, '[^\x20\x09-\x0D]+')) as n
  from (select doc_id, unnest(string_split(t, chr(10))) as s from d)
), judged as (
  select doc_id, s, n, n > 0 and (
    not regexp_matches(s, '{SENTENCE_END.replace(chr(39), chr(39) * 2)}')
    or len(regexp_extract_all(s, '\|')) >= {MIN_NAV_BARS}
    or len(regexp_extract_all(s, '{SYMBOLS}')) * 100 >= n * {MAX_SYMBOL_PERCENT}
    or len(regexp_extract_all(s, '{UPPER}')) > len(regexp_extract_all(s, '{LOWER}'))
    or (n <= 12 and regexp_matches(s, '{BOILERPLATE}'))) as bad
  from lines
), by_doc as (
  select doc_id, count(*) filter (n > 0) - count(distinct case when n > 0 then s end) as dup,
         coalesce(sum(n) filter (bad), 0) as lost
  from judged group by doc_id
), m as (
  select doc_id, len(w)::bigint as n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::bigint as word_chars,
         len(regexp_extract_all(t, '{SYMBOLS}'))::bigint as n_symbols, dup::bigint as n_dup_lines,
         coalesce(n, 0)::bigint as n_repeat_words, lost
  from d join by_doc using (doc_id) left join covered using (doc_id)
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < {MIN_WORDS} or n_repeat_words * 100 > n_words * {MAX_REPEAT_PERCENT} as base_failed,
       not (n_words < {MIN_WORDS} or n_repeat_words * 100 > n_words * {MAX_REPEAT_PERCENT})
         and lost * 100 <= n_words * {MAX_LOST_PERCENT} as kept
from m
"""

"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns, for every operator."""

import random
import re

import numpy as np
from stowage import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from stowage.llm import byte_pairs, extraction, jaccard_join, licenses, packing, quality_rules, surrogates, toxicity, vector_links, warc

RANKS, JSON = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json")
DOCS = "doc_id long, text string"
LABELS = "doc_id long, toxic int"


def labels(spark):
    return spark.createDataFrame([(1, 0), (2, 1), (None, 1), (3, None)], LABELS)


ON_DOCS = {
    "toxicity": lambda spark, d: toxicity.score(d, labels(spark)),
    "jaccard": lambda spark, d: jaccard_join.link(d),
    "surrogates": lambda spark, d: surrogates.pseudonymise(d, "k"),
    "packing": lambda spark, d: packing.pack(d, RANKS, _tokenizer_assets.PATTERN, JSON),
    "quality": lambda spark, d: quality_rules.apply_rules(d),
    "bytes": lambda spark, d: byte_pairs.encode(d, RANKS),
    "licenses": lambda spark, d: licenses.scan_licenses(d),
}


@pytest.mark.parametrize("name", ON_DOCS)
def test_rows_of_every_kind(spark, name):
    """Null ids and texts, repeated rows, ties and a long text all come out, whatever stands beside them."""
    long = "The quick brown fox. " * 50_000
    rows = [(None, None), (None, "some words"), (1, "same text here"), (1, "same text here"), (1, "another one"), (2, ""), (3, long), (3, None)]
    df = spark.createDataFrame(rows, DOCS)
    wide = df.withColumns({"lang": F.lit("en"), "text_of": F.lit(1), "n": F.lit(2), "node": F.lit(3), "token": F.lit(4), "word": F.lit(5), "key": F.lit(6), "length": F.lit(7)})
    for d in (df, wide):
        out = ON_DOCS[name](spark, d).collect()
        ids = sorted((r["doc_id"] is not None, r["doc_id"]) for r in out)
        if name == "packing":
            ids = sorted((r["doc_id"] is not None, r["doc_id"]) for r in out if r["piece"] == 0)
        assert ids == sorted((i is not None, i) for i, _ in rows)


@pytest.mark.parametrize("name", ON_DOCS)
def test_no_rows(spark, name):
    assert ON_DOCS[name](spark, spark.createDataFrame([], DOCS)).count() == 0


def test_no_pages_or_vectors(spark):
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    assert extraction.extract(pages).count() == warc.round_trip(pages).count() == 0
    assert vector_links.link(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


@pytest.mark.parametrize(("name", "column"), [("toxicity", "evidence"), ("toxicity", "Score"), ("surrogates", "kinds"), ("quality", "n_words"), ("quality", "_w"), ("licenses", "score"), ("licenses", "labels")])
def test_clashing_columns_are_named(spark, name, column):
    with pytest.raises(ValueError, match=f"(?i){column}"):
        ON_DOCS[name](spark, spark.createDataFrame([(1, "x", 1)], f"{DOCS}, `{column}` int"))
    with pytest.raises(ValueError, match="ids"):
        byte_pairs.encoded(spark.createDataFrame([(1, "x", 1)], f"{DOCS}, ids int"), RANKS)


def test_pages_of_every_kind(spark):
    body = "<p>" + "words and words. " * 20 + "</p>"
    url = 'http://a/\r\n\t"é%41 b'
    rows = [(None, None, None), (None, url, body), (7, url, body), (7, "http://b/", body), (9, "http://c/", body), (2**53 + 1, "", "<p>short</p>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit(1))
    out = warc.round_trip(pages).collect()
    assert sorted((r["page_id"] or -1, r["url"] is None, r["url"] or "", r["record_type"], r["refers_to"] or -1) for r in out) == sorted([
        (-1, True, "", "response", -1), (-1, False, url, "revisit", 7), (7, False, url, "response", -1), (7, False, "http://b/", "response", -1), (9, False, "http://c/", "revisit", 7), (2**53 + 1, False, "", "response", -1),
    ])
    texts = extraction.extract(pages.repartition(2)).collect()
    assert len(texts) == len(rows) and {r["text"] for r in texts} == {"", ("words and words. " * 20).strip(), "short"}


def test_vectors_of_one_id(spark):
    """Each row counts by its own vector: ids may repeat or be missing."""
    a, a2, b, b2 = [1.0, 0.0], [1.0, 0.01], [0.0, 1.0], [0.01, 1.0]
    rows = [(1, a), (1, b), (2, a2), (3, b2), (3, b2), (None, a2), (None, [-1.0, 0.0])]
    out = vector_links.link(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    found = sorted((r["vec_id"] or 0, r["n_links"], r["component_id"] or 0, r["kept"]) for r in out)
    assert found == sorted([(1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False), (3, 2, 1, False), (3, 2, 1, False), (0, 2, 1, False), (0, 0, 0, True)])


def test_candidates_beyond_the_bitmap(spark, monkeypatch):
    """The semi join that follows when a bitmap of candidates would be too full gives the same rows."""
    rng = random.Random(3)
    base = [[f"w{rng.randrange(200)}" for _ in range(60)] for _ in range(6)]
    rows = [(i, " ".join(w if rng.random() > 0.01 else "x" for w in rng.choice(base))) for i in range(60)]
    df = spark.createDataFrame(rows, DOCS)
    want = {r["doc_id"]: r["component_id"] for r in jaccard_join.link(df).collect()}
    monkeypatch.setattr(jaccard_join, "BITMAP_BITS", 8)
    assert {r["doc_id"]: r["component_id"] for r in jaccard_join.link(df).collect()} == want


def plain_segments(scores, lo, hi):
    """All maximal segments by definition: the best segment (longest, then first, of equals), then the same on both sides."""
    best = max(((round(sum(scores[i:j]), 9), j - i, -i) for i in range(lo, hi) for j in range(i + 1, hi + 1)), default=(0, 0, 0))
    if best[0] <= 0:
        return []
    i, j = -best[2], -best[2] + best[1]
    return [*plain_segments(scores, lo, i), (i, j, best[0]), *plain_segments(scores, j, hi)]


def test_all_segments_are_maximal():
    rng = np.random.default_rng(8)
    for _ in range(150):
        s = rng.normal(-0.2, 1, rng.integers(1, 25))
        found = toxicity.maximal_segments(s)
        assert [(i, j, pytest.approx(v, abs=1e-6)) for i, j, v in found] == plain_segments(list(s), 0, len(s))


def test_toxicity_fit_by_hand(spark):
    """The table of log-odds and the scores against a plain computation from the same counts."""
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choices([f"{a}{b}" for a in "bcdfgh" for b in ("alo", "emi", "opu", "ule")], k=12) + (["grim"] * 2 if i % 4 == 0 else [])), int(i % 4 == 0)) for i in range(400)]
    docs, known = spark.createDataFrame([r[:2] for r in rows], DOCS), spark.createDataFrame([(i, t) for i, _, t in rows], LABELS)
    model = toxicity.fit(docs, known)
    assert set(model["table"]) == {"grim"}
    out = {r["doc_id"]: r for r in toxicity.score(docs, known).collect()}
    scores = toxicity._Scores(model["table"], model["drift"])
    for i, text, toxic in rows:
        assert out[i]["predicted"] == toxic
        s = []
        for k, w in enumerate(re.findall(r"[a-z]+", text)):
            v = scores[w]
            s.append(-model["drift"] if v > 0 and k and text.split()[k - 1] == w else v)
        free = np.log(model["k"] * len(s))
        e = sum(model["lam"] * v - free for _, _, v in plain_segments(s, 0, len(s)) if model["lam"] * v > free)
        assert out[i]["score"] == pytest.approx(1 / (1 + np.exp(-(model["a"] + model["b"] * e))), abs=1e-6)

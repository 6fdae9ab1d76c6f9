"""Every stage of the pipeline, and the whole run, on small fixtures against plain versions."""

import random
import re

import duckdb
import numpy as np
from stowage import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from stowage.llm import quality_rules, surrogates, toxicity

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def sentence(rng, n=12):
    return (" ".join(rng.choice([f"{a}{b}{c}" for a in "bdglm" for b in "aeiou" for c in ("nd", "rt", "sk", "l")]) for _ in range(n))).capitalize() + "."


def fixture():
    rng = random.Random(11)
    texts = ["\n".join(sentence(rng) for _ in range(5)) for _ in range(60)]
    for i in range(0, 30, 2):  # toxic ones
        texts[i] = texts[i].replace(" ", " vile grim ", 6)
    texts += [texts[31], texts[33].replace(".", ". And so it is.", 1), texts[35] + "\nHome | About | Contact | Terms", texts[37] + "\nMr. Smith wrote from +14155552671.", None, "", "Too short.", "A B C | D | E\n" * 30]
    return [(i, t, "en", f"src{i % 3}", None if t is None else len(t)) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame(fixture(), COLUMNS).repartition(3).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i < 30 and i % 2 == 0)) for i in range(60)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder


@pytest.fixture(scope="module")
def stages():
    return dict(corpus_pipeline.STAGES)


def test_quality_stage(spark, stages, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = stages["quality_rules"](spark, docs, sf_dir)
    assert out.columns == docs.columns
    documents = docs.toPandas()  # noqa: F841, read by name
    kept = {r[0] for r in duckdb.sql(f"select doc_id from ({quality_rules.ORACLE}) where kept").fetchall()}
    end = re.compile(r"[.!?…。！？؟।:;][\"'”’»)\]]*\s*\Z")
    texts = {i: t for i, t, *_ in fixture()}
    rows = {r["doc_id"]: r for r in out.collect()}
    assert set(rows) == kept and 62 in kept and 66 not in kept
    for i, r in rows.items():
        assert r["text"] == "\n".join(x for x in texts[i].split("\n") if end.search(x) and x.count("|") < 2) and r["n_chars"] == len(r["text"])


def test_toxicity_stage(spark, stages, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = stages["toxicity"](spark, docs, sf_dir)
    bad = {r["doc_id"] for r in toxicity.score(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).where("predicted = 1").collect()}
    assert out.columns == docs.columns and {r["doc_id"] for r in out.collect()} == {i for i, *_ in fixture()} - bad


def sets(t):
    w = (t or "").lower().split()
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def least_of_groups(texts):
    """Smallest ids of the groups that links of 80 percent make."""
    found, group = {i: sets(t) for i, t in texts.items()}, {i: i for i in texts}
    for _ in texts:
        for a in texts:
            for b in texts:
                if found[a] and found[b] and 100 * len(found[a] & found[b]) >= 80 * len(found[a] | found[b]):
                    group[a] = group[b] = min(group[a], group[b])
    return {i for i in texts if group[i] == i}


def test_copies_and_private(spark, stages):
    words = [f"w{i}" for i in range(60)]
    texts = {1: " ".join(words), 2: " ".join([*words[:59], "x"]), 3: " ".join(reversed(words)), 4: "Mr. Smith, +14155552671", 5: None, 6: "", 7: " ".join(words)}
    docs = spark.createDataFrame([(i, t, len(t or "")) for i, t in texts.items()], "doc_id long, text string, n_chars long")
    assert {r["doc_id"] for r in stages["jaccard_join"](spark, docs, "").collect()} == least_of_groups(texts) == {1, 3, 4, 5, 6}
    spark.conf.set(surrogates.KEY_SETTING, "k")
    keyed = surrogates.Keyed("k")
    rows = {r["doc_id"]: r for r in stages["surrogates"](spark, docs, "").collect()}
    assert {i: r["text"] for i, r in rows.items()} == {i: surrogates.rewrite(t, keyed)[0] for i, t in texts.items()}
    assert "Smith" not in rows[4]["text"] and rows[4]["n_chars"] == len(rows[4]["text"]) and rows[5]["n_chars"] is None


def test_run(spark, sf_dir):
    """The run is its stages one after another: which documents come through, and every id of their texts in place."""
    from tokenizers import Tokenizer

    spark.conf.set(surrogates.KEY_SETTING, "k")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    clean = stages["toxicity"](spark, stages["quality_rules"](spark, docs, sf_dir), sf_dir)
    texts = {r["doc_id"]: r["text"] for r in clean.collect()}
    keyed, full = surrogates.Keyed("k"), Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {i: full.encode(surrogates.rewrite(texts[i], keyed)[0], add_special_tokens=False).ids + [2] for i in least_of_groups(texts)}
    rows = corpus_pipeline.run(spark, sf_dir).collect()
    assert {i: sum(r["length"] for r in rows if r["doc_id"] == i) for i in want} == {i: len(x) for i, x in want.items()} and {r["doc_id"] for r in rows} == set(want)
    assert 31 in want and not {60, 63} & set(want)
    for s in {r["sequence_id"] for r in rows}:
        mine = sorted((r["offset"], r["length"]) for r in rows if r["sequence_id"] == s)
        assert np.array_equal([o for o, _ in mine], np.cumsum([0, *[k for _, k in mine]])[:-1]) and sum(k for _, k in mine) <= 1024


@pytest.mark.parametrize("rows", [[], [(None, None, None, None, None), (1, "", "en", "a", 0), (1, "", "en", "a", 0)], [(5, "One two three four five. " * 3000, "en", "a", 1), (5, None, "en", "a", 1)]])
def test_odd_tables(spark, sf_dir, rows):
    """Empty tables, nulls, repeated ids and long texts go through every stage, with a column of the table's own."""
    docs = spark.createDataFrame(rows, COLUMNS).withColumn("component", F.lit(1))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        assert name == "packing" or out.columns == docs.columns
        assert out.count() <= max(len(rows), 30)

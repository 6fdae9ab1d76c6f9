"""A training-corpus pipeline of five operators over ``documents``.

Each stage works on all that its predecessor kept; stages but the last return
the columns they got. Quality rules replace a text by its cleaned lines and drop
rejected documents, toxicity drops predicted ones, of each group of near copies
(five-word shingles, 80 percent) the smallest id stays, personal data becomes
surrogates, and what is left is packed into sequences.
"""

from __future__ import annotations

from stowage import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stowage.llm import jaccard_join, packing, quality_rules, surrogates, toxicity
from stowage.plans.durable import written


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    judged = quality_rules.apply_rules(docs).withColumn("text", F.col("clean_text")).withColumn("n_chars", F.length("text").cast("long"))
    # Written once: a filter on a verdict would be pushed down and judge every text twice.
    return written(judged.select(*docs.columns, "kept"), "quality").where("kept").select(docs.columns)


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return toxicity.score(docs, labels).where("predicted = 0").select(docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = jaccard_join.link(docs, n=5, percent=80).where("doc_id <> component_id").select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(docs.columns)


def private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return surrogates.pseudonymise(docs, surrogates.key_of(spark)).withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    path = _tokenizer_assets.path
    return packing.pack(docs, path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, path("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", quality),
    ("toxicity", toxic),
    ("jaccard_join", near_copies),
    ("surrogates", private),
    ("packing", packed),
]

#: Trained scores, groups and packing cannot be said in SQL; tests/llm/test_pipeline.py holds each stage and the whole run against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)

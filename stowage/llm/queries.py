"""Registered queries of the training-data operators, thin over their modules."""

from __future__ import annotations

from collections.abc import Callable

from stowage import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from stowage.llm import byte_pairs, extraction, jaccard_join, licenses, packing, quality_rules, surrogates, toxicity, vector_links, warc


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return toxicity.score(docs, read(spark, sf_dir, "labels")).select("doc_id", "held_out", "score", "predicted", "n_segments")


def op2_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.link(read(spark, sf_dir, "documents").select("doc_id", "text"))


def op3_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extraction.extract(read(spark, sf_dir, "pages"))


def op4_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return surrogates.pseudonymise(docs, surrogates.key_of(spark)).select("doc_id", "text", "n_entities", "n_distinct", "n_collisions", "kinds")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    path = _tokenizer_assets.path
    return packing.pack(docs, path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, path("byte_bpe_50k.json"))


def op6_vector_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_links.link(read(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return quality_rules.apply_rules(docs).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


def op8_byte_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return byte_pairs.encode(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(read(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(read(spark, sf_dir, "documents").select("doc_id", "text"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_toxicity": op1_toxicity,
        "op2_jaccard_join": op2_jaccard_join,
        "op3_extraction": op3_extraction,
        "op4_surrogates": op4_surrogates,
        "op5_packing": op5_packing,
        "op6_vector_links": op6_vector_links,
        "op7_quality_rules": op7_quality_rules,
        "op8_byte_pairs": op8_byte_pairs,
        "op9_warc": op9_warc,
        "op10_licenses": op10_licenses,
    }


def oracle_sql() -> dict[str, str]:
    return {"op6_vector_links": vector_links.ORACLE, "op7_quality_rules": quality_rules.ORACLE, "op9_warc": warc.ORACLE}

"""One query for each operator, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from hostgraph.llm import decontaminate, hmm, matrices, oracles, packing, parity, quality, rules, suffixes, tokencount, warc
from hostgraph.llm.bpe import tokenizer_path
from hostgraph.llm.common import documents, table

VOCABULARY = "byte_bpe_50k.json"


def op1_hidden_markov_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hmm.score_texts(documents(spark, sf_dir))


def op2_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.remove_repeats(documents(spark, sf_dir), passage=suffixes.PASSAGE_BYTES)


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(decontaminate.find_contamination(documents(spark, sf_dir), table(spark, sf_dir, "benchmark")))


def op4_token_matrices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.token_matrices(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokencount.count_tokens(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return quality.score_quality(docs, quality.fit_classifier(docs, table(spark, sf_dir, "labels")))


def op8_content_addressed_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op9_parity_sketch_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return parity.link_documents(documents(spark, sf_dir))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return rules.QualityRules(docs).judge(docs)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op")}


def oracle_sql() -> dict[str, str]:
    return {name: getattr(oracles, key) for name in queries() if hasattr(oracles, key := name.split("_")[0].upper())}

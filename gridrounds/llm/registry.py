"""The subpackage's registered queries, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from gridrounds.llm import bestfit_packing, bpe_words, common, contracts, html_blocks, interleaved_media, jaccard_join, pii_bootstrap, quality_classifier, quality_rules, sharding, toxicity_chain


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(common.table(spark, sf_dir, "documents"), shards=8)


def op2_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_join(common.table(spark, sf_dir, "documents"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(common.table(spark, sf_dir, "documents"))


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract_pages(common.table(spark, sf_dir, "pages"))


def op5_bpe_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_words.encode_documents(common.table(spark, sf_dir, "documents"), bpe_words.tokenizer_path("word_bpe_49k.json"))


def op6_pii_bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_bootstrap.find_personal_data(common.table(spark, sf_dir, "documents"))


def op7_interleaved_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interleaved_media.document_media(common.table(spark, sf_dir, "documents"))


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.classify(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


def op9_bestfit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bestfit_packing.pack_documents(common.table(spark, sf_dir, "documents"))


def op10_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_chain.detect(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_sharding, op2_jaccard_join, op3_quality_rules, op4_html_extraction, op5_bpe_words, op6_pii_bootstrap, op7_interleaved_media, op8_quality_classifier, op9_bestfit_packing, op10_toxicity_chain]
    return {f.__name__: f for f in found} | contracts.queries()


def oracle_sql() -> dict[str, str]:
    """No operator's whole result can be said in SQL; what can be is a query of its own."""
    return dict(contracts.ORACLES)

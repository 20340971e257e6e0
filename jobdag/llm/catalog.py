"""The queries of this package, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from jobdag.llm import compression_rules, cotrain, decontaminate, html_text, jaccard_join, kneser_ney, line_dedup, mixing, repeats, sharding
from jobdag.llm.common import table


def op1_rendezvous_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents"), 24)


def op2_bayesian_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.near_classes(table(spark, sf_dir, "documents"))


def op3_layout_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract_text(table(spark, sf_dir, "pages"))


def op4_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser_ney.score_documents(table(spark, sf_dir, "documents"))


def op5_compression_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compression_rules.judge_documents(table(spark, sf_dir, "documents"))


def op6_deletion_neighbourhood(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.judge_documents(table(spark, sf_dir, "documents"), min_exact=1)


def op7_suffix_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.judge_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_cotraining(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cotrain.judge_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_sainte_lague_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_documents(table(spark, sf_dir, "documents"))


def op10_prefix_doubling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.judge_documents(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_rendezvous_sharding, op2_bayesian_jaccard_join, op3_layout_text, op4_kneser_ney, op5_compression_bands, op6_deletion_neighbourhood, op7_suffix_automaton, op8_cotraining, op9_sainte_lague_mix, op10_prefix_doubling)
}

ORACLES: dict[str, str] = {
    "op2_bayesian_jaccard_join": jaccard_join.ORACLE, "op6_deletion_neighbourhood": line_dedup.ORACLE,
    "op7_suffix_automaton": decontaminate.ORACLE, "op10_prefix_doubling": repeats.ORACLE,
}

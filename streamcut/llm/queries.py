"""One thin query per operator over its whole table, and the SQL twins where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exact_dedup, jaccard, licenses, lm_score, mixing, packing, pii, quality, secret_scan, substring_dedup
from .common import table


def op1_automaton_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan(table(spark, sf_dir, "documents"))


def op2_boosted_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan(table(spark, sf_dir, "documents"))


def op3_differencing_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op4_dice_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op5_recompression_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.cut_repeats(table(spark, sf_dir, "documents"))


def op6_grace_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.dedup(table(spark, sf_dir, "documents"))


def op7_line_chain_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.assess(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def op8_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


def op9_token_group_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = jaccard.components(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_shingles", "component_id")


def op10_context_tree_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.score(table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {
        "op1_automaton_secrets": op1_automaton_secrets,
        "op2_boosted_pii": op2_boosted_pii,
        "op3_differencing_pack": op3_differencing_pack,
        "op4_dice_licenses": op4_dice_licenses,
        "op5_recompression_repeats": op5_recompression_repeats,
        "op6_grace_exact_dedup": op6_grace_exact_dedup,
        "op7_line_chain_quality": op7_line_chain_quality,
        "op8_entropy_mixing": op8_entropy_mixing,
        "op9_token_group_join": op9_token_group_join,
        "op10_context_tree_score": op10_context_tree_score,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op4_dice_licenses": licenses.oracle(),
        "op6_grace_exact_dedup": exact_dedup.ORACLE,
        "op8_entropy_mixing": mixing.ORACLE,
    }

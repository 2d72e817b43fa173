"""The registered queries of this subpackage and, where SQL can express one, its equivalent for the cross-check."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, linejoin, linkrank, mixing_lm, mixture, nearjoin, pseudonyms, quality, repeats, unithash
from .common import table


def op1_feistel_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    # a fixed key, so that the result can be checked; in use the key is a secret of the caller
    return pseudonyms.pseudonymise(table(spark, sf_dir, "documents"), key="check key")


def op2_quality_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"))


def op3_prefix_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = linejoin.remove_lines(table(spark, sf_dir, "documents").select("doc_id", "text", F.size(F.split("text", "\n")).cast("long").alias("n_lines")))
    return lines.select("doc_id", "n_lines", F.size("removed_lines").cast("long").alias("n_removed"), "text")


def op4_line_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = unithash.remove_units(table(spark, sf_dir, "documents"), least_words=13)
    return cut.select("doc_id", "n_bytes", "n_removed", "n_spans", "spans", F.col("kept").cast("string").alias("text"))


def op5_interval_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove_repeats(table(spark, sf_dir, "documents"), length=200).drop("spans", "kept")


def op6_link_propagation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linkrank.judge(table(spark, sf_dir, "pages"))


def op7_chosen_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearjoin.near_duplicates(table(spark, sf_dir, "documents"), width=2, percent=80)


def op8_soft_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixture.rates(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing_lm.score(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_feistel_pseudonyms, op2_quality_bands, op3_prefix_join, op4_line_hashing, op5_interval_tree, op6_link_propagation, op7_chosen_path, op8_soft_mixing, op9_spaced_seeds, op10_context_mixing,
    )
}
ORACLES: dict[str, str] = {"op3_prefix_join": linejoin.ORACLE_SQL, "op6_link_propagation": linkrank.oracle()}

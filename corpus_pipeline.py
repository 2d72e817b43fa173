"""The corpus pipeline: quality rules, line dedup, near-duplicate removal, benchmark decontamination, mixing.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept, and returns a DataFrame that is written
as Parquet to the shared folder and read again as the next one's ``docs``.  All but the last return the columns of
``documents``; the last adds ``mix_rate`` and ``mix_copies``.

Null, empty and very long texts, repeated rows and empty tables are as each operator's module says.  Rows without a
``doc_id`` pass through all stages but the last, which has no rate for them.  Extra columns, whatever their names, are
dropped by the first stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crestjoin.llm import decontam, linejoin, mixture, nearjoin, quality
from crestjoin.llm.common import Scratch, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or the compression bands go."""
    return quality.passing(docs.select(*COLUMNS))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that match an earlier line go, and documents that have no word left for it."""
    kept = linejoin.remove_lines(docs.select(*COLUMNS))
    emptied = (F.size("removed_lines") > 0) & (F.regexp_replace("text", linejoin.SPACES, "") == "")
    return kept.filter(~F.coalesce(emptied, F.lit(False))).withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, similarity 0.8 or more) stays."""
    classes = nearjoin.near_duplicates(docs, width=5, percent=80)
    return docs.join(classes.filter("not kept").select("doc_id"), "doc_id", "left_anti").select(*COLUMNS)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap a benchmark item go."""
    hit = decontam.overlaps(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(hit, "doc_id", "left_anti").select(*COLUMNS)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rates that bring the domains to their target tokens; documents with no copy go."""
    return mixture.mixed(docs, table(spark, sf_dir, "labels"))


STAGES = [("quality rules", quality_rules), ("line dedup", line_dedup), ("near dedup", near_dedup), ("decontamination", decontamination), ("mixing", mixing)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = scratch.put(stage(spark, docs, sf_dir))
    return docs


#: SQL can't express the compression bands and the iterated fits.
ORACLE_SQL = None

"""Ranks over a whole table without bringing it into one task.

The table is range-partitioned by the order and written to the shared folder, so that counts and rows agree; each
partition is ranked by itself and starts where the partitions before it end (one number a partition on the driver).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import RankedInput
from ..sources.scratch import materialised


def placed(df: DataFrame, keys: Sequence[Column], ties: Sequence[Column] = (), parts: int | None = None) -> tuple[DataFrame, int]:
    """(rows with ``place`` (0-based, by keys then ties), ``first`` and ``dense`` (0-based place of the first equal key, and
    number of smaller keys), rows).  Equal keys stay in one partition."""
    spark = df.sparkSession
    parts = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    laid = materialised(df.repartitionByRange(parts, *keys).withColumn("_part", F.spark_partition_id()), "places")
    by = Window.partitionBy("_part").orderBy(*keys)
    ranked = laid.withColumn("place", F.row_number().over(Window.partitionBy("_part").orderBy(*keys, *ties)) - 1).withColumn("first", F.rank().over(by) - 1).withColumn("dense", F.dense_rank().over(by) - 1)
    counts = {r["_part"]: (r["n"], r["d"]) for r in ranked.groupBy("_part").agg(F.count("*").alias("n"), (F.max("dense") + 1).alias("d")).collect()}
    rows, n, d = [], 0, 0
    for part in sorted(counts):
        rows.append((part, n, d))
        n, d = n + counts[part][0], d + counts[part][1]
    offsets = spark.createDataFrame(rows, "_part int, _rows long, _keys long")
    out = ranked.join(F.broadcast(offsets), "_part")
    for name, add in (("place", "_rows"), ("first", "_rows"), ("dense", "_keys")):
        out = out.withColumn(name, F.col(name) + F.col(add))
    return out.drop("_part", "_rows", "_keys"), n


class PlacedTable:
    """A ranked input laid out on disk in score order; ``read`` gives a range of places.

    Each row has a number that rises with its place: the range partition in the upper bits, the row in the lower ones.
    A range of places is one range of numbers, so files and row groups outside it are skipped by their statistics."""

    SHIFT = 33

    def __init__(self, frame: DataFrame, counts: dict[int, int], score: str):
        self.frame, self.counts, self.score = frame, counts, score
        self.rows = sum(counts.values())
        self.columns = [c for c in frame.columns if c != "_number"]

    @classmethod
    def write(cls, leaf: RankedInput, frame: DataFrame, parts: int | None = None) -> PlacedTable:
        """One range-partitioned sort and one write; one count a partition comes to the driver."""
        parts = parts or max(1, int(frame.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        laid = frame.repartitionByRange(parts, *leaf.order()).sortWithinPartitions(*leaf.order()).withColumn("_number", F.monotonically_increasing_id())
        laid = materialised(laid, "placed")
        counts = laid.groupBy(F.shiftright("_number", cls.SHIFT).alias("part")).agg(F.count("*").alias("n")).collect()
        return cls(laid, {r["part"]: r["n"] for r in sorted(counts, key=lambda r: r["part"])}, leaf.score)

    def number(self, place: int) -> int:
        """The number of the row at a place; for the end, one that no row reaches."""
        for part, n in self.counts.items():
            if place < n:
                return (part << self.SHIFT) + place
            place -= n
        return 1 << 62

    def read(self, low: int, high: int) -> DataFrame:
        return self.frame.filter((F.col("_number") >= self.number(low)) & (F.col("_number") < self.number(high))).select(*self.columns)

    def score_at(self, place: int):
        return self.frame.filter(F.col("_number") == self.number(place)).select(self.score).first()[0]

"""Shared-folder scratch tables, skew-safe lookups and connected components for the operators of this subpackage."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A key with more than rows/HOT_PARTS rows is hot; there are at most HOT_PARTS of them, so a broadcast of one row each is bounded.
HOT_PARTS = 2000
#: Hash values that a sieve knows at most.
SIEVE = 1 << 20


#: Bytes of a table from which it is worth while to have its jobs' shuffle files removed at once.
LARGE = 8 << 20

#: Rows of an Arrow batch: texts are long, and a batch is held by the JVM and by its Python worker at once.
BATCH_ROWS = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir; only where it is unset, one of our own (local runs)."""
    folder = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not folder:
        folder = tempfile.mkdtemp(prefix="crestjoin-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


class Scratch:
    """Tables written as Parquet to the shared folder.  They cut lineage, survive lost executors, and are read back with
    column pruning; ``drop`` removes one as soon as nothing reads it any more."""

    def __init__(self, spark: SparkSession, what: str):
        self.spark, self.top = spark, f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
        self.made = 0

    def put(self, df: DataFrame) -> DataFrame:
        path = f"{self.top}/{self.made}"
        self.made += 1
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._crest_scratch = path
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        if at.getFileSystem(self.spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength() > LARGE:
            # the table stands for its plan: let the cleaner remove the shuffle files of the jobs that made it
            self.release()
        return out

    def release(self) -> None:
        """Lets the cleaner remove the shuffle files of jobs whose frames are gone."""
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, *frames: DataFrame) -> None:
        for df in frames:
            if path := getattr(df, "_crest_scratch", None):
                at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
                at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)


def lookup(rows: DataFrame, unique: DataFrame, key: str, count: str, total: int, how: str = "inner") -> DataFrame:
    """rows joined to ``unique`` (one row a key, ``count`` = its rows), hot keys by a broadcast of at most HOT_PARTS rows
    and the others by a shuffle, so that no key sends more than 1/HOT_PARTS of the rows to one task."""
    most = max(1000, total // HOT_PARTS)
    hot = unique.filter(F.col(count) > most)
    cold = unique.filter(F.col(count) <= most)
    heavy = F.broadcast(hot.select(key))
    return rows.join(F.broadcast(hot), key, "inner").unionByName(rows.join(heavy, key, "left_anti").join(cold, key, how), allowMissingColumns=how != "inner")


def sieved(rows: DataFrame, wanted: DataFrame, key: str, how: str = "left_semi") -> DataFrame:
    """The rows whose key may be among ``wanted`` (``left_semi``), or can't be (``left_anti``), without a shuffle of them: at
    most SIEVE hash values are broadcast, whatever the input.  The exact join that follows then shuffles fewer rows."""
    slot = F.pmod(F.xxhash64(key), F.lit(SIEVE)).cast("int").alias("_slot")
    return rows.withColumn("_slot", slot).join(F.broadcast(wanted.select(slot).distinct()), "_slot", how).drop("_slot")


def components(scratch: Scratch, edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable over ``edges`` (a, b), for every node that has an edge.

    Each round takes the least label among the neighbours and then jumps to the label's own label, all as joins and
    aggregations; labels are written to the shared folder each round."""
    both = scratch.put(edges.filter("a <> b").select("a", "b").unionByName(edges.filter("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = scratch.put(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("component")))
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), "component"), "b").groupBy("a").agg(F.min("component").alias("low"))
        drawn = labels.join(near.withColumnRenamed("a", "node"), "node", "left").select("node", F.col("component").alias("old"), F.least("component", "low").alias("component"))
        drawn = scratch.put(drawn)
        target = drawn.select(F.col("node").alias("component"), F.col("component").alias("further"))
        after = scratch.put(drawn.join(target, "component", "left").select("node", "old", F.least("component", "further").alias("component")))
        changed = after.filter("old <> component").limit(1).count()
        scratch.drop(labels, drawn)
        labels = after
        if not changed:
            scratch.drop(both)
            return labels.select("node", "component")

"""Intermediate tables in the shared folder of the cluster; they cut lineage and survive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    top = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not top:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        top = tempfile.mkdtemp(prefix="crestjoin-")
        spark.sparkContext.setCheckpointDir(top)
    return top.rstrip("/")


def path(spark: SparkSession, what: str) -> str:
    return f"{folder(spark)}/{what}-{uuid.uuid4().hex}"


def materialised(df: DataFrame, what: str = "rows") -> DataFrame:
    at = path(df.sparkSession, what)
    df.write.parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)

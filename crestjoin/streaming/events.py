"""Streaming forms: ranked pairs, running top-k state, session and sliding windows over a file source.

Every query runs with ``availableNow`` over the files that are there, writes what it emits to the shared folder, and
returns it as a batch, so the result can be compared with the batch query over all data."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.workloads import cents
from ..sources import scratch

VALUE = cents("value")


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("score", F.expr(VALUE))


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Runs the stream to its end and gives back what the sink holds: all rows, or those of the last full output."""
    spark = stream.sparkSession
    out, state = scratch.path(spark, "stream"), scratch.path(spark, "state")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("append" if mode == "append" else "overwrite").parquet(out)

    query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def stream_pairs(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """View and later purchase within an hour as a stream-stream join; the k best pairs of each day of purchase."""
    v = source(spark, sf_dir).filter("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("ts").alias("v_ts"), F.col("score").alias("v_score")).withWatermark("v_ts", "2 hours")
    p = source(spark, sf_dir).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("ts").alias("p_ts"), F.col("score").alias("p_score")).withWatermark("p_ts", "2 hours")
    # a stream-stream join needs an equality: hours, each view looking into its own and the next
    hour = lambda c: F.floor(F.unix_micros(c) / 3_600_000_000)
    v = v.withColumn("hour", F.explode(F.array(hour("v_ts"), hour("v_ts") + 1)))
    pairs = v.join(p.withColumn("hour", hour("p_ts")), "hour").filter("p_ts > v_ts AND p_ts <= v_ts + INTERVAL 1 HOUR")
    pairs = pairs.filter("v_ts >= p_ts - INTERVAL 1 HOUR")
    met = drained(pairs.select("view_id", "purchase_id", F.to_date("p_ts").alias("day"), F.expr("700 * v_score + 300 * p_score").alias("score")), "append")
    place = F.row_number().over(Window.partitionBy("day").orderBy(F.col("score").desc(), "view_id", "purchase_id"))
    return met.withColumn("n", place).filter(F.col("n") <= k).select(F.date_format("day", "yyyy-MM-dd").alias("day"), "view_id", "purchase_id", "score")


PAIRS_SQL = f"SELECT day, view_id, purchase_id, score FROM (SELECT strftime(p.ts, '%Y-%m-%d') AS day, v.event_id AS view_id, p.event_id AS purchase_id, 700 * {cents('v.value')} + 300 * {cents('p.value')} AS score FROM events v, events p WHERE v.event_type = 'view' AND p.event_type = 'purchase' AND v.ts < p.ts AND p.ts <= v.ts + INTERVAL 1 HOUR) t QUALIFY row_number() OVER (PARTITION BY day ORDER BY score DESC, view_id, purchase_id) <= 5"


def keep_best(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """The five best scores of a key so far: state of fixed size."""
    have = list(state.get[0]) if state.exists else []
    for b in batches:
        have += b["score"].tolist()
    have = sorted(have, reverse=True)[:5]
    state.update((have,))
    yield pd.DataFrame({"event_type": [key[0]] * len(have), "place": range(1, len(have) + 1), "score": have})


def stream_topk_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five best scores of each kind of event, kept in state; updates replace what was emitted before."""
    events = source(spark, sf_dir).select("event_type", "score")
    top = events.groupBy("event_type").applyInPandasWithState(keep_best, "event_type string, place int, score bigint", "best array<bigint>", "update", "NoTimeout")
    return drained(top, "update").groupBy("event_type", "place").agg(F.max("score").alias("score"))


STATE_SQL = f"SELECT event_type, CAST(n AS INTEGER) AS place, score FROM (SELECT event_type, {VALUE} AS score, row_number() OVER (PARTITION BY event_type ORDER BY {VALUE} DESC) AS n FROM events) t WHERE n <= 5"


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user: events less than six hours apart."""
    s = source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"), F.max("score").alias("best"))
    return drained(s.select("user_id", F.unix_micros("w.start").alias("start_us"), "n", "best"), "complete")


SESSION_SQL = f"SELECT user_id, CAST(min(us) AS BIGINT) AS start_us, CAST(count(*) AS BIGINT) AS n, max(score) AS best FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, epoch_us(ts) AS us, {VALUE} AS score, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts)) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events) t) u GROUP BY user_id, s"


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per kind, counts and best score in windows of an hour that start every quarter."""
    w = source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy("event_type", F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"), F.max("score").alias("best"))
    return drained(w.select("event_type", F.unix_micros("w.start").alias("start_us"), "n", "best"), "complete")


SLIDING_SQL = f"SELECT event_type, (epoch_us(ts) // 900000000 - i) * 900000000 AS start_us, CAST(count(*) AS BIGINT) AS n, max({VALUE}) AS best FROM events, (SELECT CAST(unnest(range(0, 4)) AS BIGINT) AS i) s GROUP BY 1, 2"


def stream_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event delivered twice, once kept: repeats are dropped within the watermark, so old keys leave the state."""
    twice = source(spark, sf_dir).select("event_id", "ts", "score")
    once = twice.unionByName(twice).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return drained(once.select("event_id", "score"), "append")


DISTINCT_SQL = f"SELECT event_id, {VALUE} AS score FROM events"

QUERIES = {"stream_distinct": (stream_distinct, DISTINCT_SQL), "stream_pairs": (stream_pairs, PAIRS_SQL), "stream_topk_state": (stream_topk_state, STATE_SQL), "stream_session": (stream_session, SESSION_SQL), "stream_sliding": (stream_sliding, SLIDING_SQL)}

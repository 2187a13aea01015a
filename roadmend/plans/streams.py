"""Queries that run a stream over the events to its end and return what it made."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadmend.plans import oracles
from roadmend.sources import fixtures
from roadmend.sources.io import shared
from roadmend.streaming import trips

EVENT = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = spark.readStream.schema(EVENT).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("trace_id"), "value", "props")


def name() -> str:
    return f"stream_{uuid.uuid4().hex}"


def stream_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events and mean value per device and day; complete mode, so the last day is there too."""
    got = trips.run_to_end(trips.counts(events(spark, sf_dir)), "complete")
    return got.select(F.unix_micros("start").alias("start_us"), "trace_id", "n", F.round("mean_value", 6).alias("mean_value"))


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = trips.run_to_end(trips.counts(events(spark, sf_dir), "1 day", "6 hours"), "complete")
    return got.select(F.unix_micros("start").alias("start_us"), "trace_id", "n")


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = trips.run_to_end(trips.sessions(events(spark, sf_dir)), "complete")
    return got.select(F.unix_micros("start").alias("start_us"), "trace_id", "n")


def stream_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The online trip splitter over the logger's fixes, written to the shared folder first as a source of files."""
    path = f"{shared(spark)}/fixes-{uuid.uuid4().hex}"
    fixes = fixtures.logger(spark, sf_dir).select("trace_id", "seq", F.col("ts_true").cast("timestamp").alias("ts"), "x", "y")
    fixes.repartition(4, "trace_id").sortWithinPartitions("trace_id", "seq").write.parquet(path)
    links = trips.run_to_end(trips.split_trips(trips.read(spark, path)))
    return links.groupBy("trace_id", "trip_no").agg(F.count("*").alias("n_links"), F.round(F.sum("len_m"), 3).alias("metres"))


QUERIES = {"stream_counts": stream_counts, "stream_sliding": stream_sliding, "stream_sessions": stream_sessions, "stream_trips": stream_trips}

DAY = 86_400_000_000
SQL = {
    "stream_counts": f"SELECT epoch_us(ts) // {DAY} * {DAY} AS start_us, user_id AS trace_id, count(*) AS n, round(avg(value), 6) AS mean_value FROM events GROUP BY 1, 2",
    "stream_sliding": f"SELECT (epoch_us(ts) // {DAY // 4} - k) * {DAY // 4} AS start_us, user_id AS trace_id, count(*) AS n FROM events, (VALUES (0), (1), (2), (3)) t(k) GROUP BY 1, 2",
    "stream_sessions": f"""
SELECT min(us) AS start_us, trace_id, count(*) AS n FROM (
  SELECT trace_id, us, sum(fresh) OVER (PARTITION BY trace_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id AS trace_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < {DAY // 2} THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY trace_id, s""",
}

SQL["stream_trips"] = oracles.chain(oracles.E_PARTS, "SELECT trace_id, trip_no, count(*) AS n_links, round(sum(len_m), 3) AS metres FROM links GROUP BY 1, 2")

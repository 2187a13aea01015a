"""The cleaning rules and the running map over streams of fixes.

Event time is the fix's stamp as ``timestamp`` (watermarks don't take stamps without a zone). Windows and deduplication are Spark's own; the
trip splitter keeps, per trace, its last fix, heading and trip number, which a timer drops when the trace falls silent.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from roadmend.operators import incremental
from roadmend.sources.io import shared

FIX = T.StructType([T.StructField("trace_id", T.LongType()), T.StructField("seq", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())])
LINK = "trace_id long, trip_no long, seq long, ax double, ay double, bx double, by double, len_m double, heading_deg double"


def read(spark: SparkSession, path: str, schema: T.StructType = FIX, files_per_batch: int | None = None, fmt: str = "parquet") -> DataFrame:
    """A stream of the files of a folder, in the order in which they were written."""
    reader = spark.readStream.schema(schema).format(fmt)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.load(path)


def deduplicated(fixes: DataFrame, key: list[str], late: str = "2 days", ts: str = "ts") -> DataFrame:
    """Each fix once, as long as its repeats come within the watermark."""
    return fixes.withWatermark(ts, late).dropDuplicatesWithinWatermark(key)


def counts(fixes: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "2 days", by: str = "trace_id", ts: str = "ts") -> DataFrame:
    """Fixes and mean value per device and window, tumbling or sliding; rows later than the watermark are dropped."""
    window = F.window(ts, width, slide) if slide else F.window(ts, width)
    value = [F.avg("value").alias("mean_value")] if "value" in fixes.columns else []
    return fixes.withWatermark(ts, late).groupBy(window.alias("w"), by).agg(F.count("*").alias("n"), *value).select(F.col("w.start").alias("start"), by, "n", *(["mean_value"] if value else []))


def sessions(fixes: DataFrame, gap: str = "12 hours", late: str = "2 days", by: str = "trace_id", ts: str = "ts") -> DataFrame:
    """Trips cut by silence alone."""
    return fixes.withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("w"), by).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n")


def near_profiles(fixes: DataFrame, laid: DataFrame, cell_m: float = 60.0) -> DataFrame:
    """Stream against a static map: fixes with the profiles of their cell; Spark broadcasts the map if its size allows, else shuffles."""
    cell = lambda c: F.floor(F.col(c) / cell_m).cast("long")
    right = laid.select("road_id", "prof_no", cell("px").alias("cx"), cell("py").alias("cy"))
    return fixes.withColumns({"cx": cell("x"), "cy": cell("y")}).join(right, ["cx", "cy"])


def meetings(a: DataFrame, b: DataFrame, within: str = "10 minutes", late: str = "1 day", key: str = "cell") -> DataFrame:
    """Two streams: what is in one cell within a span of time. Both watermarks and the span bound the state."""
    left = a.withWatermark("ts", late).select(F.col(key).alias("a_key"), F.col("ts").alias("a_ts"), F.col("trace_id").alias("a_trace"))
    right = b.withWatermark("ts", late).select(F.col(key).alias("b_key"), F.col("ts").alias("b_ts"), F.col("trace_id").alias("b_trace"))
    span = F.expr(f"b_ts BETWEEN a_ts - INTERVAL {within} AND a_ts + INTERVAL {within}")
    return left.join(right, (F.col("a_key") == F.col("b_key")) & span & (F.col("a_trace") < F.col("b_trace")))


def split_trips(fixes: DataFrame, max_gap_m: float = 300.0, max_turn_deg: float = 45.0, idle_ms: int = 7 * 86_400_000, late: str = "2 days") -> DataFrame:
    """The trip splitter online: the rules, numbering and links of ``prep.split_trips`` for fixes that come in order of their trace.

    State per trace: last position, heading and trip number. A trace that is silent for ``idle_ms`` of event time is forgotten.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        x, y, heading, trip = state.get if state.exists else (None, None, None, 0)
        rows, newest = [], 0
        for pdf in batches:
            pdf = pdf.sort_values("seq")
            newest = max(newest, int(pdf["ts"].max().timestamp() * 1000) if pdf["ts"].notna().any() else 0)
            for seq, bx, by in zip(pdf["seq"], pdf["x"], pdf["y"], strict=True):
                if x is not None:
                    length = math.hypot(bx - x, by - y)
                    if length > 0:
                        now = math.degrees(math.atan2(by - y, bx - x))
                        gap = length > max_gap_m
                        turn = heading is not None and abs((now - heading + 180) % 360 - 180) > max_turn_deg
                        trip += gap or turn
                        heading = now
                        if not gap:
                            rows.append((key[0], trip, seq, x, y, bx, by, length, now))
                x, y = bx, by
        if x is not None:
            state.update((float(x), float(y), heading, int(trip)))
        if newest:
            state.setTimeoutTimestamp(max(newest, state.getCurrentWatermarkMs()) + idle_ms)
        yield pd.DataFrame(rows, columns=["trace_id", "trip_no", "seq", "ax", "ay", "bx", "by", "len_m", "heading_deg"])

    return fixes.withWatermark("ts", late).groupBy("trace_id").applyInPandasWithState(step, LINK, "x double, y double, heading double, trip long", "append", GroupStateTimeout.EventTimeTimeout)


def running_map(crossings: DataFrame, path: str, checkpoint: str, **trigger):
    """Merges each micro-batch's crossings into the state table at ``path``, tile by tile where they name one. A batch that was merged before a restart isn't merged again."""
    keys = [*(["tile"] if "tile" in crossings.columns else []), *incremental.KEYS]

    def merge(batch: DataFrame, number: int) -> None:
        incremental.merge_into(path, incremental.to_state(batch, keys=keys), number)

    return crossings.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def run_to_end(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now and reads back what it wrote as files in the shared folder: each batch's rows, or in complete mode the last batch's. No
    rows pass through the driver, and a batch that runs again overwrites its own files."""
    spark = df.sparkSession
    path = f"{shared(spark)}/stream-{uuid.uuid4().hex}"
    written: list[int] = []

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")
        written.append(number)

    df.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{path}-progress").trigger(availableNow=True).start().awaitTermination()
    if not written:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*(f"{path}/batch={n}" for n in (written[-1:] if mode == "complete" else sorted(set(written)))))

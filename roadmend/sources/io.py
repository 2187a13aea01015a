"""Readers and writers of fixes and maps."""

from __future__ import annotations

import tempfile
import struct
import xml.etree.ElementTree as ET
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from roadmend.sources import schema


#: Text formats keep microseconds only if told to.
STAMP = "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"


def write_fixes(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    df.write.mode(mode).option("timestampNTZFormat", STAMP).format(fmt).save(path)


def read_fixes(spark: SparkSession, path: str, fmt: str = "parquet", fixes: T.StructType = schema.FIX, **options: str) -> DataFrame:
    """Fixes with a declared schema, never an inferred one, from Parquet, ORC, CSV or JSON."""
    df = spark.read.option("timestampNTZFormat", STAMP).options(**options).schema(fixes).format(fmt).load(path)
    return schema.assert_schema(df, fixes)


def read_xml(spark: SparkSession, path: str, row: str = "trkpt") -> DataFrame:
    """Points of XML trace files: (lon, lat, ts, file)."""
    kind = "_lat double, _lon double, time string"
    df = spark.read.format("xml").option("rowTag", row).schema(kind).load(path)
    return df.select(F.col("_lon").alias("lon"), F.col("_lat").alias("lat"), F.col("time").cast("timestamp_ntz").alias("ts"), F.input_file_name().alias("file"))


def write_state(df: DataFrame, path: str, by: str = "tile", mode: str = "overwrite") -> None:
    """Partitioned by tile, so a batch reads and rewrites the tiles that it touches only; each tile's rows come from one task."""
    df.repartition(by).write.mode(mode).partitionBy(by).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, by: list[str]) -> None:
    """Bucketed and sorted, so that joins and aggregates on the key need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).saveAsTable(table)


def to_wkb(vertices: Column) -> Column:
    """A polyline as well-known binary, little-endian, by expressions alone."""
    le = lambda x, n: F.concat(*(F.unhex(F.substring(F.lpad(F.hex(x), 2 * n, "0"), 2 * (n - i) - 1, 2)) for i in range(n)))
    head = F.concat(F.unhex(F.lit("01")), F.unhex(F.lit("02000000")), le(F.size(vertices), 4))
    return F.concat(head, _doubles(vertices))


@F.pandas_udf(T.BinaryType())
def _doubles(vertices: pd.Series) -> pd.Series:
    return vertices.map(lambda vs: b"".join(struct.pack("<dd", v["x"], v["y"]) for v in vs))


def from_wkb(data: bytes) -> list[tuple[float, float]]:
    kind, n = struct.unpack("<II", data[1:9])
    if data[0] != 1 or kind != 2:
        raise ValueError("not a little-endian line")
    return [struct.unpack("<dd", data[9 + 16 * i : 25 + 16 * i]) for i in range(n)]


class TraceSource(DataSource):
    """``spark.read.format("traces").option("paths", "a.xml,b.xml")``: a partition per trace file, numbered points."""

    @classmethod
    def name(cls) -> str:
        return "traces"

    def schema(self) -> str:
        return "trace_id long, seq long, lon double, lat double, ts string"

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return TraceReader(self.options["paths"].split(","))


class TraceReader(DataSourceReader):
    def __init__(self, paths: list[str]) -> None:
        self.paths = paths

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((i, p)) for i, p in enumerate(self.paths)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        trace, path = partition.value
        for seq, p in enumerate(e for e in ET.parse(path).iter() if e.tag.rpartition("}")[2] == "trkpt"):
            when = next((c.text for c in p if c.tag.rpartition("}")[2] == "time"), None)
            yield trace, seq, float(p.get("lon")), float(p.get("lat")), when


def shared(spark: SparkSession) -> str:
    """The folder that the driver and all executors see; a temporary one only where none is configured, as in tests."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not found:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="roadmend-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")

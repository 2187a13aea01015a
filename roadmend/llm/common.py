"""What the text operators share: folders that all executors see, words, and Arrow batches.

A task may be run again on another executor at any time, so no operator keeps anything on a machine's own
disk: what is needed more than once is written as Parquet into the folder that ``spark.checkpoint.dir`` names.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Words are separated by these six characters and by nothing else; ``bytes.split()`` splits at the same ones.
SPACE = "\\x20\\x09-\\x0D"
#: Lower-cases A-Z in UTF-8 bytes and leaves all else alone.
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see; a temporary one only where none is configured."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = spark.sparkContext.getCheckpointDir()
    if not found:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="roadmend-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def settle(df: DataFrame, name: str) -> DataFrame:
    """Writes a table into the shared folder and reads it back: the lineage is cut and lost executors don't matter."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.settled_at = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes what ``settle`` wrote, once nothing will read it again."""
    for df in frames:
        jvm = df.sparkSession.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(df.settled_at)
        at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def encoded(column: pa.Array) -> Iterator[bytes]:
    """Each text as UTF-8 bytes; null counts as empty."""
    for x in column.cast(pa.large_binary()):
        yield x.as_py() or b""


def columns(batches: Iterable[pa.RecordBatch]) -> Iterator[list[pa.Array]]:
    for batch in batches:
        yield batch.columns


def arrow(schema: pa.Schema, *values: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([v if isinstance(v, pa.Array) else pa.array(v, type=f.type) for v, f in zip(values, schema, strict=True)], schema=schema)

"""From raw documents to shards: quality rules, near-duplicates, benchmark passages, the mix of sources, shards.

Each stage takes what its predecessor kept, written as Parquet and read again. All but the last return the columns of documents; the last
returns a row per document that is left, with its shard and its place there.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmend.llm import decontaminate, mixing, quality, simhash
from roadmend.llm import shard as sharding
from roadmend.llm.common import settle, table


def by_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out documents that the quality rules reject."""
    return quality.judge(docs, table(spark, sf_dir, "labels"), carry=True).where("kept").select(*docs.columns)


def by_likeness(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves one document of each group of near-duplicates, the one with the smallest id. The stage has its own shape: five-word shingles, a wider radius."""
    return simhash.keep_first(docs)


def by_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out documents that benchmark passages contaminate."""
    keyed = docs.withColumn("_key", F.struct("doc_id", F.xxhash64("text").alias("t")))
    bad = decontaminate.decontaminate(keyed.select("_key", "text"), table(spark, sf_dir, "benchmark"), id_col="_key").where("contaminated").select("_key").distinct()
    return keyed.join(bad, "_key", "left_anti").select(*docs.columns)


def by_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Samples documents so that sources, languages and topics come near their target weights."""
    return mixing.keep_sampled(docs)


def into_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deals documents to 24 shards of near equal bytes."""
    return sharding.digest(sharding.shard(docs.select("doc_id", "text"), 24))


STAGES = [("quality", by_quality), ("near_duplicates", by_likeness), ("decontamination", by_benchmark), ("mixing", by_mix), ("sharding", into_shards)]

#: SQL can express neither the hashes nor the automaton of these stages; tests/llm holds them against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)

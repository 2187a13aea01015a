"""Connected components of a graph of links, as joins and aggregates in rounds; nothing but two sums comes to the driver."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import settle


def local(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest node of each node's component, for nodes 0 to n-1 and links a[i]-b[i] in memory."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        while not np.array_equal(up := new[new], new):
            new = up
        if np.array_equal(new, root):
            return root
        root = new


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``links`` (hi, lo) that isn't the smallest of its component.

    Stars are made around smaller and smaller nodes, first over larger and then over smaller neighbours, until nothing
    changes; the number of rounds grows as the logarithm of the graph. Hot nodes are aggregated before the shuffle, and
    the joins are such that Spark splits skewed keys.
    """
    now = settle(links.where("hi <> lo").select(F.greatest("hi", "lo").alias("hi"), F.least("hi", "lo").alias("lo")).distinct(), "links")
    before = None
    for _ in range(rounds):
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        lowest = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(lowest, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).unionByName(lowest.select("hi", F.col("m").alias("lo"))).distinct()
        now = settle(small, "links")
        sums = now.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("hi", "lo")).alias("x")).first()
        if sums == before:
            break
        before = sums
    else:
        raise RuntimeError(f"components didn't settle in {rounds} rounds")
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root"))

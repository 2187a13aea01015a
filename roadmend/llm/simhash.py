"""SimHash near-duplicates by covering locality-sensitive hashing.

A fingerprint has 64 bits for each seed; two documents are linked when theirs differ in ``radius`` bits or fewer. It is cut into parts. Differing bits that
number the radius at most leave some part with ``part_radius`` = radius / parts of them at most. Within a part, bit i carries a vector
of part_radius + 1 bits, and mask v keeps the bits whose vector has odd overlap with v. For any part_radius differing bits
there is a v that overlaps each of their vectors evenly, so of the 2^(part_radius+1) - 1 = 31 masks one hides all differences: every
pair within the radius meets in some table, with certainty.

``QUERY`` is one part of 64 bits and radius 4 over four-word shingles. ``COPIES`` is for near copies: five-word shingles, 128 bits in four parts of 32, radius 19, so that 124
tables find whatever differs in 15 % of the bits. Two documents whose shingles have a Jaccard similarity of 0.9 differ in 13 bits on average, at 0.8 in 19.

Fingerprints are compared once per distinct value. A bucket is searched from a frontier that shrinks what is left, so a
dense bucket costs little more than its size, and it gives a star, never its pairs. A bucket of more than ``BUCKET``
values is cut into blocks, and each two blocks meet in a task of their own, so no task holds an unbounded bucket.

Null and empty texts, and texts of spaces, have fingerprint zero and are linked like any other. Rows that repeat share their
component. A null id counts as no id: it is never the smallest. An empty table gives an empty result. Only the two columns named are read, so others can't clash.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import LOWER, encoded, settle
from roadmend.llm.linking import components, local

BUCKET = 20_000


@dataclass(frozen=True)
class Shape:
    shingle: int = 4
    seeds: tuple[int, ...] = (42,)
    part_bits: int = 64
    radius: int = 4

    @property
    def parts(self) -> int:
        return 64 * len(self.seeds) // self.part_bits

    @property
    def part_radius(self) -> int:
        return self.radius // self.parts


QUERY = Shape()
COPIES = Shape(shingle=5, seeds=(42, 43), part_bits=32, radius=19)
#: Pairs compared at once, and values up to which a bucket's pairs are compared by shifting it against itself.
AT_ONCE, SMALL = 1 << 22, 16


def fingerprint(text: bytes, shape: Shape = QUERY) -> tuple[int, ...]:
    """A signed 64-bit number for each seed: a bit is set if it is set in over half of the shingles' hashes."""
    words, size = text.translate(LOWER).split(), shape.shingle
    if not words:
        return (0,) * len(shape.seeds)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = ends - np.fromiter(map(len, words), np.int64, len(words))
    n, digest = max(1, len(words) - size + 1), xxhash.xxh64_intdigest
    ends = ends[size - 1 :] if len(words) >= size else ends[-1:]
    shingles = [line[a:b] for a, b in zip(starts[:n].tolist(), ends.tolist(), strict=True)]
    out = []
    for seed in shape.seeds:
        h = np.fromiter((digest(x, seed) for x in shingles), np.uint64, n)
        ones = np.unpackbits(h.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
        out.append(int(np.packbits(2 * ones > n).view(">i8")[0]))
    return tuple(out)


def fingerprints(docs: DataFrame, id_col: str, text_col: str, shape: Shape) -> DataFrame:
    """(id, text_key, node, fp0, ...): node names the fingerprint, with one seed by itself."""
    names = [f"fp{k}" for k in range(len(shape.seeds))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = [fingerprint(t, shape) for t in encoded(batch.column(1))]
            cols = [pa.array(c, pa.int64()) for c in zip(*prints, strict=True)] if prints else [pa.array([], pa.int64())] * len(names)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *cols], names=["id", "text_key", *names])

    got = docs.select(id_col, text_col, F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("_key")).mapInArrow(run, f"id {docs.schema[id_col].dataType.simpleString()}, text_key long, " + ", ".join(f"{n} long" for n in names))
    return got.withColumn("node", F.col("fp0") if len(names) == 1 else F.xxhash64(*names))


def masks(radius: int = QUERY.part_radius, bits: int = 64) -> list[int]:
    """Signed 64-bit masks of the tables of a part."""
    n = (1 << radius + 1) - 1
    vectors = [1 + i % n for i in range(bits)]
    kept = [sum(1 << i for i, m in enumerate(vectors) if (m & v).bit_count() % 2) for v in range(1, n + 1)]
    return [k - (1 << 64) if k >> 63 else k for k in kept]


def near(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Whether fingerprints, the last axis, differ in so many bits at most."""
    bits = np.bitwise_count((a ^ b).view(np.uint64))
    return (bits[..., 0] if bits.shape[-1] == 1 else bits.sum(axis=-1, dtype=np.int16)) <= radius


def search(values: np.ndarray, radius: int) -> np.ndarray:
    """For each of ``values`` (n x seeds, distinct) the first that it is connected with."""
    root = np.full(len(values), -1)
    left = np.arange(len(values))
    while len(left):
        start = left[0]
        root[start] = start
        left, front = left[1:], np.array([start])
        while len(front) and len(left):
            hit = np.zeros(len(left), bool)
            step = max(1, AT_ONCE // (len(left) * values.shape[1]))
            for k in range(0, len(front), step):
                rest = np.flatnonzero(~hit)
                hit[rest] |= near(values[front[k : k + step]][:, None], values[left[rest]][None, :], radius).any(axis=0)
            front, left = left[hit], left[~hit]
            root[front] = start
    return root


def stars(nodes: np.ndarray, values: np.ndarray, group: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (node, smaller node) that join within each group what is within the radius; groups are contiguous, nodes sorted in them."""
    edge = np.flatnonzero(np.diff(group)) + 1
    starts = np.concatenate([[0], edge])
    sizes = np.diff(np.concatenate([starts, [len(group)]]))
    a, b = [], []
    each = np.repeat(sizes, sizes)
    few = np.flatnonzero((each > 1) & (each <= SMALL))
    n, v, g = nodes[few], values[few], group[few]
    for s in range(1, SMALL):
        if len(v) <= s:
            break
        same = np.flatnonzero(g[:-s] == g[s:])
        if not len(same):
            break
        same = same[near(v[same], v[same + s], radius)]
        a.append(n[same + s])
        b.append(n[same])
    for k in np.flatnonzero(sizes > SMALL):
        here = slice(starts[k], starts[k] + sizes[k])
        own, first = np.unique(nodes[here], return_index=True)
        root = own[search(values[here][first], radius)]
        a.append(own[own != root])
        b.append(root[own != root])
    if not a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    nodes, at = np.unique(np.concatenate([*a, *b]), return_inverse=True)
    half = len(at) // 2
    root = nodes[local(len(nodes), at[:half], at[half:])]
    return nodes[nodes != root], root[nodes != root]


def joined(batches: Iterator[pa.RecordBatch], shape: Shape) -> Iterator[pa.RecordBatch]:
    """Stars of sorted rows (bucket, block, fp0, ...), as the fingerprints of either end; a bucket that runs on in the next batch waits for it."""
    rows: np.ndarray | None = None
    names = [f"{end}{k}" for end in ("hi", "lo") for k in range(len(shape.seeds))]

    def links(own: np.ndarray) -> pa.RecordBatch:
        new = np.any(own[:2, 1:] != own[:2, :-1], axis=0)
        values = own[2:].T.copy()
        known, nodes = (values[:, 0], values[:, 0]) if values.shape[1] == 1 else np.unique(values, axis=0, return_inverse=True)
        hi, lo = stars(nodes.reshape(-1), values, np.concatenate([[0], np.cumsum(new)]), shape.radius)
        cols = [hi, lo] if values.shape[1] == 1 else [*known[hi].T, *known[lo].T]
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=names)

    for batch in batches:
        if not batch.num_rows:
            continue
        more = np.array([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns])
        rows = more if rows is None else np.concatenate([rows, more], axis=1)
        differs = np.flatnonzero(np.any(rows[:2] != rows[:2, -1:], axis=0))
        cut = int(differs[-1]) + 1 if len(differs) else 0
        if cut > 100_000 or cut and rows.shape[1] - cut < cut:
            yield links(rows[:, :cut])
            rows = rows[:, cut:].copy()
    if rows is not None and rows.shape[1]:
        yield links(rows)


def near_links(prints: DataFrame, shape: Shape = QUERY, bucket: int = BUCKET) -> DataFrame:
    """Links (hi, lo) among distinct fingerprints (node, fp0, ...), enough to connect whatever is within the radius."""
    values = [f"fp{k}" for k in range(len(shape.seeds))]
    parts = [F.shiftrightunsigned(v, at) for v in values for at in range(0, 64, shape.part_bits)]
    keys = [p.bitwiseAND(F.lit(m)) for p in parts for m in masks(shape.part_radius, shape.part_bits)]
    # a bucket is a table and a key: side by side where the key leaves room, else hashed together, which may let two buckets meet
    name = (lambda t, k: F.shiftleft(F.lit(t).cast("long"), 32).bitwiseOR(k)) if shape.part_bits <= 32 else (lambda t, k: F.xxhash64(F.lit(t), k))
    rows = prints.select(F.explode(F.array(*(name(t, k) for t, k in enumerate(keys)))).alias("bucket"), *values)
    large = rows.groupBy("bucket").agg(F.count("*").alias("n")).where(F.col("n") > bucket).select("bucket", F.ceil(F.col("n") / bucket).cast("int").alias("blocks"))
    rows = rows.join(large, "bucket", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    own = F.pmod(F.xxhash64(*values), F.col("blocks")).cast("int")
    pair = lambda k: F.least(k, F.col("own")).cast("long") * (1 << 31) + F.greatest(k, F.col("own"))
    meets = F.when(F.col("blocks") == 1, F.array(F.lit(0).cast("long"))).otherwise(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), pair))
    dealt = rows.withColumn("own", own).select("bucket", F.explode(meets).alias("block"), *values)
    ends = ", ".join(f"{end}{k} long" for end in ("hi", "lo") for k in range(len(values)))
    got = dealt.repartition("bucket", "block").sortWithinPartitions("bucket", "block", *values).mapInArrow(lambda b: joined(b, shape), ends)
    if len(values) == 1:
        return got.toDF("hi", "lo")
    return got.select(*(F.xxhash64(*(f"{end}{k}" for k in range(len(values)))).alias(end) for end in ("hi", "lo")))


def classes(docs: DataFrame, id_col: str, text_col: str, shape: Shape, bucket: int) -> DataFrame:
    """(id, text_key, node, fp0, ..., first): first is the least (id, text_key) of the row's component, null where no row of it has an id."""
    values = [f"fp{k}" for k in range(len(shape.seeds))]
    prints = settle(fingerprints(docs, id_col, text_col, shape), "prints")
    row = F.when(F.col("id").isNotNull(), F.struct("id", "text_key"))
    each = settle(prints.groupBy("node", *values).agg(F.min(row).alias("first")), "distinct")
    roots = components(near_links(each.select("node", *values), shape, bucket))
    # written, so that the join deals both sides out anew and Spark can split a component that holds many fingerprints
    rooted = settle(each.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "rooted")
    least = settle(rooted.groupBy("root").agg(F.min("first").alias("least")), "least")
    known = settle(rooted.join(least, "root").select("node", F.col("least").alias("first")), "known")
    return prints.join(known, "node")


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shape: Shape = QUERY, bucket: int = BUCKET) -> DataFrame:
    """One row per document: its fingerprint (16 hexadecimal digits a seed) and component_id, the smallest id that links reach."""
    digits = F.concat(*(F.lower(F.lpad(F.hex(f"fp{k}"), 16, "0")) for k in range(len(shape.seeds))))
    return classes(docs, id_col, text_col, shape, bucket).select(F.col("id").alias(id_col), digits.alias("fingerprint"), F.col("first.id").alias("component_id"))


def keep_first(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shape: Shape = COPIES) -> DataFrame:
    """One document of each component, the one with the smallest id; those without an id stay. A document is an id with its text: rows that repeat both stay together."""
    found = classes(docs, id_col, text_col, shape, BUCKET).where(F.col("id").isNotNull())
    gone = found.where((F.col("id") != F.col("first.id")) | (F.col("text_key") != F.col("first.text_key"))).select("id", "text_key").distinct()
    own = docs.withColumn("_key", F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))))
    return own.join(gone.select(F.col("id").alias(id_col), F.col("text_key").alias("_key")), [id_col, "_key"], "left_anti").select(*docs.columns)

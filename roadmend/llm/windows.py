"""Substring duplicates by super-k-mer partitioning.

Every window of ``WINDOW`` consecutive words has a minimiser, the least hash among its runs of ``SEED_WORDS`` words. Windows
in a row that share it travel as one packed string of words to the minimiser's bucket, where the windows of all strings are sorted
and equal ones counted exactly: the least document among them is the one that keeps its words.

A first pass sends only (minimiser, document). Minimisers of one document alone can't hold a shared window, and a bit
field of fixed size (``FIELD`` bits) tells most of them; bits that collide cost travel, never results. A minimiser of more than ``BUCKET``
strings, of ``PIECE`` windows at most each, is marked in a second field, and its windows travel one by one as 128-bit digests which are aggregated before they are shuffled, so no bucket
is unbounded whatever the number of copies.

Ids are whole numbers, or strings that say one; any other raises an error. Columns other than id and text are not read, so their names can't clash.
Null texts have no words. Rows without an id take no part and keep all words. Rows that repeat an id count as one document, each judged on its own
text. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import encoded, settle

WINDOW, SEED_WORDS = 50, 12
#: Strings of a minimiser up to which they meet in one bucket, and bits of either field.
BUCKET, FIELD = 2048, 1 << 27
#: Windows that travel as one string at most; with BUCKET this bounds what a bucket holds in words.
PIECE = 256
#: Words whose hashes a task remembers.
REMEMBER = 200_000
ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]


class Hashes(dict):
    """Word to 64-bit hash, counted on demand."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= REMEMBER:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * ODD[3]
    return h ^ (h >> np.uint64(29))


def together(h: np.ndarray, size: int) -> np.ndarray:
    """A hash of each run of ``size`` hashes, by doubling."""
    have, out = 1, mixed(h)
    while have < size:
        step = min(have, size - have)
        out = mixed(out[: len(out) - step] * ODD[have % 3] + out[step:])
        have += step
    return out


def least(h: np.ndarray, size: int) -> np.ndarray:
    """The least of each run of ``size``."""
    have = 1
    while have < size:
        step = min(have, size - have)
        h = np.minimum(h[: len(h) - step], h[step:])
        have += step
    return h


def runs(hashes: np.ndarray, window: int, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Minimiser, first window and end of each run of windows that share it; where text repeats itself a run goes on and on, and is cut after ``PIECE`` windows."""
    low = least(together(hashes, seed), window - seed + 1)
    start = np.concatenate([[0], np.flatnonzero(low[1:] != low[:-1]) + 1])
    size = np.diff(np.append(start, len(low)))
    if size.max() > PIECE:
        pieces = -(-size // PIECE)
        nth = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = np.repeat(start, pieces) + nth * PIECE
    return low[start].astype(np.int64), start, np.concatenate([start[1:], [len(low)]])


def word_hashes(words: list[bytes], known: Hashes) -> np.ndarray:
    return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def minimisers(docs: DataFrame, window: int, seed: int) -> DataFrame:
    """(minimiser, doc, n): the strings of the minimiser in each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Hashes()
        for batch in batches:
            keys, docs, times = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for d, text in zip(batch.column(0).to_pylist(), encoded(batch.column(1)), strict=True):
                words = text.split()
                if d is not None and len(words) >= window:
                    own, n = np.unique(runs(word_hashes(words, known), window, seed)[0], return_counts=True)
                    keys.append(own)
                    docs.append(np.full(len(own), d))
                    times.append(n)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in (keys, docs, times)], names=["key", "doc", "n"])

    return docs.mapInArrow(run, "key long, doc long, n long")


def field(keys: DataFrame, bits: int) -> np.ndarray:
    """A field of ``bits`` bits in which those of the keys are set; at most bits / 64 rows come to the driver."""
    at = F.col("key").bitwiseAND(F.lit(bits - 1))
    cells = keys.select(F.shiftright(at, 6).cast("int").alias("cell"), F.expr("shiftleft(1L, cast(key & 63 as int))").alias("b")).groupBy("cell").agg(F.bit_or("b").alias("b")).toArrow()
    out = np.zeros(bits // 64, np.uint64)
    out[cells["cell"].to_numpy()] = cells["b"].to_numpy().view(np.uint64)
    return out


def has(field: np.ndarray, keys: np.ndarray) -> np.ndarray:
    at = keys & (len(field) * 64 - 1)
    return (field[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) > 0


TRAVEL = pa.schema([("key", pa.int64()), ("packed", pa.binary()), ("doc", pa.int64()), ("text_key", pa.int64()), ("at", pa.int32()), ("hot", pa.bool_())])


def travelling(docs: DataFrame, shared: np.ndarray, hot: np.ndarray, window: int, seed: int) -> DataFrame:
    """Packed strings of words of shared minimisers, and digests of the windows of hot ones."""
    sent = docs.sparkSession.sparkContext.broadcast((shared, hot))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, (shared, hot) = Hashes(), sent.value
        rows: list[tuple] = []
        for batch in batches:
            for d, text in zip(batch.column(0).to_pylist(), encoded(batch.column(1)), strict=True):
                words = text.split()
                if d is None or len(words) < window:
                    continue
                keys, start, end = runs(word_hashes(words, known), window, seed)
                here = np.flatnonzero(has(shared, keys))
                if not len(here):
                    continue
                text_key = signed(xxhash.xxh64_intdigest(text, 42))
                for k, a, b, is_hot in zip(keys[here].tolist(), start[here].tolist(), end[here].tolist(), has(hot, keys[here]).tolist(), strict=True):
                    if is_hot:
                        rows += [(k, xxhash.xxh128_digest(b" ".join(words[i : i + window])), d, text_key, i, True) for i in range(a, b)]
                    else:
                        rows.append((k, b" ".join(words[a : b + window - 1]), d, text_key, a, False))
                if len(rows) > 20_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), TRAVEL, strict=True)], schema=TRAVEL)
                    rows = []
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), TRAVEL, strict=True)], schema=TRAVEL)

    return docs.mapInArrow(run, "key long, packed binary, doc long, text_key long, at int, hot boolean")


def bucket_runs(rows: list[tuple[bytes, int, int, int]], window: int) -> list[tuple[int, int, int, int]]:
    """Of one bucket's strings (packed, doc, text_key, at): the runs of words (doc, text_key, begin, end) that a smaller document has too."""
    docs: dict[bytes, int] = {}
    for packed, doc, _, _ in rows:
        if doc < docs.get(packed, doc + 1):
            docs[packed] = doc
    first: dict[bytes, list[int]] = {}
    if len(docs) > 1:
        every = []
        for s, (packed, doc) in enumerate(docs.items()):
            gaps = [-1, *(i for i, c in enumerate(packed) if c == 32), len(packed)]
            first[packed] = [doc] * (len(gaps) - window)
            every += [(packed[gaps[i] + 1 : gaps[i + window]], doc, s, i) for i in range(len(gaps) - window)]
        every.sort()
        strings = list(docs)
        was, low = None, 0
        for text, doc, s, i in every:
            if text != was:
                was, low = text, doc
            first[strings[s]][i] = low
    else:
        packed, doc = next(iter(docs.items()))
        first[packed] = [doc] * (packed.count(b" ") + 2 - window)
    out = []
    for packed, doc, text_key, at in rows:
        begin = None
        for i, low in enumerate([*first[packed], doc]):
            if low < doc and begin is None:
                begin = i
            elif low >= doc and begin is not None:
                out.append((doc, text_key, at + begin, at + i - 1 + window))
                begin = None
    return out


RUNS = pa.schema([("doc", pa.int64()), ("text_key", pa.int64()), ("begin", pa.int32()), ("end", pa.int32())])


def in_buckets(strings: DataFrame, window: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows, out = None, [], []

        def flush() -> None:
            if len({r[1] for r in rows}) > 1:
                out.extend(bucket_runs(rows, window))

        for batch in batches:
            for k, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if k != key:
                    flush()
                    key, rows = k, []
                rows.append(tuple(row))
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * 4, RUNS, strict=True)], schema=RUNS)
            out.clear()
        flush()
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * 4, RUNS, strict=True)], schema=RUNS)

    return strings.select("key", "packed", "doc", "text_key", "at").repartition("key").sortWithinPartitions("key").mapInArrow(run, "doc long, text_key long, begin int, end int")


def repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, seed: int = SEED_WORDS, bucket: int = BUCKET, bits: int = FIELD) -> DataFrame:
    """Runs of words (doc, text_key, begin, end) covered by windows that a document with a smaller id holds too."""
    own = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text"))
    met = minimisers(own, window, seed).groupBy("key").agg(F.min("doc").alias("a"), F.max("doc").alias("b"), F.sum("n").alias("n")).where("a < b")
    met = settle(met.select("key", (F.col("n") > bucket).alias("hot")), "minimisers")
    travel = settle(travelling(own, field(met, bits), field(met.where("hot"), bits), window, seed), "superkmers")
    cold = in_buckets(travel.where("not hot"), window)
    single = travel.where("hot").select("packed", "doc", "text_key", "at")
    # written, so that the join deals both sides out anew and Spark can split a digest that many documents share
    low = settle(single.groupBy("packed").agg(F.min("doc").alias("first"), F.max("doc").alias("last")).where("first < last").select("packed", "first"), "hot")
    hot = single.join(low, "packed").where("doc > first").select("doc", "text_key", F.col("at").alias("begin"), (F.col("at") + window).alias("end"))
    return cold.unionByName(hot)


def cleaned(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, keep_text: bool = False, **more: int) -> DataFrame:
    """One row per document: n_words, n_removed, kept_sha256 and, if asked for, kept_text (the kept words joined by one space)."""
    found = repeats(docs, id_col=id_col, text_col=text_col, window=window, **more).groupBy("doc", "text_key").agg(F.array_sort(F.collect_set(F.struct("begin", "end"))).alias("runs"))
    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).withColumns({"doc": F.col("id").cast("long"), "text_key": F.xxhash64("text")})
    schema = pa.schema([("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), *([("kept_text", pa.string())] if keep_text else [])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, taken in zip(encoded(batch.column(1)), batch.column(2), strict=True):
                words, kept, at = text.split(), [], 0
                for r in taken.as_py() or []:
                    if r["end"] > at:
                        kept += words[at : max(at, r["begin"])]
                        at = r["end"]
                line = b" ".join(kept + words[at:] if at else words)
                rows.append((len(words), len(words) - len(line.split()), hashlib.sha256(line).hexdigest(), *([line.decode()] if keep_text else [])))
            got = [pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * len(schema), schema, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *got], schema=pa.schema([batch.schema.field(0), *schema]))

    with_runs = own.join(found, ["doc", "text_key"], "left").select("id", "text", "runs")
    kinds = f"id {docs.schema[id_col].dataType.simpleString()}, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * keep_text
    return with_runs.mapInArrow(run, kinds).withColumnRenamed("id", id_col)

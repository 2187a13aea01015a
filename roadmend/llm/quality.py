"""Quality rules: counts of plain faults, and a hashed n-gram log-likelihood ratio between two multinomials.

The trusted target is a bounded sample of documents labelled as good (``max_trusted`` of them, the smallest hashes of
their ids); the raw multinomial counts every document of the corpus. Words and pairs of neighbouring words are hashed
into ``buckets`` cells, so the model has one fixed size whatever the corpus. A document's verdict is the mean of
log(p_target / p_raw) over its n-grams against one threshold, the same for each document at each size.

Ids are whole numbers, or strings that say one; any other raises an error. Null and empty texts have no words: they fail the base rule and score 0. Repeated rows get equal verdicts. An empty
table, or one without labels, gives a model that scores every text 0, which keeps whatever passes the base rule.
"""

from __future__ import annotations

from collections.abc import Iterator
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import arrow, encoded

BUCKETS = 1 << 16
MAX_TRUSTED = 20_000
#: Nats per n-gram below which a document is rejected, and what is added to each cell's count in both multinomials.
THRESHOLD, SMOOTH = -0.22, 2.0
REPEAT = 8
SYMBOLS = b"#*$%&|<>"
MIX = np.uint64(0x9E3779B97F4A7C15)


def cells(words: list[bytes], buckets: int) -> np.ndarray:
    """Cells of the words and of the pairs of neighbours."""
    one = np.fromiter(map(crc32, words), np.uint64, len(words))
    two = (one[:-1] * MIX + one[1:]) * MIX
    return (np.concatenate([one * MIX, two]) >> np.uint64(40)).astype(np.int64) % buckets


def repeated(words: list[bytes], size: int = REPEAT) -> int:
    """Words inside windows of ``size`` words that occur twice or more; windows are ranked by doubling, so it is exact."""
    n = len(words)
    if n <= size:
        return 0
    ids: dict[bytes, int] = {}
    rank = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    if len(ids) == n:
        return 0
    have = 1
    while have < size:
        step = min(have, size - have)
        pair = rank[: len(rank) - step] * (int(rank.max()) + 1) + rank[step:]
        values, rank, times = np.unique(pair, return_inverse=True, return_counts=True)
        if len(values) == len(pair):
            return 0
        have += step
    starts = np.flatnonzero(times[rank] > 1)
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + size, -1)
    return int(np.count_nonzero(np.cumsum(edge[:-1])))


def repeated_lines(data: bytes) -> int:
    seen: set[bytes] = set()
    n = 0
    for line in data.split(b"\n"):
        if line in seen:
            n += 1
        elif line.strip():
            seen.add(line)
    return n


def fit(docs: DataFrame, trusted: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", buckets: int = BUCKETS, max_trusted: int = MAX_TRUSTED) -> np.ndarray:
    """The log ratio of each cell; one pass over the whole corpus, in which each task sends at most ``buckets`` sums."""
    ids = trusted.select(F.col(id_col).cast("long").alias("i")).where("i is not null").distinct().orderBy(F.xxhash64("i"), "i").limit(max_trusted)
    good = docs.sparkSession.sparkContext.broadcast(np.sort(np.array([r.i for r in ids.collect()], np.int64)))
    schema = pa.schema([("cell", pa.int32()), ("raw", pa.int64()), ("target", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for batch in batches:
            ids = batch.column(0).fill_null(-(1 << 62)).to_numpy(zero_copy_only=False)
            known = np.isin(ids, good.value)
            for text, is_good in zip(encoded(batch.column(1)), known, strict=True):
                if words := text.split():
                    n = np.bincount(cells(words, buckets), minlength=buckets) if len(words) > 4000 else None
                    if n is None:
                        at = cells(words, buckets)
                        np.add.at(raw, at, 1)
                        if is_good:
                            np.add.at(target, at, 1)
                    else:
                        raw += n
                        target += n * int(is_good)
        at = np.flatnonzero(raw)
        yield arrow(schema, pa.array(at, pa.int32()), pa.array(raw[at]), pa.array(target[at]))

    sums = docs.select(F.col(id_col).cast("long"), text_col).mapInArrow(run, "cell int, raw long, target long").groupBy("cell").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toArrow()
    raw, target = np.zeros(buckets), np.zeros(buckets)
    at = sums["cell"].to_numpy()
    raw[at], target[at] = sums["raw"].to_numpy(), sums["target"].to_numpy()
    if not target.sum():
        return np.zeros(buckets)
    # the raw counts are brought to the target's size first, so a cell too rare to be expected there says little
    return np.log((target + SMOOTH) / (raw * (target.sum() / raw.sum()) + SMOOTH))


COUNTS = [("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("llr", pa.float64())]


def score(docs: DataFrame, ratio: np.ndarray, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD, carry: bool = False) -> DataFrame:
    """One row per document with the counts, llr, base_failed and kept; ``carry`` brings the document's own columns along,
    of which those named like a column of this operator are replaced."""
    sent = docs.sparkSession.sparkContext.broadcast(ratio)
    own = [c for c in docs.columns if c not in {n for n, _ in COUNTS} | {"base_failed", "kept"}] if carry else [id_col]
    frame = docs.select(*own, F.col(text_col).alias("_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = sent.value
        for batch in batches:
            rows = []
            for text in encoded(batch.column(batch.num_columns - 1)):
                words = text.split()
                if not words:
                    rows.append((0, 0, len(text) - len(text.translate(None, SYMBOLS)), 0, 0, 0.0))
                    continue
                spaces = len(text) - sum(map(len, words))
                points = len(text) - sum_continuation(text)
                rows.append((len(words), points - spaces, len(text) - len(text.translate(None, SYMBOLS)), repeated_lines(text), repeated(words), float(table[cells(words, len(table))].mean())))
            got = [pa.array(x, t) for x, (_, t) in zip(zip(*rows, strict=True) if rows else [[]] * len(COUNTS), COUNTS, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *got], schema=pa.schema([*list(batch.schema)[:-1], *COUNTS]))

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in frame.schema.fields[:-1])
    out = frame.mapInArrow(run, f"{kinds}, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, llr double")
    out = out.withColumn("base_failed", (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("llr") >= threshold))


CONTINUATION = bytes(range(0x80, 0xC0))


def sum_continuation(text: bytes) -> int:
    """Bytes that don't begin a code point."""
    return 0 if text.isascii() else len(text) - len(text.translate(None, CONTINUATION))


def judge(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD, carry: bool = False, **more: int) -> DataFrame:
    """Fits the ratio on the labelled documents among ``docs`` and judges every document."""
    ratio = fit(docs, labels.where("quality = 1"), id_col=id_col, text_col=text_col, **more)
    return score(docs, ratio, id_col=id_col, text_col=text_col, threshold=threshold, carry=carry)

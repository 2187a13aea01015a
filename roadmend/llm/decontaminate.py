"""Benchmark decontamination with one Aho-Corasick automaton over the normalised windows of all benchmark items.

A text is scanned once. Bytes are normalised by one translation table (A-Z to a-z, every other ASCII character that is
not a letter or digit to a space; bytes of non-ASCII characters stay), so words are runs between spaces, and a window
is found as a substring bounded by spaces. Hits are mapped back to code points of the text as it was.

The automaton is built once in each worker, from a block of the benchmark whose bytes bound its size.

Null and empty texts have no words and no hits. Items without words, and null items, match nothing. Rows that repeat
are judged one by one. Columns of the input named like an output column are replaced by it.
"""

from __future__ import annotations

import hashlib
import re
import uuid
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import arrow, encoded

WINDOW = 13
#: An automaton takes at most this many bytes of benchmark text; a larger benchmark is taken in blocks. A byte of text makes some 600 bytes of automaton, since each
#: word begins a window, so a worker holds about 0.6 GB.
BLOCK_BYTES = 1 << 20
PLAIN = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))
#: A word of the text as it was, before A-Z are lower-cased.
WORD = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def windows(text: str | None, size: int) -> set[bytes]:
    words = (text or "").encode().translate(PLAIN).split()
    if not words:
        return set()
    return {b" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))}


def automaton(items: list[tuple[str, str | None]], size: int) -> ahocorasick.Automaton:
    """Each pattern carries its number of words and the items that it belongs to."""
    owners: dict[bytes, list[str]] = {}
    for item, text in items:
        for w in windows(text, size):
            owners.setdefault(w, []).append(item)
    auto = ahocorasick.Automaton()
    for w, own in owners.items():
        auto.add_word(f" {w.decode('latin-1')} ", (w.count(b" ") + 1, own))
    auto.make_automaton()
    return auto


def find(auto: ahocorasick.Automaton, text: bytes) -> tuple[int, list[tuple[int, int, list[str]]]]:
    """The number of words, and the first and last word and items of every window that occurs."""
    words = text.translate(PLAIN).split()
    if not words or not len(auto):
        return len(words), []
    line = b" " + b" ".join(words) + b" "
    found = list(auto.iter(line.decode("latin-1")))
    if not found:
        return len(words), []
    gaps = np.flatnonzero(np.frombuffer(line, np.uint8) == 32)
    ends = np.searchsorted(gaps, [e for e, _ in found])
    return len(words), [(int(k) - n, int(k) - 1, own) for k, (_, (n, own)) in zip(ends, found, strict=True)]


def covered(hits: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Overlapping or adjoining runs of words become one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(hits):
        if out and a <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def places(text: bytes, runs: list[tuple[int, int]]) -> list[dict[str, int]]:
    """Runs of words as code points of the text, end exclusive."""
    if not runs:
        return []
    at = [m.span() for m in WORD.finditer(text.decode())]
    return [{"start": at[a][0], "end": at[b][1]} for a, b in runs]


#: The automaton that this worker built last, by the block's number; a worker runs many tasks.
BUILT: dict[str, ahocorasick.Automaton] = {}


def built(name: str, items: list[tuple[str, str | None]], size: int) -> ahocorasick.Automaton:
    if name not in BUILT:
        BUILT.clear()
        BUILT[name] = automaton(items, size)
    return BUILT[name]


SCAN = pa.schema([("row", pa.int64()), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("items", pa.list_(pa.string())), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))])
RESULT = "n_words long, n_hit long, items array<string>, spans array<struct<start:long,end:long>>"


def scan(docs: DataFrame, items: list[tuple[str, str | None]], id_col: str, text_col: str, size: int) -> DataFrame:
    sent, name = docs.sparkSession.sparkContext.broadcast(items), uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = built(name, sent.value, size)
        for batch in batches:
            counts, hit, owners, spans = [], [], [], []
            for text in encoded(batch.column(1)):
                n, hits = find(auto, text)
                runs = covered([(a, b) for a, b, _ in hits])
                counts.append(n)
                hit.append(sum(b - a + 1 for a, b in runs))
                owners.append(sorted({x for _, _, own in hits for x in own}))
                spans.append(places(text, runs))
            yield arrow(pa.schema([batch.schema.field(0), *list(SCAN)[1:]]), batch.column(0), counts, hit, owners, spans)

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, {RESULT}")


def blocks(items: DataFrame, item_col: str, text_col: str, block_bytes: int) -> Iterator[list[tuple[str, str | None]]]:
    """The benchmark in blocks of a checked size; a block is sent to all executors, the whole never is."""
    kept = items.select(F.col(item_col).cast("string").alias("i"), F.col(text_col).alias("t")).where(F.col("t").isNotNull() & F.col("i").isNotNull())
    total = kept.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    n = -(-total // block_bytes) or 1
    for k in range(n):
        part = kept if n == 1 else kept.where(F.pmod(F.xxhash64("i"), F.lit(n)) == k)
        yield [(r.i, r.t) for r in part.collect()]


def decontaminate(docs: DataFrame, items: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", size: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document: n_words, n_hit, items (ids whose windows occur), spans (code points) and contaminated.

    A document is contaminated when windows cover a twentieth of its words or more. A benchmark of more than
    ``block_bytes`` is scanned block by block, and what the blocks cover is united by document.
    """
    every_block = list(blocks(items, item_col, item_text, block_bytes))
    if len(every_block) == 1:
        out = scan(docs, every_block[0], id_col, text_col, size)
    else:
        # ids may repeat, so rows of one id are united only with rows of the same text
        key = docs.withColumn("_key", F.struct(F.col(id_col), F.xxhash64(text_col), F.length(text_col)))
        parts = [scan(key, block, "_key", text_col, size) for block in every_block]
        every = parts[0]
        for p in parts[1:]:
            every = every.unionByName(p)
        united = every.groupBy("_key").agg(F.max("n_words").alias("n_words"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"), F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"))
        united = recount(united.join(key.select("_key", F.col(id_col).alias("_id"), F.col(text_col).alias("_text")), "_key"))
        out = united.select(F.col("_id").alias(id_col), "n_words", "n_hit", "items", "spans")
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def recount(df: DataFrame) -> DataFrame:
    """Joins the spans of several blocks and counts the words in them."""
    merged = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            hit, spans = [], []
            for r in rows:
                at = [m.span() for m in WORD.finditer(r["_text"] or "")]
                runs = covered([(int(np.searchsorted([a for a, _ in at], s["start"])), int(np.searchsorted([b for _, b in at], s["end"]))) for s in r["spans"]])
                hit.append(sum(b - a + 1 for a, b in runs))
                spans.append([{"start": at[a][0], "end": at[b][1]} for a, b in runs])
            names = batch.schema.names
            schema = pa.schema([batch.schema.field("_id"), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("items", pa.list_(pa.string())), ("spans", merged)])
            yield arrow(schema, batch.column(names.index("_id")), batch.column(names.index("n_words")), hit, [r["items"] for r in rows], spans)

    return df.select("_id", "_text", "n_words", "items", "spans").mapInArrow(run, f"_id {df.schema['_id'].dataType.simpleString()}, {RESULT}")


def items_sha256(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()


def digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The contract's columns; the ids that Spark sorts are sorted as UTF-8 bytes, which is the order of code points."""
    return found.select(
        id_col, "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"), "contaminated"
    )

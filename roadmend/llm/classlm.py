"""Brown class-based bigram model: exchange clustering gives every training word a class, and a text's probability is the product of
class transitions and of words given their class.

1. Texts are read twice: once for the counts of all words, a distributed table, and once to write each text down as numbers. The ``KNOWN`` commonest words of at most
   ``LONGEST`` bytes have a number of their own, a table of fixed size that all tasks know; a text's other words ("rare" below) are listed beside its numbers.
2. The ``HEAD`` commonest words are moved between classes, one at a time, while that raises the training likelihood; that needs their pairs only.
3. Every other known word takes an exchange step in each of ``TAIL_ROUNDS`` rounds: what classes stand before and after it is counted as a distributed table, and
   the word goes to the class that gives the likelihood most. Then every rare word does, with the contexts that known words give it; its class is a
   row of a distributed table. Nothing but sums over pairs of classes and the known words' classes reaches the driver.
4. The classes of a text's rare words are joined to it, transitions are counted over all training texts, and the texts are scored.

There are ``CLASSES`` classes, or the cube root of the number of distinct words where that is more (``MOST`` at most, which is a byte). All counts cover every training document.
A word unseen in training has count 0 in every class: its probability is the sum over the classes, and what follows it depends on the classes' own shares. The end of a text is a token and a class of its own, which is also what comes
before the first word. Null texts are empty: their only token is the end. Rows that repeat are scored one by one. Without training documents all words are unseen and
transitions are uniform. A null id counts as a training document. Columns other than id and text are not read, so their names can't clash.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import LOWER, discard, encoded, settle

HEAD, CLASSES, MOST, KNOWN, TAIL_ROUNDS = 1000, 64, 250, 100_000, 2
#: Longest known word in bytes, words or contexts that a task counts before it sends them, rounds of the head's exchange at most.
LONGEST, AT_ONCE, ROUNDS = 64, 200_000, 30
#: Counts whose gains a task looks up.
FEW = 32
#: Rows that the pairs of classes are spread over when they are summed.
GRID = 256
#: Added to each word's count, and the weight of the classes' own shares in each transition.
ADD, BACK = 0.5, 50.0


def held_out(doc_id: str) -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 5 == 1, F.lit(False))


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, n) over training texts, without the ends."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[bytes] = Counter()

        def send() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.binary()), pa.array(seen.values(), pa.int64())], names=["word", "n"])
            seen.clear()
            return out

        for batch in batches:
            for text in encoded(batch.column(0)):
                seen.update(text.translate(LOWER).split())
                if len(seen) > AT_ONCE:
                    yield send()
        yield send()

    return docs.where("not held_out").select("text").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def nlogn(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1.0))


def exchange(pairs: np.ndarray, n_words: int, classes: int, rounds: int = ROUNDS) -> np.ndarray:
    """The class of every symbol: the first ``n_words`` are moved one at a time to the class that gives the likelihood most,
    until none moves; the others keep classes of their own after the first ``classes``."""
    cls = np.concatenate([np.arange(n_words) % classes, classes + np.arange(len(pairs) - n_words)])
    n = classes + len(pairs) - n_words
    grid = np.zeros((n, n))
    np.add.at(grid, (cls[:, None], cls[None, :]), pairs)
    out_n, in_n = pairs.sum(axis=1), pairs.sum(axis=0)
    rows, cols = grid.sum(axis=1), grid.sum(axis=0)
    for _ in range(rounds):
        moves = 0
        for w in range(n_words):
            a, own = cls[w], pairs[w, w]
            after, before = pairs[w].copy(), pairs[:, w].copy()
            after[w] = before[w] = 0
            right, left = np.bincount(cls, after, n), np.bincount(cls, before, n)
            grid[a] -= right
            grid[:, a] -= left
            grid[a, a] -= own
            rows[a] -= out_n[w]
            cols[a] -= in_n[w]
            g, t = grid[:classes], grid[:, :classes].T
            gain = (nlogn(g + right) - nlogn(g)).sum(axis=1) + (nlogn(t + left) - nlogn(t)).sum(axis=1)
            d = np.diagonal(grid)[:classes]
            gain += nlogn(d + right[:classes] + left[:classes] + own) + nlogn(d) - nlogn(d + right[:classes]) - nlogn(d + left[:classes])
            gain -= nlogn(rows[:classes] + out_n[w]) - nlogn(rows[:classes]) + nlogn(cols[:classes] + in_n[w]) - nlogn(cols[:classes])
            b = int(gain.argmax())
            if gain[b] <= gain[a] + 1e-9 * max(1.0, abs(gain[a])):
                b = a
            cls[w] = b
            grid[b] += right
            grid[:, b] += left
            grid[b, b] += own
            rows[b] += out_n[w]
            cols[b] += in_n[w]
            moves += b != a
        if not moves:
            break
    return cls


@dataclass
class Coding:
    """What all tasks know: the number of each known word and log10 of its count plus ADD. Its size is fixed."""

    numbers: dict[bytes, int]
    logs: np.ndarray

    def write(self, own: DataFrame) -> DataFrame:
        """(row, id, held_out, numbers, rare, hits, inner): numbers has four bytes a word, the k-th of the text's distinct rare words is -1 - k."""
        sent = own.sparkSession.sparkContext.broadcast((self.numbers, self.logs))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            get, logs = sent.value[0].get, sent.value[1]
            for batch in batches:
                numbers, rare, hits, inner = [], [], [], []
                for text in encoded(batch.column(1)):
                    words = text.translate(LOWER).split()
                    at = np.fromiter(map(get, words, repeat(-1)), np.int32, len(words))
                    known = at >= 0
                    hits.append(int(known.sum()))
                    inner.append(float(logs[at[known]].sum()))
                    other: dict[bytes, int] = {}
                    for i in np.flatnonzero(~known).tolist():
                        at[i] = -1 - other.setdefault(words[i], len(other))
                    numbers.append(at.tobytes())
                    rare.append(list(other))
                got = [pa.array(numbers, pa.binary()), pa.array(rare, pa.list_(pa.binary())), pa.array(hits, pa.int64()), pa.array(inner, pa.float64())]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *got], names=["id", "held_out", "numbers", "rare", "hits", "inner"])

        kind = own.schema["id"].dataType.simpleString()
        out = own.select("id", "text", "held_out").mapInArrow(run, f"id {kind}, held_out boolean, numbers binary, rare array<binary>, hits long, inner double")
        return settle(out.withColumn("row", F.monotonically_increasing_id()), "coded")


def summed(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.groupBy(*keys).agg(F.sum("n").alias("n"))


def head_pairs(coded: DataFrame, head: int) -> np.ndarray:
    """How often one symbol follows another in training texts: the head words, any other word, the end."""
    symbols = head + 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(symbols * symbols, np.int64)
        for batch in batches:
            for line in lines(batch.column(0), lambda at: np.where((at < 0) | (at >= head), head, at), head + 1):
                total += np.bincount(line[:-1] * symbols + line[1:], minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at])], names=["pair", "n"])

    return square(summed(coded.where("not held_out").select("numbers").mapInArrow(run, "pair int, n long"), ["pair"]), symbols)


def lines(column: pa.Array, to_symbol, end: int, at_least: int = 50_000) -> Iterator[np.ndarray]:
    """Texts as symbols, many joined by the end symbol, which also begins and closes each line."""
    parts, n = [np.array([end], np.int64)], 0
    for x in column:
        own = np.frombuffer(x.as_py(), np.int32).astype(np.int64)
        parts += [to_symbol(own), parts[0]]
        n += len(own)
        if n >= at_least:
            yield np.concatenate(parts)
            parts, n = parts[:1], 0
    if len(parts) > 1:
        yield np.concatenate(parts)


def square(pairs: DataFrame, size: int) -> np.ndarray:
    got = pairs.toArrow()
    out = np.zeros(size * size)
    out[got["pair"].to_numpy()] = got["n"].to_numpy()
    return out.reshape(size, size)


def contexts(coded: DataFrame, cls: np.ndarray, classes: int, first: int) -> DataFrame:
    """(word, c): how often what stands before (contexts below the number of symbols) and after the known words from number ``first`` on; and the pairs of classes, spread over
    words below zero. The symbols are the classes, then any word without one, then the end."""
    size = classes + 2
    sent = coded.sparkSession.sparkContext.broadcast(cls)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cls, pairs, keys, held = np.append(sent.value, [classes + 1, classes]), np.zeros(size * size, np.int64), [], 0
        end = len(cls) - 2

        def send() -> pa.RecordBatch:
            at, n = np.unique(np.concatenate(keys), return_counts=True)
            keys.clear()
            return pa.RecordBatch.from_arrays([pa.array((at // (2 * size)).astype(np.int32)), pa.array((at % (2 * size)).astype(np.int32)), pa.array(n)], names=["word", "context", "n"])

        for batch in batches:
            for line in lines(batch.column(0), lambda at: np.where(at < 0, -1, at), end):
                c = cls[line]
                pairs += np.bincount(c[:-1] * size + c[1:], minlength=len(pairs))
                at = np.flatnonzero((line >= first) & (line < end))
                keys += [line[at] * 2 * size + c[at - 1], line[at] * 2 * size + size + c[at + 1]]
                held += 2 * len(at)
                if held > 10 * AT_ONCE:
                    yield send()
                    held = 0
        if keys:
            yield send()
        at = np.flatnonzero(pairs)
        yield pa.RecordBatch.from_arrays([pa.array(-1 - at % GRID, pa.int32()), pa.array(at, pa.int32()), pa.array(pairs[at])], names=["word", "context", "n"])

    return settle(listed(coded.where("not held_out").select("numbers").mapInArrow(run, "word int, context int, n long")), "contexts")


def listed(parts: DataFrame) -> DataFrame:
    """(word, c) from partial sums (word, context, n): one shuffle, by word. A word has no more contexts than there are symbols on either side."""
    return summed(parts.repartition("word"), ["word", "context"]).groupBy("word").agg(F.collect_list(F.struct("context", "n")).alias("c"))


def grid_of(table: DataFrame, classes: int) -> np.ndarray:
    return square(table.where("word < 0").select(F.inline("c")).toDF("pair", "n"), classes + 2)


def rare_contexts(coded: DataFrame, cls: np.ndarray, classes: int) -> DataFrame:
    """(word, c) of the rare words of training texts; another rare word is a context without a class."""
    size = classes + 2
    sent = coded.sparkSession.sparkContext.broadcast(cls)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cls, seen = np.append(sent.value, [classes + 1, classes]), Counter()

        def send() -> pa.RecordBatch:
            words, places = zip(*seen, strict=True) if seen else ((), ())
            out = pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(places, pa.int32()), pa.array(seen.values(), pa.int64())], names=["word", "context", "n"])
            seen.clear()
            return out

        for batch in batches:
            for numbers, rare in zip(batch.column(0), batch.column(1), strict=True):
                words = rare.as_py()
                if not words:
                    continue
                own = np.concatenate([[len(cls) - 2], np.frombuffer(numbers.as_py(), np.int32), [len(cls) - 2]])
                c, at = cls[np.where(own < 0, -1, own)], np.flatnonzero(own < 0)
                for w, a, b in zip((-1 - own[at]).tolist(), c[at - 1].tolist(), c[at + 1].tolist(), strict=True):
                    seen[words[w], a] += 1
                    seen[words[w], size + b] += 1
                if len(seen) > AT_ONCE:
                    yield send()
        yield send()

    return listed(coded.where("not held_out").select("numbers", "rare").mapInArrow(run, "word binary, context int, n long"))


def gains(at: np.ndarray, context: np.ndarray, n: np.ndarray, words: int, was: np.ndarray, grid: np.ndarray, classes: int, told: dict[int, np.ndarray] | None = None) -> np.ndarray:
    """The likelihood that each of ``words`` words gains in each class, by its contexts (word, context, n), in order of words; ``was`` is the class that it is taken out of, -1 or ``classes`` for none.
    Where a word stands beside its own class, the other side of that pair is left as it was. ``told`` keeps what counts of up to ``FEW`` give for the same grid: most are small."""
    told = {} if told is None else told
    size = len(grid)
    rows, cols = grid.sum(axis=1), grid.sum(axis=0)
    # a context's row: the counts of each class after it, or before it
    sides = np.vstack([grid[:, :classes], grid[:classes].T])
    each = np.empty((len(at), classes))
    for k in np.unique(n[n <= FEW]).tolist():
        if k not in told:
            told[k] = nlogn(sides + k) - nlogn(sides)
        mine = np.flatnonzero(n == k)
        each[mine] = told[k][context[mine]]
    many = np.flatnonzero(n > FEW)
    now = sides[context[many]]
    each[many] = nlogn(now + n[many, None]) - nlogn(now)
    # of the class that the word is in, its counts are taken out first
    inside = np.flatnonzero((was[at] >= 0) & (was[at] < classes))
    own = was[at[inside]]
    now = sides[context[inside], own]
    each[inside, own] = nlogn(now) - nlogn(now - n[inside])
    out = np.zeros((words, classes))
    if len(at):
        starts = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
        out[at[starts]] = np.add.reduceat(each, starts, axis=0)
    total = np.bincount(at, np.where(context < size, n, 0), words)
    gone = np.where(was[:, None] == np.arange(classes), total[:, None], 0)
    for sums in (rows[:classes], cols[:classes]):
        out -= nlogn(sums - gone + total[:, None]) - nlogn(sums - gone)
    return out


def best(table: DataFrame, grid: np.ndarray, cls: np.ndarray | None, classes: int) -> DataFrame:
    """(word, cls): the class that each word of a table of contexts goes to."""
    kind = table.schema["word"].dataType.simpleString()
    sent = table.sparkSession.sparkContext.broadcast((grid, cls))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (grid, cls), told = sent.value, {}
        for whole in batches:
            for lo in range(0, whole.num_rows, 500):
                batch = whole.slice(lo, 500)
                lists = batch.column(1)
                sizes = np.diff(lists.offsets.to_numpy())
                flat = lists.flatten()
                at = np.repeat(np.arange(batch.num_rows), sizes)
                was = np.full(batch.num_rows, -1) if cls is None else cls[batch.column(0).to_numpy()]
                gain = gains(at, flat.field(0).to_numpy(), flat.field(1).to_numpy().astype(float), batch.num_rows, was, grid, classes, told)
                # sums in another order differ in the last digits: equal gains go to the lowest class
                top = np.argmax(gain >= gain.max(axis=1, keepdims=True) - 1e-9 * np.maximum(1.0, np.abs(gain).max(axis=1, keepdims=True)), axis=1)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(top.astype(np.int32))], names=["word", "cls"])

    return table.mapInArrow(run, f"word {kind}, cls int")


@dataclass
class Model:
    """counts: the table of all words. rare: (word, n, cls) of those without a number, distributed. The rest has a fixed size."""

    coding: Coding
    coded: DataFrame
    rare: DataFrame
    n_tokens: int
    n_distinct: int
    n_texts: int
    cls: np.ndarray
    kinds: np.ndarray
    classes: int


def fit(own: DataFrame, head: int = HEAD, classes: int = CLASSES, known: int = KNOWN) -> Model:
    """``own`` has id, text and held_out."""
    counts = settle(word_counts(own), "words")
    n_texts = own.where("not held_out").count()
    sums = counts.agg(F.sum("n").alias("n"), F.count("*").alias("v")).first()
    classes = min(MOST, max(classes, round((sums.v or 0) ** (1 / 3))))
    top = counts.where(F.length("word") <= LONGEST).orderBy(F.desc("n"), "word").limit(known).toArrow()
    words, n = top["word"].to_pylist(), top["n"].to_numpy()
    coding = Coding({w: i for i, w in enumerate(words)}, np.log10(n + ADD) if len(n) else np.zeros(0))
    coded = coding.write(own)
    h = min(head, len(words))
    cls = np.full(len(words), classes)
    cls[:h] = exchange(head_pairs(coded, h), h, classes)[:h]
    for _ in range(TAIL_ROUNDS if len(words) > h else 0):
        table = contexts(coded, cls, classes, h)
        moved = best(table.where("word >= 0"), grid_of(table, classes), cls, classes).toArrow()
        cls[moved["word"].to_numpy()] = moved["cls"].to_numpy()
        discard(table)
    table = contexts(coded, cls, classes, len(words))
    grid = grid_of(table, classes)
    # the join is on the word, and a word has one row on either side
    rare = settle(best(rare_contexts(coded, cls, classes), grid, None, classes).join(counts, "word"), "rare")
    kinds = np.bincount(cls, minlength=classes + 1).astype(float)
    for r in rare.groupBy("cls").agg(F.count("*").alias("v")).collect():
        kinds[r.cls] += r.v
    kinds[classes] = 1
    return Model(coding, coded, rare, int(sums.n or 0) + n_texts, int(sums.v or 0) + (n_texts > 0), n_texts, cls, kinds, classes)


def as_classes(model: Model) -> DataFrame:
    """(id, held_out, classes, n_tokens, n_known, unseen, logs): each text as a byte per word, with the classes of its rare words joined to it; the byte after the
    end's stands for words unseen in training."""
    asked = model.coded.select("row", F.posexplode("rare").alias("k", "word"))
    found = asked.join(model.rare, "word", "left").select("row", "k", F.coalesce("cls", F.lit(model.classes + 1)).alias("cls"), F.coalesce("n", F.lit(0)).alias("n"))
    told = found.groupBy("row").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "cls", "n"))), lambda x: F.struct(x["cls"].alias("cls"), x["n"].alias("n"))).alias("told"))
    sent = model.coded.sparkSession.sparkContext.broadcast(model.cls.astype(np.uint8))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = sent.value
        for batch in batches:
            out, size, hits, none, logs = [], [], [], [], []
            for numbers, told, hit, inner in zip(*batch.columns[2:], strict=True):
                at = np.frombuffer(numbers.as_py(), np.int32)
                c = np.zeros(len(at), np.uint8)
                other = at < 0
                c[~other] = known[at[~other]]
                hit, inner, unseen = hit.as_py(), inner.as_py(), 0
                if told.is_valid:
                    cells, which = told.values, -1 - at[other]
                    n = cells.field(1).to_numpy()[which]
                    c[other] = cells.field(0).to_numpy()[which]
                    seen = n[n > 0]
                    hit, inner = hit + len(seen), inner + float(np.log10(seen + ADD).sum())
                    unseen += len(n) - len(seen)
                out.append(c.tobytes())
                size.append(len(at) + 1)
                hits.append(hit)
                none.append(unseen)
                logs.append(inner)
            got = [pa.array(out, pa.binary()), pa.array(size, pa.int64()), pa.array(hits, pa.int64()), pa.array(none, pa.int64()), pa.array(logs, pa.float64())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *got], names=["id", "held_out", "classes", "n_tokens", "n_known", "unseen", "logs"])

    kind = model.coded.schema["id"].dataType.simpleString()
    joined = model.coded.drop("rare").join(told, "row", "left").select("id", "held_out", "numbers", "told", "hits", "inner")
    out = settle(joined.mapInArrow(run, f"id {kind}, held_out boolean, classes binary, n_tokens long, n_known long, unseen long, logs double"), "classes")
    discard(model.coded)
    return out


def bytes_as_line(x: pa.Scalar, end: int) -> np.ndarray:
    return np.concatenate([[end], np.frombuffer(x.as_py(), np.uint8), [end]])


def class_pairs(texts: DataFrame, classes: int) -> np.ndarray:
    """How often a class follows another over all training texts; the end is the last."""
    size = classes + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size * size, np.int64)
        for batch in batches:
            every = [bytes_as_line(x, classes)[:-1] for x in batch.column(0)]
            if every:
                line = np.concatenate([*every, [classes]])
                total += np.bincount(line[:-1] * size + line[1:], minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at])], names=["pair", "n"])

    return square(summed(texts.where("not held_out").select("classes").mapInArrow(run, "pair int, n long"), ["pair"]), size)


def probabilities(grid: np.ndarray, kinds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """log10 of the transitions between the classes, the end and unseen words, and of what the counts of a class's words are divided by. The last column
    has the probability of a word that no class has seen."""
    share = (grid.sum(axis=0) + ADD) / (grid.sum() + ADD * len(grid))
    to = (grid + BACK * share) / (grid.sum(axis=1, keepdims=True) + BACK)
    below = grid.sum(axis=0) + ADD * (kinds + 1)
    to = np.vstack([to, share])
    unseen = (to[:, :-1] * (ADD / below[:-1])).sum(axis=1)
    below[-1] = 1.0  # the end's class holds the end alone
    return np.log10(np.column_stack([to, unseen])), np.log10(np.append(below, 1.0))


def score(model: Model) -> DataFrame:
    """id, held_out, n_tokens, n_known, train_tokens, base_score, score and perplexity of every text."""
    texts = as_classes(model)
    end = model.classes
    transition, below = probabilities(class_pairs(texts, end), model.kinds)
    sent = texts.sparkSession.sparkContext.broadcast((transition, below))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        transition, below = sent.value
        for batch in batches:
            path = []
            for x in batch.column(0):
                c = bytes_as_line(x, end)
                path.append(float(transition[c[:-1], c[1:]].sum() - below[c[1:-1]].sum()))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(path, pa.float64())], names=["id", "held_out", "n_tokens", "n_known", "unseen", "logs", "path"])

    kind = texts.schema["id"].dataType.simpleString()
    out = texts.select("classes", "id", "held_out", "n_tokens", "n_known", "unseen", "logs").mapInArrow(run, f"id {kind}, held_out boolean, n_tokens long, n_known long, unseen long, logs double, path double")
    each = math.log10(model.n_tokens + ADD * (model.n_distinct + 1))
    last = math.log10(model.n_texts + ADD)
    return out.select(
        "id", "held_out", "n_tokens", (F.col("n_known") + int(model.n_texts > 0)).alias("n_known"), F.lit(model.n_tokens).cast("long").alias("train_tokens"),
        (F.col("logs") + F.col("unseen") * math.log10(ADD) + last - F.col("n_tokens") * each).alias("base_score"), (F.col("logs") + F.col("path")).alias("score"),
    ).withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))


def language_model(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", head: int = HEAD, classes: int = CLASSES, known: int = KNOWN) -> DataFrame:
    """Learns from the documents whose crc32 of the id, as text, isn't 1 modulo 5, and scores every document."""
    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), held_out(id_col).alias("held_out"))
    return score(fit(own, head, classes, known)).withColumnRenamed("id", id_col)

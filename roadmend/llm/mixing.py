"""Mixing sources to target weights by iterative proportional fitting, with Spark's own functions only.

Documents are summed into cells of source, language and topic. Token weights of the cells are raked to the target marginals of
the three in turn until all three hold; a cell's factor is its raked weight over its tokens. Documents are then sampled with probability
min(1, scale * factor), where the scale makes the expected tokens the asked part of all tokens. A document is drawn by a hash of its id, so the same
document is drawn again at any size and on any executor.

Targets are tables (value, share) for each of the three, or by default each marginal's own token share to the power ``TEMPER``, brought to sum one. Targets can contradict
each other; ``raked`` in the result says whether all three marginals hold to ``TOLERANCE``.

The given tables hold no topics, so they are learned: a text's words of ``LONG`` characters or more are hashed to ``DIMS`` dimensions, its language's mean is taken off, and
``TOPICS`` centroids are moved in ``MOVES`` rounds over all documents to the mean direction of those nearest to them. What reaches the driver are the centroids. Callers who have topics give
an expression instead. Texts without long words have the topic ``none``.

Null source, language or topic is the value ``?``; null and empty texts hold no tokens and weigh nothing, yet are drawn by their cell's
probability (1 where the cell has no tokens). Target values that no document has are left out and the others brought to sum one; values without a
target keep no weight. Rows that repeat an id are drawn or left together. An empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.llm.common import SPACE, settle

SIDES = ["source", "lang", "topic"]
#: Powers of the shares that serve as targets, the part of all tokens that is asked for, the marginals' largest relative error, and rounds at most.
TEMPER, BUDGET, TOLERANCE, ROUNDS, AT_ONCE, SEED = 0.85, 0.8, 1e-6, 60, 4, 2
#: Topics, rounds that move their centroids, dimensions that words are hashed to, and the least length of these words.
TOPICS, MOVES, DIMS, LONG = 8, 4, 16, 5
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Rounds that find the scale; each caps the cells that reach probability one.
SCALE_ROUNDS = 30


def of_side(docs: DataFrame, name: str) -> Column:
    return F.coalesce(F.col(name).cast("string") if name in docs.columns else F.lit(None).cast("string"), F.lit("?"))


def counted(text: Column) -> Column:
    """n, the words of a text; long, those of ``LONG`` characters or more; counts, how many of these each dimension has."""
    words = F.filter(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, UPPER.lower()), f"[{SPACE}]+"), lambda w: w != "")
    hashed = lambda w: F.transform(F.filter(w, lambda x: F.length(x) >= LONG), lambda x: (F.crc32(x) % DIMS).cast("int"))
    equal = lambda k: lambda x: x == k
    # arrays of one element, so that each step is worked out once
    once = F.transform(F.array(words), lambda w: F.struct(F.size(w).cast("long").alias("n"), hashed(w).alias("h")))
    counts = lambda h: F.array(*(F.size(F.filter(h, equal(k))) for k in range(DIMS)))
    return F.transform(once, lambda s: F.struct(s["n"].alias("n"), F.size(s["h"]).alias("long"), counts(s["h"]).alias("counts")))[0]


def unit(words: str, mean: str) -> Column:
    """The direction of a text's ``counted`` words from its language's mean; null without one."""
    off = F.zip_with(F.col(words)["counts"], F.col(mean), lambda c, m: c / F.col(words)["long"] - m)
    size = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x))
    scaled = F.transform(F.array(off), lambda v: F.transform(v, lambda x: F.try_divide(x, size(v))))[0]
    return F.when(F.col(words)["long"] > 0, scaled)


def nearest(direction: Column, centroids: list[list[float]]) -> Column:
    """The topic of a direction: the number of the centroid that it points to most, the first of equals."""
    dot = lambda c: F.aggregate(F.zip_with(direction, F.array(*map(F.lit, c)), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    best = F.transform(F.array(F.array(*(dot(c) for c in centroids))), lambda d: F.array_position(d, F.array_max(d)))[0]
    return F.when(direction.isNotNull() & direction[0].isNotNull(), F.concat(F.lit("topic "), best)).otherwise("none")


def language_means(own: DataFrame) -> DataFrame:
    """(lang, mean) of documents with lang and words."""
    some = own.where("words.long > 0")
    part = lambda k: F.avg(F.col("words.counts")[k] / F.col("words.long"))
    return settle(some.groupBy("lang").agg(F.array(*(part(k) for k in range(DIMS))).alias("mean")), "languages")


def centroids_of(directions: DataFrame) -> list[list[float]]:
    """The topics' centroids after ``MOVES`` rounds; a round sends a mean per topic. Rounded, so that the order of sums can't show."""
    now = [[float(i == k) for i in range(DIMS)] for k in range(TOPICS)]
    for _ in range(MOVES):
        each = directions.select("direction", nearest(F.col("direction"), now).alias("topic")).where("topic <> 'none'")
        for r in each.groupBy("topic").agg(F.array(*(F.avg(F.col("direction")[k]) for k in range(DIMS))).alias("mean")).collect():
            length = math.sqrt(sum(x * x for x in r["mean"]))
            if length:
                now[int(r["topic"].split()[1]) - 1] = [round(x / length, 6) for x in r["mean"]]
    return now


def measured(docs: DataFrame, id_col: str, text_col: str, topic: Column | None) -> DataFrame:
    """id, source, lang, words (``counted``) and, if an expression gives it, topic of each document."""
    told = [] if topic is None else [F.coalesce(topic.cast("string"), F.lit("?")).alias("topic")]
    return settle(docs.select(F.col(id_col).alias("id"), of_side(docs, "source").alias("source"), of_side(docs, "lang").alias("lang"), counted(F.col(text_col)).alias("words"), *told), "measured")


def with_topics(own: DataFrame) -> tuple[DataFrame, DataFrame | None, list[list[float]]]:
    """``measured`` documents with their topic and n_tokens; the languages' means and the centroids that give it."""
    if "topic" in own.columns:
        return own.withColumn("n_tokens", F.col("words.n")).drop("words"), None, []
    means = language_means(own)
    directed = own.join(means, "lang", "left").select("id", "source", "lang", F.col("words.n").alias("n_tokens"), unit("words", "mean").alias("direction"))
    directed = settle(directed, "directions")
    centroids = centroids_of(directed)
    return directed.withColumn("topic", nearest(F.col("direction"), centroids)).drop("direction"), means, centroids


def with_targets(cells: DataFrame, targets: dict[str, DataFrame] | None, temper: float) -> DataFrame:
    for side in SIDES:
        if targets and side in targets:
            share = targets[side].select(F.col("value").alias(side), F.col("share").cast("double").alias("share"))
        else:
            share = cells.groupBy(side).agg(F.pow(F.sum("n").cast("double"), F.lit(temper)).alias("share"))
        cells = cells.join(share, side, "left").withColumn(f"t_{side}", F.coalesce("share", F.lit(0.0))).drop("share")
        held = cells.where("n > 0").select(side, f"t_{side}").distinct().agg(F.sum(f"t_{side}")).first()[0]
        cells = cells.withColumn(f"t_{side}", F.col(f"t_{side}") / F.lit(held or 1.0))
    return cells


def raked(cells: DataFrame, tolerance: float = TOLERANCE, rounds: int = ROUNDS) -> DataFrame:
    """``cells`` (sides, n, t_*) with ``weight``, whose marginals are the targets of the total, and ``raked``, whether they are; cells are few, documents many."""
    total, worst = float(cells.agg(F.sum("n")).first()[0] or 0), 0.0
    now = cells.withColumn("weight", F.col("n").cast("double"))
    for _ in range(0, rounds if total else 0, AT_ONCE):
        for _ in range(AT_ONCE):
            for side in SIDES:
                sums = F.sum("weight").over(Window.partitionBy(side))
                now = now.withColumn("weight", F.when(sums > 0, F.col("weight") * F.col(f"t_{side}") * total / sums).otherwise(0.0))
        now = settle(now, "raked")
        worst = 0.0
        for side in SIDES[:-1]:
            off = now.groupBy(side, f"t_{side}").agg(F.sum("weight").alias("w"), F.sum("n").alias("n")).where(f"t_{side} > 0 and n > 0")
            worst = max(worst, off.agg(F.max(F.abs(F.col("w") / (F.col(f"t_{side}") * F.lit(total or 1.0)) - 1))).first()[0] or 0.0)
        if worst <= tolerance:
            break
    return now.withColumn("raked", F.lit(worst <= tolerance))


def calibrated(cells: DataFrame, budget: float = BUDGET) -> DataFrame:
    """Adds factor and probability; the expected tokens are the asked part of all, or as near as capped cells allow."""
    out = cells.withColumn("factor", F.when(F.col("n") > 0, F.col("weight") / F.col("n")))
    total = float(out.agg(F.sum("n")).first()[0] or 0)
    scale = budget
    for _ in range(SCALE_ROUNDS):
        full = F.col("factor") * scale >= 1
        got = out.agg(F.sum(F.when(full, F.col("n"))).alias("full"), F.sum(F.when(~full, F.col("weight"))).alias("rest")).first()
        if not got.rest or (new := max(scale, (budget * total - (got.full or 0)) / got.rest)) <= scale * (1 + 1e-12):
            break
        scale = new
    return out.withColumn("probability", F.round(F.when(F.col("factor").isNull(), 1.0).otherwise(F.least(F.lit(1.0), F.col("factor") * scale)), 9))


def drawn(id_col: str, seed: int = SEED) -> Column:
    """A number from 0 to 1 that the id decides."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(id_col)), 11) / F.lit(float(1 << 53))


def plan(own: DataFrame, targets: dict[str, DataFrame] | None = None, budget: float = BUDGET, temper: float = TEMPER) -> DataFrame:
    """Cells with factor and probability from documents (sides, n_tokens)."""
    cells = settle(own.groupBy(*SIDES).agg(F.sum("n_tokens").alias("n"), F.count("*").alias("docs")), "cells")
    return settle(calibrated(raked(settle(with_targets(cells, targets, temper), "targets")), budget), "mix")


def sampled(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", topic: Column | None = None, targets: dict[str, DataFrame] | None = None, budget: float = BUDGET, temper: float = TEMPER, seed: int = SEED) -> DataFrame:
    """One row per document: the sides, n_tokens, factor, probability, raked and kept."""
    own, _, _ = with_topics(measured(docs, id_col, text_col, topic))
    mix = plan(own, targets, budget, temper).select(*SIDES, "factor", "probability", "raked")
    out = own.join(mix, SIDES).withColumn("kept", drawn("id", seed) < F.col("probability"))
    return out.select(F.col("id").alias(id_col), *SIDES, "n_tokens", "factor", "probability", "raked", "kept")


def keep_sampled(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", topic: Column | None = None, targets: dict[str, DataFrame] | None = None, budget: float = BUDGET, temper: float = TEMPER, seed: int = SEED) -> DataFrame:
    """The documents that are drawn, with their own columns. The texts themselves aren't shuffled: each row's cell is worked out again."""
    own, means, centroids = with_topics(measured(docs, id_col, text_col, topic))
    mix = plan(own, targets, budget, temper).select(*(F.col(s).alias(f"_{s}") for s in SIDES), F.col("probability").alias("_p"))
    rows = docs.withColumns({"_source": of_side(docs, "source"), "_lang": of_side(docs, "lang")})
    if means is None:
        rows = rows.withColumn("_topic", F.coalesce(topic.cast("string"), F.lit("?")))
    else:
        rows = rows.withColumn("_words", counted(F.col(text_col))).join(means.select(F.col("lang").alias("_lang"), F.col("mean").alias("_mean")), "_lang", "left")
        rows = rows.withColumn("_topic", nearest(unit("_words", "_mean"), centroids))
    return rows.join(mix, ["_source", "_lang", "_topic"]).where(drawn(id_col, seed) < F.col("_p")).select(*docs.columns)

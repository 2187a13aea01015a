"""New centrelines: trimmed means of crossings at each profile, chained into lines."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import Cleaning, Clustering, Matching, Trimming
from roadmend.operators import fcm, match, neighbours, prep, profiles

KEYS = ["road_id", "prof_no"]


def trim(df: DataFrame, cfg: Trimming = Trimming(), offset: str = "offset_m", keys: list[str] = KEYS, max_iter: int = 5, known: DataFrame | None = None) -> DataFrame:
    """The crossings that a robust rule keeps at each profile.

    ``normal`` keeps what lies within z deviations of the mean; ``iterated`` repeats that on what is left; ``mad`` takes median and
    median absolute deviation, ``quantile`` the middle part of the ranks, ``none`` all. One crossing, or equal ones, are always kept.
    ``known`` has the profiles' moments for ``normal``, written down so that Spark knows that they are few: then no crossing is shuffled.
    """
    w, o = Window.partitionBy(*keys), F.col(offset)
    if cfg.method == "none":
        return df
    if cfg.method == "normal":
        if known is not None:
            measured = df.join(known.select(*keys, F.col("offset_m").alias("_m"), F.col("sigma_m").alias("_s")), keys)
        else:
            measured = df.withColumns({"_m": F.avg(o).over(w), "_s": F.stddev_samp(o).over(w)})
        return measured.where(F.col("_s").isNull() | (F.col("_s") == 0) | (F.abs(o - F.col("_m")) <= cfg.z * F.col("_s"))).drop("_m", "_s")
    if cfg.method == "mad":
        middle = df.withColumn("_m", F.percentile(o, F.lit(0.5)).over(w))
        spread = middle.withColumn("_s", 1.4826 * F.percentile(F.abs(o - F.col("_m")), F.lit(0.5)).over(w))
        return spread.where((F.col("_s") == 0) | (F.abs(o - F.col("_m")) <= cfg.z * F.col("_s"))).drop("_m", "_s")
    if cfg.method == "quantile":
        tail = (1 - cfg.level) / 2
        bounds = df.withColumns({"_lo": F.percentile(o, F.lit(tail)).over(w), "_hi": F.percentile(o, F.lit(1 - tail)).over(w)})
        return bounds.where(o.between(F.col("_lo") - 1e-9, F.col("_hi") + 1e-9)).drop("_lo", "_hi")
    if cfg.method == "iterated":
        rest = [c for c in df.columns if c not in keys]
        got = df.groupBy(*keys).agg(F.collect_list(F.struct(*rest)).alias("rows"))
        values = F.transform("rows", lambda r: r[offset].cast("double"))
        return got.withColumn("b", _bounds(values, cfg.z, max_iter)).select(*keys, "b", F.inline("rows")).where(o.between(F.col("b.lo"), F.col("b.hi"))).select(*df.columns)
    raise ValueError(cfg.method)


def _bounds(values: Column, z: float, rounds: int) -> Column:
    """The interval that is left after so many rounds of trimming a list."""
    huge = F.struct(F.lit(float("-inf")).alias("lo"), F.lit(float("inf")).alias("hi"))

    def step(b: Column, _: Column) -> Column:
        zero = F.struct(F.lit(0.0).alias("n"), F.lit(0.0).alias("s"), F.lit(0.0).alias("q"))
        moments = F.aggregate(F.filter(values, lambda v: (v >= b["lo"]) & (v <= b["hi"])), zero, lambda a, v: F.struct((a["n"] + 1).alias("n"), (a["s"] + v).alias("s"), (a["q"] + v * v).alias("q")))
        return F.transform(F.array(moments), lambda t: _cut(t, b, z))[0]

    return F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), huge, step)


def _cut(t: Column, b: Column, z: float) -> Column:
    mean = F.try_divide(t["s"], t["n"])
    sd = F.sqrt(F.greatest(F.try_divide(t["q"] - t["n"] * mean * mean, t["n"] - 1), F.lit(0.0)))
    kept = (t["n"] >= 2) & (sd > 0)
    return F.struct(F.when(kept, mean - z * sd).otherwise(b["lo"]).alias("lo"), F.when(kept, mean + z * sd).otherwise(b["hi"]).alias("hi"))


def moments(df: DataFrame, offset: str = "offset_m", weights: str | None = None, keys: list[str] = KEYS) -> DataFrame:
    """(keys, n, offset_m, sigma_m, stderr_m) of each profile."""
    mean = F.avg(offset) if weights is None else F.try_divide(F.sum(F.col(weights) * F.col(offset)), F.sum(weights))
    out = df.groupBy(*keys).agg(F.count("*").alias("n"), mean.alias("mean"), F.stddev_samp(offset).alias("sigma_m"))
    return out.select(*keys, "n", F.col("mean").alias("offset_m"), "sigma_m", (F.col("sigma_m") / F.sqrt("n")).alias("stderr_m"))


def vertices(inliers: DataFrame, laid: DataFrame, fallback: str = "prior", weights: str | None = None) -> DataFrame:
    """A vertex per profile with its deviation. Where no trace crosses, the prior point stands and is marked, or is dropped."""
    return placed(moments(inliers, weights=weights), laid, fallback)


def placed(measured: DataFrame, laid: DataFrame, fallback: str = "prior") -> DataFrame:
    """The vertices from the profiles' moments."""
    got = laid.join(measured, KEYS, "left" if fallback == "prior" else "inner")
    o = F.coalesce("offset_m", F.lit(0.0))
    return got.select(*KEYS, (F.col("px") + o * F.col("ty")).alias("x"), (F.col("py") - o * F.col("tx")).alias("y"), o.alias("offset_m"), "sigma_m", "stderr_m", F.coalesce("n", F.lit(0)).cast("long").alias("n"), F.col("n").isNull().alias("from_prior"))


def chain(found: DataFrame) -> DataFrame:
    """Roads as polylines through their vertices in order."""
    ordered = F.array_sort(F.collect_list(F.struct("prof_no", "x", "y")))
    return found.groupBy("road_id").agg(F.transform(ordered, lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"))).alias("vertices"))


def matched(roads: DataFrame, links: DataFrame, laid: DataFrame, cfg: Matching = Matching()) -> DataFrame:
    """Crossings by all rules, with their link as an id for ties."""
    return match.match_traces(links, roads, laid, cfg).withColumn("pid", F.struct("trace_id", "seg_no"))


def flagged(roads: DataFrame, laid: DataFrame) -> DataFrame:
    """Profiles with their road's oneway and class_no, so that crossings need not be shuffled by road to get them."""
    return laid.join(roads.select("road_id", "oneway"), "road_id").join(fcm.classed(neighbours.classify(neighbours.find(roads, laid))), "road_id", "left")


def own_crossings(
    roads: DataFrame, links: DataFrame, laid: DataFrame, matching: Matching = Matching(), clustering: Clustering = Clustering(), separate: bool = True,
    settle: Callable[[DataFrame], DataFrame] | None = None, keep: list[str] | None = None,
) -> DataFrame:
    """Matched crossings, with close roads' traces told apart. Only the profiles of close roads are shuffled, all others' crossings pass.

    ``laid`` may be ``flagged`` already. ``settle`` writes down what is read twice, the profiles and the close roads' own crossings. ``keep`` names the columns that are wanted beside profile,
    offset and u_own.
    """
    settle = settle or (lambda df: df)
    found = lambda some: matched(roads, links, some, matching)
    narrow = lambda df: df if keep is None else df.select(*KEYS, *keep, "offset_m", "u_own")
    if not separate:
        return narrow(found(laid).withColumn("u_own", F.lit(1.0)))
    classed = laid if "class_no" in laid.columns else settle(flagged(roads, laid))
    close = found(classed.where("class_no is not null"))
    if keep is not None:
        close = close.select(*dict.fromkeys([*KEYS, "class_no", "pid", *keep, "offset_m", "speed_kmh"]))
    near = settle(narrow(fcm.separate(close, cfg=clustering)))
    alone = found(classed.where("class_no is null"))
    return near.unionByName(narrow(alone.withColumn("u_own", F.lit(1.0))), allowMissingColumns=True)


def refine(roads: DataFrame, fixes: DataFrame | None = None, matching: Matching = Matching(), clustering: Clustering = Clustering(), trimming: Trimming = Trimming(), cleaning: Cleaning = Cleaning(), separate: bool = True, links: DataFrame | None = None) -> DataFrame:
    """From the prior map and raw fixes, or links that are clean already, to new vertices."""
    laid = profiles.lay(roads, matching)
    links = prep.clean(fixes, cleaning) if links is None else links
    own = own_crossings(roads, links, laid, matching, clustering, separate)
    return vertices(trim(own, trimming), laid)


def refine_rounds(roads: DataFrame, fixes: DataFrame | None = None, rounds: int = 2, settle: Callable[[DataFrame], DataFrame] = lambda df: df.checkpoint(), **cfg) -> list[DataFrame]:
    """Refines again on the refined map, which takes away what narrow profiles cut off: the vertices of each round. ``settle`` writes a round down, by
    default as a checkpoint in the session's shared folder, so that the next one doesn't carry its lineage."""
    now, about, found = roads, roads.drop("vertices"), []
    for _ in range(rounds):
        found.append(settle(refine(now, fixes, **cfg)))
        now = chain(found[-1]).join(about, "road_id")
    return found

"""Fuzzy c-means, per profile and over all rows.

Per profile the rounds run inside the tasks, with no round trip to the driver: rows are shuffled by profile once, and all profiles of a batch advance
together in NumPy. ``fit_by_expression`` is the same as a fold of Spark's own functions. Binning first (``fit_binned``) bounds the rows of a very
large profile. ``fit_groups`` takes any number of clusters and any fuzzifier. ``fit_global`` clusters a whole table of vectors: a job per round, which
sends a fixed number of sums.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadmend.config import Clustering

KEYS = ["road_id", "prof_no"]
#: The class of a road with neighbours on both sides.
BOTH = 5


#: Fixed values of the numbers that stand for chance: row numbers are spread over a prime, the same in every engine.
SPREAD, PRIME = 7919, 1_000_003


def chance(pid: str, seed: int) -> Column:
    """A whole number below ``PRIME`` that a crossing's number and the seed decide."""
    number = F.col(pid)
    return F.pmod(F.pmod(number, F.lit(PRIME)) * SPREAD + F.lit(seed * 104_729), F.lit(PRIME)).cast("long")


def scaled(df: DataFrame, keys: list[str] = KEYS, offset: str = "offset_m", speed: str = "speed_kmh", features: str = "offset+speed", weight: float = 1.0) -> DataFrame:
    """Adds f_o and f_v: the offset, and the speed brought to the offset's spread in its profile and weighted. A crossing without a speed has its profile's mean."""
    w = Window.partitionBy(*keys)
    if features == "offset":
        v = F.lit(0.0)
    else:
        known = F.coalesce(F.col(speed), F.avg(speed).over(w))
        v = F.coalesce(known * F.try_divide(F.stddev_samp(offset).over(w), F.stddev_samp(speed).over(w)) * weight, F.lit(0.0))
    return df.withColumns({"f_o": F.col(offset).cast("double"), "f_v": v})


def _apart(p: Column, o: Column, v: Column) -> Column:
    return (p["f_o"] - o) * (p["f_o"] - o) + (p["f_v"] - v) * (p["f_v"] - v)


def share(d1: Column, d2: Column) -> Column:
    """Degree of belonging to the first of two centres from squared distances, with fuzzifier 2; on both at once it is a half."""
    return F.when(d1 + d2 == 0, 0.5).otherwise(d2 / (d1 + d2))


def fit_profiles(
    df: DataFrame, keys: list[str] = KEYS, *, offset: str = "offset_m", speed: str = "speed_kmh", pid: str = "pid", features: str = "offset+speed", init: str = "ends", seed: int = 0,
    rounds: int = 25, tol: float = 0.0, m: float = 2.0, weight: float = 1.0, hard: bool = False, count: str | None = None, only: str | None = None,
) -> DataFrame:
    """Two clusters per profile. Adds u_start and u_end, the degrees of belonging to the cluster nearer the profile's start and end,
    and the offsets of their centres.

    ``init="ends"`` begins at the crossings nearest the two ends, ``"random"`` at two that a seed picks by their numbers, ``"coefficients"`` with a random degree of
    belonging for each crossing. ``m`` is the fuzzifier. ``tol`` ends a profile's rounds when no membership changes by as much.
    ``count`` names a column of multiplicities. ``only`` names a column with a profile's class: null where it needs no clustering, its rows pass with nulls; ``BOTH`` where
    neighbours lie on both sides, there three clusters are fitted and u_middle is the degree of belonging to the middle one.
    A crossing without an offset takes no part and gets nulls, one without a speed has its profile's mean speed.
    Rows are shuffled by profile once and sorted so that a profile's first and last row are its start; all profiles of a batch then go through each round together.
    """
    if init != "ends" and not isinstance(df.schema[pid].dataType, T.IntegralType):
        df, pid = df.withColumn("_pid", F.xxhash64(pid)), "_pid"
    order = [offset, pid] if init == "ends" else [chance(pid, seed), F.col(pid)]
    first = chance(pid, seed) / F.lit(float(PRIME)) if init == "coefficients" else F.lit(0.0)
    # what a row's columns give is added behind the shuffle
    own = df.repartition(*keys).select(*df.columns, F.col(offset).cast("double").alias("_o"), F.col(speed).cast("double").alias("_v"), (F.col(count).cast("double") if count else F.lit(1.0)).alias("_w"), first.alias("_u"), F.xxhash64(*keys).alias("_g"))
    kinds, names = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema), df.columns

    def done(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        o, v, w, u0 = (rows[c].to_numpy() for c in ("_o", "_v", "_w", "_u"))
        needed = ~np.isnan(o)
        three = np.zeros(rows.num_rows, bool)
        if only:
            needed &= rows[only].is_valid().to_numpy()
            three = rows[only].fill_null(0).to_numpy() == BOTH
        result = np.full((5, rows.num_rows), np.nan)
        for c, mine in ((2, needed & ~three), (3, needed & three)):
            if mine.any():
                starts = edges_of(rows if mine.all() else rows.select(keys).filter(pa.array(mine)), keys)
                u, at = together(o[mine], v[mine], w[mine], starts, features != "offset", weight, rounds, tol, hard, c=c, m=m, u0=u0[mine] if init == "coefficients" else None)
                result[:, mine] = [u[0], u[-1], u[1] if c == 3 else np.full(mine.sum(), np.nan), at[0], at[-1]]
        out = rows.select(names)
        for name, x in zip(("u_start", "u_end", "u_middle", "c_start", "c_end"), result, strict=True):
            out = out.append_column(name, pa.array(x, mask=np.isnan(x)))
        return iter(out.combine_chunks().to_batches())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        held = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            # a profile may run on in the next batch: all before the last one that begins here can be fitted
            edge = int(edges_of(pa.Table.from_batches([batch]), keys)[-1])
            if not edge and kept and any(kept[-1][k][-1] != batch[k][0] for k in keys):
                yield from done(pa.Table.from_batches(kept))
                kept, held = [], 0
            elif edge and held + edge > 50_000:
                yield from done(pa.Table.from_batches([*kept, batch.slice(0, edge)]))
                kept, held, batch = [], 0, batch.slice(edge)
            kept.append(batch)
            held += batch.num_rows
        if kept:
            yield from done(pa.Table.from_batches(kept))

    fitted = own.sortWithinPartitions("_g", *keys, *order).mapInArrow(run, f"{kinds}, u_start double, u_end double, u_middle double, c_start double, c_end double")
    return fitted.drop("_pid")


def edges_of(rows: pa.Table, keys: list[str]) -> np.ndarray:
    """Where each group of equal keys begins in sorted rows."""
    new = np.zeros(rows.num_rows, bool)
    new[0] = True
    for k in keys:
        x = rows[k].to_numpy()
        new[1:] |= x[1:] != x[:-1]
    return np.flatnonzero(new)


def together(
    o: np.ndarray, v: np.ndarray, w: np.ndarray, starts: np.ndarray, speeds: bool, weight: float, rounds: int, tol: float, hard: bool, *, c: int = 2, m: float = 2.0, u0: np.ndarray | None = None,
) -> tuple[np.ndarray, np.ndarray]:
    """Memberships and centre offsets (cluster, row), clusters in order of their centres. A group's first and last rows, and those evenly between them, are its first centres, or
    what the memberships ``u0`` to the first of two clusters give."""
    sizes = np.diff(np.append(starts, len(o)))
    group = np.repeat(np.arange(len(starts)), sizes)
    total = lambda x: np.add.reduceat(x, starts)
    n = total(w)

    def spread(x: np.ndarray, known: np.ndarray) -> np.ndarray:
        k = total(w * known)
        mean = total(w * np.where(known, x, 0)) / np.maximum(k, 1e-300)
        return mean, np.sqrt(total(w * np.where(known, x - mean[group], 0) ** 2) / np.maximum(k - 1, 1e-300))

    if speeds:
        known = ~np.isnan(v)
        (_, so), (mean, sv) = spread(o, np.ones(len(o), bool)), spread(v, known)
        v = np.where(known, v, mean[group]) * np.where((sv > 1e-12) & (n > 1), so / np.where(sv > 1e-12, sv, 1.0), 0.0)[group] * weight
    else:
        v = np.zeros_like(o)
    at = [starts + ((sizes - 1) * k) // (c - 1) for k in range(c)]
    co, cv = np.array([o[i] for i in at]), np.array([v[i] for i in at])

    def belongs() -> np.ndarray:
        d = np.array([(o - co[k][group]) ** 2 + (v - cv[k][group]) ** 2 for k in range(c)])
        if hard:
            return np.eye(c)[d.argmin(axis=0)].T
        low = d.min(axis=0)
        on = d == 0
        with np.errstate(divide="ignore", invalid="ignore", over="ignore"):
            near = (np.where(low > 0, d / np.where(low > 0, low, 1.0), 1.0)) ** (-1.0 / (m - 1.0))
        near = np.where(low > 0, near, on)
        return near / near.sum(axis=0)

    u = belongs() if u0 is None else np.array([u0, 1 - u0])
    going = np.ones(len(starts), bool)
    for _ in range(rounds):
        for k in range(c):
            p = (u[k] * u[k] if m == 2.0 else u[k] ** m) * w
            s = total(p)
            for old, x in ((co, o), (cv, v)):
                old[k] = np.where(going & (s > 0), total(p * x) / np.where(s > 0, s, 1), old[k])
        was, u = u, belongs()
        if tol:
            going &= np.maximum.reduceat(np.abs(u - was).max(axis=0), starts) >= tol
            if not going.any():
                break
    order = np.argsort(co, axis=0, kind="stable")
    return np.take_along_axis(u, order[:, group], axis=0), np.take_along_axis(co, order, axis=0)[:, group]


def fit_by_expression(df: DataFrame, keys: list[str] = KEYS, *, offset: str = "offset_m", speed: str = "speed_kmh", pid: str = "pid", features: str = "offset+speed", rounds: int = 25, weight: float = 1.0) -> DataFrame:
    """The same without Python, rows without an offset left out: a profile's crossings are gathered and a fold over the rounds alternates the two formulas. Higher-order functions are
    interpreted, which makes it several times slower than ``fit_profiles``; it serves where no Python worker may run, and as a check."""
    own = scaled(df.where(F.col(offset).isNotNull()), keys, offset, speed, features, weight)
    feature, order = F.struct("f_o", "f_v"), F.struct("f_o", pid)
    got = own.groupBy(*keys).agg(F.collect_list(F.struct(*[c for c in own.columns if c not in keys])).alias("points"), F.min_by(feature, order).alias("a"), F.max_by(feature, order).alias("b"))
    start = F.struct(F.col("a.f_o").alias("o1"), F.col("a.f_v").alias("v1"), F.col("b.f_o").alias("o2"), F.col("b.f_v").alias("v2"))
    zero = F.struct(*(F.lit(0.0).alias(c) for c in ("w1", "a1", "b1", "w2", "a2", "b2")))
    apart = lambda p, c: F.struct(p["f_o"].alias("o"), p["f_v"].alias("v"), _apart(p, c["o1"], c["v1"]).alias("d1"), _apart(p, c["o2"], c["v2"]).alias("d2"))
    weighed = lambda q: F.struct(q["o"].alias("o"), q["v"].alias("v"), share(q["d1"], q["d2"]).alias("u"))
    squared = lambda q: F.struct(q["o"].alias("o"), q["v"].alias("v"), (q["u"] * q["u"]).alias("w1"), ((1.0 - q["u"]) * (1.0 - q["u"])).alias("w2"))
    add = lambda s, q: F.struct((s["w1"] + q["w1"]).alias("w1"), (s["a1"] + q["w1"] * q["o"]).alias("a1"), (s["b1"] + q["w1"] * q["v"]).alias("b1"), (s["w2"] + q["w2"]).alias("w2"), (s["a2"] + q["w2"] * q["o"]).alias("a2"), (s["b2"] + q["w2"] * q["v"]).alias("b2"))

    def step(c: Column, _: Column) -> Column:
        rows = F.transform(F.transform(F.transform("points", lambda p: apart(p, c)), weighed), squared)
        at = lambda s, a, w, old: F.coalesce(F.try_divide(s[a], s[w]), c[old]).alias(old)
        return F.aggregate(rows, zero, add, lambda s: F.struct(at(s, "a1", "w1", "o1"), at(s, "b1", "w1", "v1"), at(s, "a2", "w2", "o2"), at(s, "b2", "w2", "v2")))

    fitted = got.withColumn("c", F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, step)).select(*keys, "c", F.inline("points"))
    p = {"f_o": F.col("f_o"), "f_v": F.col("f_v")}
    u = share(_apart(p, F.col("c.o1"), F.col("c.v1")), _apart(p, F.col("c.o2"), F.col("c.v2")))
    first = F.col("c.o1") <= F.col("c.o2")
    out = fitted.withColumn("u", u)
    return out.withColumns({"u_start": F.when(first, F.col("u")).otherwise(1.0 - F.col("u")), "u_end": F.when(first, 1.0 - F.col("u")).otherwise(F.col("u")), "c_start": F.least("c.o1", "c.o2"), "c_end": F.greatest("c.o1", "c.o2")}).drop("c", "u", "f_o", "f_v")


def fit_binned(df: DataFrame, keys: list[str] = KEYS, *, offset: str = "offset_m", speed: str = "speed_kmh", bin_m: float = 0.1, bin_kmh: float = 1.0, **how) -> DataFrame:
    """The same over histogram cells, which are summed before the shuffle: a group holds at most as many cells as its bins, whatever the number of traces."""
    cell = lambda c, size: F.floor(F.col(c) / size).cast("long")
    bins = df.groupBy(*keys, cell(offset, bin_m).alias("bin_o"), cell(speed, bin_kmh).alias("bin_v")).agg(F.count("*").alias("n"))
    return fit_cells(bins, keys, bin_m=bin_m, bin_kmh=bin_kmh, **how)


def fit_cells(bins: DataFrame, keys: list[str] = KEYS, *, bin_m: float = 0.1, bin_kmh: float = 1.0, **how) -> DataFrame:
    """Clusters merged cells (keys, bin_o, bin_v, n); so batches can be merged first and clustered together."""
    mid = bins.withColumns({"offset_m": (F.col("bin_o") + 0.5) * bin_m, "speed_kmh": (F.col("bin_v") + 0.5) * bin_kmh})
    return fit_profiles(mid, keys, pid="bin_v", count="n", **how)


def memberships(x: np.ndarray, centres: np.ndarray, m: float = 2.0) -> np.ndarray:
    """u[point, cluster]; a point on a centre belongs to it wholly, to several equally."""
    d = ((x[:, None, :] - centres[None, :, :]) ** 2).sum(axis=2)
    on = d == 0
    # as parts of the least distance, so that no power overflows
    low = d.min(axis=1, keepdims=True)
    with np.errstate(over="ignore", invalid="ignore"):
        inv = (np.where(on, 1.0, d) / np.where(low > 0, low, 1.0)) ** (-1.0 / (m - 1.0))
        u = inv / inv.sum(axis=1, keepdims=True)
    some = on.any(axis=1)
    u[some] = on[some] / on[some].sum(axis=1, keepdims=True)
    return u


def centres(x: np.ndarray, u: np.ndarray, m: float = 2.0, weight: np.ndarray | None = None) -> np.ndarray:
    w = u**m if weight is None else u**m * weight[:, None]
    return (w.T @ x) / w.sum(axis=0)[:, None]


def objective(x: np.ndarray, u: np.ndarray, c: np.ndarray, m: float = 2.0) -> float:
    return float((u**m * ((x[:, None, :] - c[None, :, :]) ** 2).sum(axis=2)).sum())


def fit(x: np.ndarray, start: np.ndarray, cfg: Clustering = Clustering(), hard: bool = False) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Centres, memberships and the objective after each round, in memory."""
    c, trail = start.astype(float), []
    u = memberships(x, c, cfg.m)
    for _ in range(cfg.max_iter):
        if hard:
            u = np.eye(len(c))[((x[:, None, :] - c[None, :, :]) ** 2).sum(axis=2).argmin(axis=1)]
        full = u.sum(axis=0) > 0
        c = np.where(full[:, None], centres(x, np.where(full, u, 1.0), cfg.m), c)
        new = memberships(x, c, cfg.m)
        trail.append(objective(x, new, c, cfg.m))
        change = float(np.abs(new - u).max()) if len(x) else 0.0
        u = new
        if change < cfg.tol:
            break
    return c, u, trail


def fit_groups(df: DataFrame, keys: list[str] = KEYS, *, offset: str = "offset_m", speed: str = "speed_kmh", pid: str = "pid", features: str = "offset+speed", c: int = 2, cfg: Clustering = Clustering()) -> DataFrame:
    """Any number of clusters per profile, with a real tolerance: adds u_1 ... u_c from the profile's start to its end, and the rounds taken. Rows without an
    offset are left out, one without a speed has its profile's mean."""
    extra = ", ".join([*(f"u_{i + 1} double" for i in range(c)), "rounds long"])
    own = df.select(*keys, pid, F.col(offset).alias("o"), F.col(speed).alias("v"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in own.schema)

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.dropna(subset=["o"]).sort_values(["o", pid], kind="stable").reset_index(drop=True)
        o, v = pdf["o"].to_numpy(float), pdf["v"].fillna(pdf["v"].mean()).fillna(0.0).to_numpy(float)
        if not len(o):
            return pdf.assign(**{f"u_{i + 1}": 0.0 for i in range(c)}, rounds=0)
        spread = o.std(ddof=1) / v.std(ddof=1) if len(o) > 1 and v.std(ddof=1) > 0 else 0.0
        x = np.column_stack([o, v * spread * cfg.speed_weight if features != "offset" else 0 * v])
        start = x[np.linspace(0, len(x) - 1, c).round().astype(int)]
        got, u, trail = fit(x, start, cfg)
        order = np.argsort(got[:, 0], kind="stable")
        return pdf.assign(**{f"u_{i + 1}": u[:, k] for i, k in enumerate(order)}, rounds=len(trail))

    return own.groupBy(*keys).applyInPandas(one, f"{kinds}, {extra}")


def select_cluster(df: DataFrame, class_col: str = "class_no") -> DataFrame:
    """Adds u_own: with the neighbour on the left a road's own traces lie near the profile's end, on the right near its start,
    between two neighbours in the middle; without a class every crossing is its road's own."""
    k = F.col(class_col)
    return df.withColumn("u_own", F.when(k.isin(1, 3), F.col("u_end")).when(k.isin(2, 4), F.col("u_start")).when(k == BOTH, F.col("u_middle")).otherwise(1.0))


def keep_own(df: DataFrame, min_membership: float = 0.5) -> DataFrame:
    return df.where(F.col("u_own") > min_membership)


def trip_vote(df: DataFrame, trip: list[str]) -> DataFrame:
    """u_own as the mean over a trip's crossings of the road, so a trip is kept or dropped as a whole."""
    return df.withColumn("u_own", F.avg("u_own").over(Window.partitionBy("road_id", *trip)))


def separable(df: DataFrame, min_sep_m: float = 0.0, min_points: int = 0) -> DataFrame:
    """Takes back the separation (u_own = 1) where a profile's centres are too close or its crossings too few."""
    n = F.count("*").over(Window.partitionBy(*KEYS))
    return df.withColumn("u_own", F.when((F.col("c_end") - F.col("c_start") >= min_sep_m) & (n >= min_points), F.col("u_own")).otherwise(1.0))


def classed(classes: DataFrame) -> DataFrame:
    """(road_id, class_no) with ``BOTH`` for roads between two neighbours."""
    both = F.coalesce(F.col("both_sides"), F.lit(False)) if "both_sides" in classes.columns else F.lit(False)
    return classes.select("road_id", F.when(both, BOTH).otherwise(F.col("class_no")).cast("long").alias("class_no"))


def separate(crossings: DataFrame, classes: DataFrame | None = None, cfg: Clustering = Clustering(), features: str = "offset+speed", bin_m: float | None = None, bin_kmh: float = 1.0) -> DataFrame:
    """Crossings of roads with a class are clustered profile by profile and the road's own kept; all others pass. Without ``classes`` the crossings
    carry class_no already, which spares them a join. Fuzzifier, tolerance, rounds, start and weight are those of ``cfg``.

    With ``bin_m`` a profile's histogram is clustered instead of its rows and each crossing takes the membership of its cell: no task holds more than a
    profile's cells, however many traces cross it, and the answer is right to a cell.
    """
    flagged = crossings if classes is None else crossings.join(classed(classes), "road_id", "left")
    how = {"rounds": cfg.max_iter, "tol": cfg.tol, "m": cfg.m, "weight": cfg.speed_weight, "init": cfg.init, "features": features}
    if bin_m is None:
        fitted = fit_profiles(flagged, only="class_no", **how)
    else:
        some = flagged.where("class_no is not null")
        cells = some.groupBy(*KEYS, "class_no", F.floor(F.col("offset_m") / bin_m).cast("long").alias("bin_o"), F.floor(F.col("speed_kmh") / bin_kmh).cast("long").alias("bin_v")).agg(F.count("*").alias("n"))
        cells = fit_cells(cells, bin_m=bin_m, bin_kmh=bin_kmh, only="class_no", **how).select(*KEYS, "bin_o", "bin_v", "u_start", "u_end", "u_middle", "c_start", "c_end")
        placed = flagged.withColumns({"bin_o": F.floor(F.col("offset_m") / bin_m).cast("long"), "bin_v": F.floor(F.col("speed_kmh") / bin_kmh).cast("long")})
        same = [placed[k] == cells[k] for k in KEYS] + [placed[k].eqNullSafe(cells[k]) for k in ("bin_o", "bin_v")]
        fitted = placed.join(cells, same, "left").select(*(placed[c] for c in flagged.columns), "u_start", "u_end", "u_middle", "c_start", "c_end")
    return keep_own(select_cluster(fitted), cfg.min_membership)


def fit_global(df: DataFrame, start: np.ndarray, vec: str = "embedding", *, m: float = 2.0, tol: float = 1e-4, max_iter: int = 100, hard: bool = False) -> tuple[np.ndarray, int]:
    """Centres over a whole table of vectors. Each round is a job that sends clusters x dimensions sums and the largest change of a coefficient since the round
    before, which ends the rounds when it is below ``tol``; centres go out with the job."""
    c, before = start.astype(float), None
    k, d = c.shape
    schema = pa.schema([("cluster", pa.int32()), ("dim", pa.int32()), ("s", pa.float64())])
    for i in range(1, max_iter + 1):

        def run(batches: Iterator[pa.RecordBatch], c: np.ndarray = c, before: np.ndarray | None = before) -> Iterator[pa.RecordBatch]:
            total, change = np.zeros((k, d + 1)), 0.0 if before is not None else 1.0

            def coefficients(x: np.ndarray, c: np.ndarray) -> np.ndarray:
                u = memberships(x, c, m)
                return np.eye(k)[u.argmax(axis=1)] if hard else u

            for b in batches:
                x = vectors(b.column(0), d)
                u = coefficients(x, c)
                if before is not None and len(x):
                    change = max(change, float(np.abs(u - coefficients(x, before)).max()))
                w = u if hard else u**m
                total[:, :d] += w.T @ x
                total[:, d] += w.sum(axis=0)
            at = np.indices(total.shape)
            cells = [np.append(at[0].ravel(), -1), np.append(at[1].ravel(), 0)]
            yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int32()) for x in cells), pa.array(np.append(total.ravel(), change))], schema=schema)

        got = df.where(F.col(vec).isNotNull()).select(vec).mapInArrow(run, "cluster int, dim int, s double").groupBy("cluster", "dim").agg(F.sum("s").alias("s"), F.max("s").alias("most")).collect()
        sums, change = np.zeros((k, d + 1)), 0.0
        for r in got:
            if r.cluster < 0:
                change = r.most
            else:
                sums[r.cluster, r.dim] = r.s
        if change < tol:
            break
        new = np.where(sums[:, d:] > 0, sums[:, :d] / np.maximum(sums[:, d:], 1e-300), c)
        before, c = c, new
    return c, i


def vectors(column: pa.Array, d: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(-1, d)


def assign_global(df: DataFrame, c: np.ndarray, key: str, vec: str = "embedding", m: float = 2.0) -> DataFrame:
    """(key, cluster, u): the cluster that each vector belongs to most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            u = memberships(vectors(b.column(1), c.shape[1]), c, m)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(u.argmax(axis=1)), pa.array(u.max(axis=1))], names=[key, "cluster", "u"])

    return df.where(F.col(vec).isNotNull()).select(key, vec).mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, cluster long, u double")

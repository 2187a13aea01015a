"""Accuracy against an independent map, and the measures that the experiments report."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import RADII
from roadmend.functions import geo
from roadmend.operators import profiles

EPS = 1e-9


def _clip(g0: Column, g1: Column, lo: Column, hi: Column) -> tuple[Column, Column]:
    """The t for which lo <= g0 + g1 t <= hi; an empty interval is the other way round."""
    a, b = F.try_divide(lo - g0, g1), F.try_divide(hi - g0, g1)
    flat = F.when((g0 >= lo) & (g0 <= hi), F.lit(0.0))
    return F.when(g1 == 0, F.coalesce(flat, F.lit(2.0))).otherwise(F.least(a, b)), F.when(g1 == 0, F.coalesce(flat + 1.0, F.lit(-1.0))).otherwise(F.greatest(a, b))


def _disc(qx: Column, qy: Column, dx: Column, dy: Column, r: Column) -> tuple[Column, Column]:
    """The t for which q + t d lies within r of the origin."""
    a, b, c = dx * dx + dy * dy, qx * dx + qy * dy, qx * qx + qy * qy - r * r
    root = F.sqrt(F.greatest(b * b - a * c, F.lit(0.0)))
    meets = b * b - a * c >= 0
    return F.when(meets, (-b - root) / a).otherwise(2.0), F.when(meets, (-b + root) / a).otherwise(-1.0)


def cut_short(pieces: DataFrame, most_m: float) -> DataFrame:
    """Segments cut into equal parts of at most ``most_m``."""
    n = F.greatest(F.ceil(F.col("len_m") / most_m), F.lit(1))
    parts = pieces.select("*", n.alias("n"), F.explode(F.sequence(F.lit(1).cast("long"), n)).alias("k"))
    at = lambda a, b, k: F.col(a) + (F.col(b) - F.col(a)) * (k / F.col("n"))
    return parts.select(at("ax", "bx", F.col("k") - 1).alias("ux"), at("ay", "by", F.col("k") - 1).alias("uy"), at("ax", "bx", F.col("k")).alias("vx"), at("ay", "by", F.col("k")).alias("vy"))


def covered_parts(lines: DataFrame, reference: DataFrame, radii: tuple[float, ...] = RADII, cell_m: float = 60.0, part_m: float = 40.0) -> DataFrame:
    """(road_id, piece, radius_m, lo, hi): the part of each segment within each radius of each near reference segment, null where there is none; every segment has a row.

    What lies within r of a segment is convex, so the part is one interval: the hull of what the rectangle along the segment and the discs at its
    ends cut out. Reference segments are cut short and meet in the cell of their middle, so no pair meets twice.
    """
    reach = max(radii) + part_m / 2
    mine = profiles.pieces(lines).select("road_id", "piece", "ax", "ay", "bx", "by")
    boxes = geo.cells(F.least("ax", "bx"), F.greatest("ax", "bx"), F.least("ay", "by"), F.greatest("ay", "by"), reach, cell_m)
    near = mine.select("*", F.inline(boxes))
    ref = cut_short(profiles.pieces(reference), part_m)
    ref = ref.withColumns({"cx": geo.cell((F.col("ux") + F.col("vx")) / 2, cell_m), "cy": geo.cell((F.col("uy") + F.col("vy")) / 2, cell_m)})
    met = near.join(ref, ["cx", "cy"], "left").select("*", F.explode(F.array(*(F.lit(float(r)) for r in radii))).alias("radius_m"))
    dx, dy = F.col("bx") - F.col("ax"), F.col("by") - F.col("ay")
    length = geo.distance(F.col("vx") - F.col("ux"), F.col("vy") - F.col("uy"))
    met = met.withColumns({"dx": dx, "dy": dy, "qx": F.col("ax") - F.col("ux"), "qy": F.col("ay") - F.col("uy"), "l": length})
    met = met.withColumns({"ex": (F.col("vx") - F.col("ux")) / F.col("l"), "ey": (F.col("vy") - F.col("uy")) / F.col("l")})
    r = F.col("radius_m")
    a = _clip(F.expr("qx * ex + qy * ey"), F.expr("dx * ex + dy * ey"), F.lit(0.0), F.col("l"))
    b = _clip(F.expr("qy * ex - qx * ey"), F.expr("dy * ex - dx * ey"), -r, r)
    u = _disc(F.col("qx"), F.col("qy"), F.col("dx"), F.col("dy"), r)
    v = _disc(F.expr("ax - vx"), F.expr("ay - vy"), F.col("dx"), F.col("dy"), r)
    met = met.withColumns({"lo1": F.greatest(a[0], b[0]), "hi1": F.least(a[1], b[1]), "lo2": u[0], "hi2": u[1], "lo3": v[0], "hi3": v[1]})
    real = lambda c, k, other: F.when(F.col(f"lo{k}") <= F.col(f"hi{k}"), F.col(f"{c}{k}")).otherwise(other)
    lo = F.greatest(F.least(*(real("lo", k, 2.0) for k in (1, 2, 3))), F.lit(0.0))
    hi = F.least(F.greatest(*(real("hi", k, -1.0) for k in (1, 2, 3))), F.lit(1.0))
    found = (F.col("l") > 0) & (lo <= hi)
    return met.select("road_id", "piece", "radius_m", F.when(found, lo).alias("lo"), F.when(found, hi).alias("hi"))


def inside(lines: DataFrame, reference: DataFrame, radii: tuple[float, ...] = RADII) -> DataFrame:
    """(road_id, piece, radius_m, is_inside): whether a segment lies wholly within the radius of the reference."""
    keys = ["road_id", "piece", "radius_m"]
    parts = covered_parts(lines, reference, radii)
    w = Window.partitionBy(*keys).orderBy(F.asc_nulls_last("lo"), "hi").rowsBetween(Window.unboundedPreceding, -1)
    gaps = parts.withColumn("joins", F.col("lo").isNull() | (F.col("lo") <= F.coalesce(F.max("hi").over(w), F.lit(0.0)) + EPS))
    return gaps.groupBy(*keys).agg((F.bool_and("joins") & (F.coalesce(F.max("hi"), F.lit(0.0)) >= 1 - EPS)).alias("is_inside"))


def buffer_share(lines: DataFrame, reference: DataFrame, radii: tuple[float, ...] = RADII) -> DataFrame:
    """(radius_m, n_inside, n_total, share)."""
    return inside(lines, reference, radii).groupBy("radius_m").agg(F.count_if("is_inside").alias("n_inside"), F.count("*").alias("n_total")).withColumn("share", F.col("n_inside") / F.col("n_total"))


def buffer_share_sampled(lines: DataFrame, reference: DataFrame, radii: tuple[float, ...] = RADII, step_m: float = 1.0) -> DataFrame:
    """The same from points at every metre, which also gives the share of length; a check of the exact form."""
    own = profiles.pieces(lines)
    n = F.ceil(F.col("len_m") / step_m)
    points = own.select("road_id", "piece", n.alias("n"), F.explode(F.sequence(F.lit(0).cast("long"), n)).alias("k"), "ax", "ay", "bx", "by")
    points = points.withColumns({"x": F.expr("ax + (bx - ax) * (k / n)"), "y": F.expr("ay + (by - ay) * (k / n)")})
    ref = profiles.pieces(reference).select(F.col("ax").alias("ux"), F.col("ay").alias("uy"), F.col("bx").alias("vx"), F.col("by").alias("vy"))
    t = F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.expr("((x - ux) * (vx - ux) + (y - uy) * (vy - uy)) / ((vx - ux) * (vx - ux) + (vy - uy) * (vy - uy))")))
    far = points.crossJoin(F.broadcast(ref)).withColumn("t", t).withColumn("d", geo.distance(F.expr("x - ux - t * (vx - ux)"), F.expr("y - uy - t * (vy - uy)")))
    nearest = far.groupBy("road_id", "piece", "k").agg(F.min("d").alias("d"))
    each = nearest.select("road_id", "piece", "d", F.explode(F.array(*(F.lit(float(r)) for r in radii))).alias("radius_m"))
    whole = each.groupBy("road_id", "piece", "radius_m").agg(F.bool_and(F.col("d") <= F.col("radius_m")).alias("ok"), F.avg((F.col("d") <= F.col("radius_m")).cast("double")).alias("part"))
    return whole.groupBy("radius_m").agg(F.count_if("ok").alias("n_inside"), F.count("*").alias("n_total"), F.avg("part").alias("length_share"))


def buffer_share_by_tile(lines: DataFrame, reference: DataFrame, radii: tuple[float, ...] = RADII, tile_m: float = 500.0, step_m: float = 1.0) -> DataFrame:
    """Another check of the exact form: tiles of both maps meet in one task and distances are sampled in NumPy. A segment belongs to the tile of its middle, a reference
    segment to every tile near it."""
    own = profiles.pieces(lines)
    own = own.select("road_id", "piece", "ax", "ay", "bx", "by", geo.cell((F.col("ax") + F.col("bx")) / 2, tile_m).alias("cx"), geo.cell((F.col("ay") + F.col("by")) / 2, tile_m).alias("cy"))
    ref = profiles.pieces(reference)
    boxes = geo.cells(F.least("ax", "bx"), F.greatest("ax", "bx"), F.least("ay", "by"), F.greatest("ay", "by"), tile_m / 2, tile_m)
    ref = ref.select(F.col("ax").alias("ux"), F.col("ay").alias("uy"), F.col("bx").alias("vx"), F.col("by").alias("vy"), F.inline(boxes))

    def one(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        rows = []
        u, d = b[["ux", "uy"]].to_numpy(), b[["vx", "vy"]].to_numpy() - b[["ux", "uy"]].to_numpy()
        for r in a.itertuples():
            t = np.linspace(0, 1, max(2, int(np.hypot(r.bx - r.ax, r.by - r.ay) / step_m) + 2))[:, None]
            p = np.array([[r.ax, r.ay]]) + t * np.array([[r.bx - r.ax, r.by - r.ay]])
            far = np.inf
            if len(b):
                at = np.clip((((p[:, None] - u) * d).sum(axis=2)) / (d * d).sum(axis=1), 0, 1)
                far = np.sqrt((((p[:, None] - u - at[..., None] * d) ** 2).sum(axis=2))).min(axis=1).max()
            rows += [(k, bool(far <= k + EPS)) for k in map(float, radii)]
        return pd.DataFrame(rows, columns=["radius_m", "ok"])

    got = own.groupBy("cx", "cy").cogroup(ref.groupBy("cx", "cy")).applyInPandas(one, "radius_m double, ok boolean")
    return got.groupBy("radius_m").agg(F.count_if("ok").alias("n_inside"), F.count("*").alias("n_total"))


def displacement(vertices: DataFrame) -> DataFrame:
    """How far vertices moved from the prior road, over those that traces placed."""
    o = F.abs("offset_m")
    return vertices.where(~F.col("from_prior")).agg(F.count("*").alias("n"), F.max(o).alias("max_m"), F.avg(o).alias("mean_m"), F.percentile(o, F.lit(0.9)).alias("p90_m"))


def distance_to(points: DataFrame, lines: DataFrame) -> DataFrame:
    """Adds ``d``: each point's distance to the line of its own road."""
    ref = profiles.pieces(lines).select("road_id", F.col("ax").alias("ux"), F.col("ay").alias("uy"), F.col("bx").alias("vx"), F.col("by").alias("vy"))
    t = F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.expr("((x - ux) * (vx - ux) + (y - uy) * (vy - uy)) / ((vx - ux) * (vx - ux) + (vy - uy) * (vy - uy))")))
    met = points.join(ref, "road_id").withColumn("t", t).withColumn("d", geo.distance(F.expr("x - ux - t * (vx - ux)"), F.expr("y - uy - t * (vy - uy)")))
    return met.groupBy(*points.columns).agg(F.min("d").alias("d"))


def beside_prior(vertices: DataFrame, laid: DataFrame, reference: DataFrame, classes: DataFrame) -> DataFrame:
    """(road_id, prof_no, n, class_no, d_new, d_old) of the vertices that traces made: how far they and the prior points are from the true road."""
    new = distance_to(vertices.where(~F.col("from_prior")).select("road_id", "prof_no", "n", "x", "y"), reference).select("road_id", "prof_no", "n", F.col("d").alias("d_new"))
    old = distance_to(laid.select("road_id", "prof_no", F.col("px").alias("x"), F.col("py").alias("y")), reference).select("road_id", "prof_no", F.col("d").alias("d_old"))
    return new.join(old, ["road_id", "prof_no"]).join(classes.select("road_id", "class_no"), "road_id", "left")


def worse_than_prior(vertices: DataFrame, laid: DataFrame, reference: DataFrame, classes: DataFrame) -> DataFrame:
    """Vertices that are farther from the true road than the prior point was, by trace count and neighbour class."""
    both = beside_prior(vertices, laid, reference, classes)
    return both.groupBy((F.col("n") > 16).alias("many"), F.coalesce("class_no", F.lit(0)).alias("class_no")).agg(F.count("*").alias("n_vertices"), F.count_if(F.col("d_new") > F.col("d_old")).alias("n_worse"))


def failure_causes(vertices: DataFrame, laid: DataFrame, reference: DataFrame, classes: DataFrame, few: int = 16, wrong_m: float = 5.0) -> DataFrame:
    """Vertices farther than ``wrong_m`` from the true road, by what can explain it: few traces beside a neighbour, a prior point that was as far off, neither."""
    both = beside_prior(vertices, laid, reference, classes)
    cause = F.when(F.col("class_no").isNotNull() & (F.col("n") <= few), "few traces near a neighbour").when(F.col("d_old") > wrong_m, "wrong prior").otherwise("neither")
    return both.groupBy(cause.alias("cause")).agg(F.count("*").alias("n_vertices"), F.count_if(F.col("d_new") > wrong_m).alias("n_wrong"), F.round(F.avg("d_new"), 4).alias("mean_new_m"), F.round(F.avg("d_old"), 4).alias("mean_old_m"))


def rmse(vertices: DataFrame, reference: DataFrame) -> DataFrame:
    return distance_to(vertices.select("road_id", "prof_no", "x", "y"), reference).agg(F.sqrt(F.avg(F.col("d") * F.col("d"))).alias("rmse_m"))


def separation(df: DataFrame, kept: Column, own: str = "own", by: list[str] | None = None) -> DataFrame:
    """Precision and recall of the crossings kept, against the planted label."""
    good = F.count_if(kept & F.col(own))
    agg = [F.count_if(kept).alias("n_kept"), F.count_if(own).alias("n_own"), good.alias("n_good"), F.try_divide(good, F.count_if(kept)).alias("precision"), F.try_divide(good, F.count_if(own)).alias("recall")]
    return df.groupBy(*by).agg(*agg) if by else df.agg(*agg)


def lane_accuracy(est: DataFrame, truth: str = "lanes_true") -> DataFrame:
    """Roads right over roads checked, for few and for many traces and for all."""
    return est.rollup("reliable").agg(F.count("*").alias("n_roads"), F.count_if(F.col("lanes") == F.col(truth)).alias("n_right")).withColumn("share", F.col("n_right") / F.col("n_roads"))

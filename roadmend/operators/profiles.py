"""Profiles: short lines laid across a road at fixed distances."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import Matching
from roadmend.functions import geo


def pieces(roads: DataFrame) -> DataFrame:
    """The line segments of roads: (road_id, piece, ax, ay, bx, by, len_m, before_m), those without length left out."""
    pairs = F.arrays_zip(F.slice("vertices", 1, F.size("vertices") - 1).alias("a"), F.slice("vertices", 2, F.size("vertices") - 1).alias("b"))
    out = roads.where(F.size("vertices") >= 2).select("road_id", F.posexplode(pairs).alias("piece", "v"))
    out = out.select("road_id", F.col("piece").cast("long").alias("piece"), F.col("v.a.x").alias("ax"), F.col("v.a.y").alias("ay"), F.col("v.b.x").alias("bx"), F.col("v.b.y").alias("by"))
    out = out.withColumn("len_m", geo.distance(F.col("bx") - F.col("ax"), F.col("by") - F.col("ay"))).where("len_m > 0")
    before = Window.partitionBy("road_id").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
    return out.withColumn("before_m", F.coalesce(F.sum("len_m").over(before), F.lit(0.0)))


def lay(roads: DataFrame, cfg: Matching = Matching(), phase: str = "road", include_vertices: bool = False) -> DataFrame:
    """Profiles (road_id, prof_no, px, py, tx, ty, half_w) every ``spacing_m``.

    ``phase="road"`` counts the distance along the whole road, ``"segment"`` starts anew at each line segment. The tangent is that of the segment
    a profile stands on. ``include_vertices`` adds one at each prior vertex.
    """
    own = pieces(roads)
    step, last = F.lit(cfg.spacing_m), F.max("piece").over(Window.partitionBy("road_id"))
    start = F.col("before_m") if phase == "road" else F.lit(0.0)
    end = start + F.col("len_m")
    own = own.withColumns({"start": start, "end": end, "is_last": F.col("piece") == last})
    first = F.ceil(F.col("start") / step)
    # a profile where two segments meet belongs to the second, at the end of the road to the last; the nanometre forgives sums of lengths
    final = F.when(F.col("is_last"), F.floor((F.col("end") + 1e-9) / step)).otherwise(F.ceil((F.col("end") - 1e-9) / step) - 1)
    at = F.transform(F.when(final >= first, F.sequence(first, final)).otherwise(F.array().cast("array<bigint>")), lambda k: k * step - F.col("start"))
    if include_vertices:
        at = F.array_sort(F.array_distinct(F.concat(at, F.array(F.lit(0.0)), F.when(F.col("is_last"), F.array("len_m")).otherwise(F.array().cast("array<double>")))))
    laid = own.select("*", F.explode(at).alias("d"))
    dx, dy = (F.col("bx") - F.col("ax")) / F.col("len_m"), (F.col("by") - F.col("ay")) / F.col("len_m")
    laid = laid.select("road_id", (F.col("before_m") + F.col("d")).alias("along_m"), "piece", "d", (F.col("ax") + F.col("d") * dx).alias("px"), (F.col("ay") + F.col("d") * dy).alias("py"), dx.alias("tx"), dy.alias("ty"))
    number = F.row_number().over(Window.partitionBy("road_id").orderBy("piece", "d")) - 1
    return laid.withColumns({"prof_no": number.cast("long"), "half_w": F.lit(cfg.half_m)}).select("road_id", "prof_no", "along_m", "px", "py", "tx", "ty", "half_w")

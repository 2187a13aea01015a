"""Matching links of trips to roads by distance, angle and direction.

Links and profiles meet in square cells: a profile is in the one cell that holds its centre, a link is in every cell within half a width of
it. The join is on the cell, the exact test and the angle test are its residue, and no pair can meet twice. A profile set that is small
enough is broadcast by Spark itself after its size is known; any other is shuffled by cell.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import Matching
from roadmend.functions import geo


def accepts(cfg: Matching, cos: Column, oneway: Column) -> Column:
    """The angle and direction rules on the cosine of the angle between link and road."""
    least = F.lit(geo.cos_of(cfg.max_deg)) if "angle" in cfg.rules else F.lit(-2.0)
    angle = F.abs(cos) >= least
    return angle & (~oneway | (cos > 0)) if "dir" in cfg.rules else angle


def candidates(links: DataFrame, profiles: DataFrame, cfg: Matching = Matching(), keep: list[str] | None = None) -> DataFrame:
    """Crossings by the distance rule alone: (road_id, prof_no, keep..., offset_m, cos_angle, part)."""
    keep = ["trace_id", "gap_no", "trip_no", "seg_no", "speed_kmh"] if keep is None else keep
    # one coordinate after the other: sequences are generated code, nested arrays are not
    span = lambda a, b: F.sequence(geo.cell(F.least(a, b) - cfg.half_m, cfg.cell_m), geo.cell(F.greatest(a, b) + cfg.half_m, cfg.cell_m))
    left = links.select(*keep, "ax", "ay", "bx", "by", F.explode(span("ax", "bx")).alias("cx")).select("*", F.explode(span("ay", "by")).alias("cy"))
    right = profiles.withColumns({"cx": geo.cell(F.col("px"), cfg.cell_m), "cy": geo.cell(F.col("py"), cfg.cell_m)})
    met = left.join(right, ["cx", "cy"])
    x = geo.crossing(*(F.col(c) for c in ("ax", "ay", "bx", "by", "px", "py", "tx", "ty")))
    more = [c for c in profiles.columns if c not in ("half_w", "along_m")]
    return met.where(x["hit"] & (F.abs(x["offset"]) <= F.col("half_w"))).select(*more, *keep, x["offset"].alias("offset_m"), x["cos"].alias("cos_angle"), x["part"].alias("part"))


def candidates_bruteforce(links: DataFrame, profiles: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """The same over all pairs; for tests on small tables."""
    keep = ["trace_id", "gap_no", "trip_no", "seg_no", "speed_kmh"] if keep is None else keep
    x = geo.crossing(*(F.col(c) for c in ("ax", "ay", "bx", "by", "px", "py", "tx", "ty")))
    met = links.crossJoin(profiles).where(x["hit"] & (F.abs(x["offset"]) <= F.col("half_w")))
    return met.select("road_id", "prof_no", *keep, x["offset"].alias("offset_m"), x["cos"].alias("cos_angle"), x["part"].alias("part"))


def filter_rules(crossings: DataFrame, oneway: DataFrame, cfg: Matching = Matching()) -> DataFrame:
    """Crossings that pass the angle and direction rules; ``oneway`` has road_id and oneway."""
    return crossings.join(oneway.select("road_id", "oneway"), "road_id").where(accepts(cfg, F.col("cos_angle"), F.col("oneway")))


def match_traces(links: DataFrame, roads: DataFrame, profiles: DataFrame, cfg: Matching = Matching()) -> DataFrame:
    """All three rules in one plan: rejected pairs die inside the join. Profiles may carry oneway already."""
    flagged = profiles if "oneway" in profiles.columns else profiles.join(roads.select("road_id", "oneway"), "road_id")
    return candidates(links, flagged, cfg).where(accepts(cfg, F.col("cos_angle"), F.col("oneway")))


def once(crossings: DataFrame, dedup: str = "all", trip: list[str] | None = None) -> DataFrame:
    """What to do with a trip that crosses one profile repeatedly: keep all, the first, or their mean."""
    if dedup == "all":
        return crossings
    keys = ["road_id", "prof_no", *(trip or ["trace_id", "trip_no"])]
    if dedup == "first":
        nth = F.row_number().over(Window.partitionBy(*keys).orderBy("seg_no"))
        return crossings.withColumn("_n", nth).where("_n = 1").drop("_n")
    return crossings.groupBy(*keys).agg(F.min("seg_no").alias("seg_no"), F.avg("offset_m").alias("offset_m"), F.avg("speed_kmh").alias("speed_kmh"), F.avg("cos_angle").alias("cos_angle"))


def nearest_road(crossings: DataFrame) -> DataFrame:
    """A baseline: each link counts for the nearest of the roads that it meets only."""
    order = Window.partitionBy("trace_id", "seg_no").orderBy(F.abs("offset_m"), "road_id", "prof_no")
    best = F.first("road_id").over(order)
    return crossings.withColumn("_best", best).where("road_id = _best").drop("_best")


def traces_per_road(crossings: DataFrame, approximate: bool = False) -> DataFrame:
    """Distinct traces of each road; the approximate count needs one sketch per road instead of its trace ids."""
    n = F.approx_count_distinct("trace_id", 0.02) if approximate else F.count_distinct("trace_id")
    return crossings.groupBy("road_id").agg(n.alias("n_traces"))

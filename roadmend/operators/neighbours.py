"""Roads that run close beside a road in a similar direction, and the four classes that decide which cluster is the road's own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmend.config import Matching
from roadmend.functions import geo
from roadmend.operators import match, profiles


def find(roads: DataFrame, laid: DataFrame, reach_m: float = 15.0, max_deg: float = 20.0, cell_m: float = 60.0) -> DataFrame:
    """(road_id, prof_no, neighbour_id, offset_m): other roads' segments that meet a profile within reach and angle.

    Of two directed roads the directions must agree. A road that merely goes on where another ends meets one profile only; see ``classify``.
    """
    cfg = Matching(width_m=2 * reach_m, max_deg=max_deg, cell_m=cell_m)
    other = profiles.pieces(roads).withColumnRenamed("road_id", "neighbour_id").join(roads.select(F.col("road_id").alias("neighbour_id"), F.col("oneway").alias("n_oneway")), "neighbour_id")
    mine = laid.join(roads.select("road_id", "oneway"), "road_id").withColumn("half_w", F.lit(reach_m))
    met = match.candidates(other, mine, cfg, keep=["neighbour_id", "n_oneway"])
    agrees = ~(F.col("oneway") & F.col("n_oneway")) | (F.col("cos_angle") > 0)
    return met.where((F.col("road_id") != F.col("neighbour_id")) & (F.abs("cos_angle") >= geo.cos_of(max_deg)) & agrees).select("road_id", "prof_no", "neighbour_id", "oneway", "offset_m")


def side(found: DataFrame, min_profiles: int = 2) -> DataFrame:
    """(road_id, neighbour_id, oneway, n_profiles, on_left) of pairs that meet at ``min_profiles`` or more."""
    pairs = found.groupBy("road_id", "neighbour_id", "oneway").agg(F.count_distinct("prof_no").alias("n_profiles"), F.avg("offset_m").alias("mean_offset_m"))
    return pairs.where(F.col("n_profiles") >= min_profiles).withColumn("on_left", F.col("mean_offset_m") < 0)


def classify(found: DataFrame, min_profiles: int = 2) -> DataFrame:
    """(road_id, n_neighbours, both_sides, class_no): 1 directed, neighbour left; 2 directed, right; 3 and 4 the same without direction;
    null with neighbours on both sides, which ``fcm.classed`` tells apart from none."""
    pairs = side(found, min_profiles).groupBy("road_id", "oneway").agg(F.count("*").alias("n_neighbours"), F.bool_or("on_left").alias("l"), F.bool_or(~F.col("on_left")).alias("r"))
    number = F.when(F.col("oneway"), 1).otherwise(3) + F.when(F.col("l"), 0).otherwise(1)
    both = F.col("l") & F.col("r")
    return pairs.select("road_id", "n_neighbours", both.alias("both_sides"), F.when(~both, number).cast("long").alias("class_no"))


def close_profiles(found: DataFrame, min_profiles: int = 2) -> DataFrame:
    """The profiles at which a neighbour is really within reach, for separation by stretch instead of by road."""
    return found.join(side(found, min_profiles).select("road_id", "neighbour_id"), ["road_id", "neighbour_id"]).select("road_id", "prof_no").distinct()

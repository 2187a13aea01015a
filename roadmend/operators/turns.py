"""Turn restrictions at junctions, from the roads that trips take one after another."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import STRAIGHT_DEG
from roadmend.functions import geo


def ends(roads: DataFrame, arriving: bool) -> DataFrame:
    """(node_id, road_id, rev, heading): the ways onto (or off) a junction along each road; a directed road has its own way only."""
    v, n = F.col("vertices"), F.size("vertices")
    at = (n - 1, n) if arriving else (F.lit(1), F.lit(2))
    back = (F.lit(2), F.lit(1)) if arriving else (n, n - 1)
    angle = lambda a, b: geo.heading(F.element_at(v, b)["x"] - F.element_at(v, a)["x"], F.element_at(v, b)["y"] - F.element_at(v, a)["y"])
    here = roads.where(F.col("from_node").isNotNull() & F.col("to_node").isNotNull() & (n >= 2))
    one = here.select(F.col("to_node" if arriving else "from_node").alias("node_id"), "road_id", F.lit(False).alias("rev"), angle(*at).alias("heading"))
    two = here.where(~F.col("oneway")).select(F.col("from_node" if arriving else "to_node").alias("node_id"), "road_id", F.lit(True).alias("rev"), angle(*back).alias("heading"))
    return one.unionByName(two)


def exits(roads: DataFrame) -> DataFrame:
    """(node_id, in_road, in_rev, out_road, turn_deg): which roads can be taken after which, by connectivity and direction; no U-turns. in_rev tells that the road is
    driven against its vertices, so two roads that meet twice have an approach at either junction."""
    a = ends(roads, True).select("node_id", F.col("road_id").alias("in_road"), F.col("rev").alias("in_rev"), F.col("heading").alias("h_in"))
    b = ends(roads, False).select("node_id", F.col("road_id").alias("out_road"), F.col("heading").alias("h_out"))
    return a.join(b, "node_id").where("in_road <> out_road").select("node_id", "in_road", "in_rev", "out_road", geo.wrapped(F.col("h_out") - F.col("h_in")).alias("turn_deg"))


def classify(found: DataFrame, straight_deg: float = STRAIGHT_DEG) -> DataFrame:
    """Adds movement: the flattest exit within the limit goes straight on, the others turn to their side."""
    flattest = F.row_number().over(Window.partitionBy("node_id", "in_road", "in_rev").orderBy(F.abs("turn_deg"), "out_road"))
    straight = (F.col("_n") == 1) & (F.abs("turn_deg") <= straight_deg)
    return found.withColumn("_n", flattest).withColumn("movement", F.when(straight, "straight").when(F.col("turn_deg") > 0, "left").otherwise("right")).drop("_n")


def driven(crossings: DataFrame, trip: list[str]) -> DataFrame:
    """Crossings of roads that a trip follows over two profiles or more: one that starts or ends at a junction meets the end profiles of its other roads as well."""
    w = Window.partitionBy(*trip, "road_id")
    return crossings.withColumn("_far", F.max("prof_no").over(w) > F.min("prof_no").over(w)).where("_far").drop("_far")


def paths(crossings: DataFrame, link_across: str = "turn") -> DataFrame:
    """(trace_id, road_id, in_rev, next_road): the roads of a trip in order, each once per visit, and whether it was driven against its vertices. ``link_across="turn"`` rejoins trips that were cut by a turn
    only; ``"none"`` takes trips as they were cut."""
    key = ["trace_id", "gap_no" if link_across == "turn" else "trip_no"]
    crossings = driven(crossings, key)
    w = Window.partitionBy(*key).orderBy("seg_no", "part", "road_id", "prof_no")
    changed = crossings.withColumn("_was", F.lag("road_id").over(w)).where(F.col("_was").isNull() | (F.col("_was") != F.col("road_id")))
    return changed.withColumn("next_road", F.lead("road_id").over(w)).select(*key, "seg_no", "road_id", (F.col("cos_angle") < 0).alias("in_rev"), "next_road")


def counts(found: DataFrame, moves: DataFrame) -> DataFrame:
    """(node_id, in_road, n_straight, n_left, n_right, has_straight, has_left, has_right) of each approach that has an exit."""
    taken = found.where("next_road is not null").groupBy(F.col("road_id").alias("in_road"), "in_rev", F.col("next_road").alias("out_road")).agg(F.count("*").alias("n"))
    every = moves.join(taken, ["in_road", "in_rev", "out_road"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    of = lambda m: F.sum(F.when(F.col("movement") == m, F.col("n")).otherwise(0))
    has = lambda m: F.bool_or(F.col("movement") == m)
    return every.groupBy("node_id", "in_road").agg(*(of(m).alias(f"n_{m}") for m in ("straight", "left", "right")), *(has(m).alias(f"has_{m}") for m in ("straight", "left", "right")), F.count("*").alias("n_exits"))


def only(which: str) -> Column:
    total = F.col("n_straight") + F.col("n_left") + F.col("n_right")
    return (F.col(f"n_{which}") == total) & (total > 0)


def verdicts(found: DataFrame, min_support: int = 1) -> DataFrame:
    """Adds verdicts, in the order of the six kinds, and whether an ONLY verdict is trivial since there is one exit.

    An exit that isn't there is never banned, and an approach without enough traces has no verdict.
    """
    enough = F.col("n_straight") + F.col("n_left") + F.col("n_right") >= min_support
    free = ~(only("straight") | only("left") | only("right"))
    none = lambda m: free & F.col(f"has_{m}") & (F.col(f"n_{m}") == 0)
    rules = [
        ("ONLY_STRAIGHT", only("straight")), ("ONLY_LEFT", only("left")), ("ONLY_RIGHT", only("right")),
        ("BAN_STRAIGHT", none("straight") & (F.col("n_left") > 0) & (F.col("n_right") > 0)), ("BAN_LEFT", none("left")), ("BAN_RIGHT", none("right")),
    ]
    got = F.concat_ws(",", *(F.when(enough & rule, F.lit(name)) for name, rule in rules))
    return found.withColumn("verdicts", got).withColumn("trivial", (F.col("n_exits") == 1) & got.startswith("ONLY"))


def oneway(crossings: DataFrame, min_traces: int = 3, max_minor: int = 0) -> DataFrame:
    """(road_id, n_forward, n_backward, oneway): roads that traces use in one direction only. ``crossings`` must not have been filtered by direction."""
    trip = F.struct("trace_id", "trip_no")
    got = driven(crossings, ["trace_id", "trip_no"]).groupBy("road_id").agg(F.count_distinct(F.when(F.col("cos_angle") > 0, trip)).alias("n_forward"), F.count_distinct(F.when(F.col("cos_angle") < 0, trip)).alias("n_backward"))
    minor, total = F.least("n_forward", "n_backward"), F.col("n_forward") + F.col("n_backward")
    return got.withColumn("oneway", (minor <= max_minor) & (total >= min_traces))

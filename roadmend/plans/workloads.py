"""The paper's experiments on the given tables: cleaning, matching, separation, centrelines, lanes, turns, scores, increments."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import replace

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmend.config import Cleaning, Clustering, Lanes, Matching, Trimming
from roadmend.operators import centerline, evaluate, fcm, incremental, lanes, match, neighbours, prep, profiles, turns
from roadmend.sources import fixtures
from roadmend.sources.io import shared

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def r6(*names: str, digits: int = 6) -> list[Column]:
    return [F.round(n, digits).alias(n) for n in names]


# The logger: cleaning and speeds.


def logger_links(spark: SparkSession, sf_dir: str, cfg: Cleaning = Cleaning()) -> DataFrame:
    return prep.split_trips(prep.link_fixes(prep.order_fixes(fixtures.logger(spark, sf_dir))), cfg)


@query
def trip_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return logger_links(spark, sf_dir).select("trace_id", "seg_no", "gap_no", "trip_no", *r6("len_m", digits=4))


@query
def trip_split_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trips found by the distance rule, the angle rule and both."""
    out = None
    for name, rules in (("gap", {"gap"}), ("turn", {"turn"}), ("both", {"gap", "turn"})):
        one = logger_links(spark, sf_dir, Cleaning(rules=frozenset(rules))).agg(F.count("*").alias("n_links"), F.count_distinct("trace_id", "trip_no").alias("n_trips")).withColumn("rules", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query
def cleaning_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prep.cleaning_report(fixtures.logger(spark, sf_dir)).withColumn("metres", F.round("metres", 1))


@query
def speed_highway(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prep.derive_speed(logger_links(spark, sf_dir), 250.0).select("trace_id", "seg_no", "interval_s", *r6("speed_kmh", digits=4))


@query
def speed_urban(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prep.derive_speed(logger_links(spark, sf_dir), 100.0).select("trace_id", "seg_no", "interval_s", *r6("speed_kmh", digits=4))


@query
def speed_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = prep.derive_speed(logger_links(spark, sf_dir), prep.zone_cap())
    return prep.speed_bins(links, [30.0, 60.0, 90.0, 130.0]).withColumn("mean_kmh", F.round("mean_kmh", 4))


@query
def trip_speeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = prep.trip_speed(prep.derive_speed(logger_links(spark, sf_dir), prep.zone_cap()), "trip_mean")
    return links.groupBy("trace_id", "trip_no").agg(F.count("*").alias("n_links"), F.round(F.max("trip_kmh"), 4).alias("trip_kmh"))


# The grid world: matching.


def world_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    fixes = fixtures.of_world(spark, sf_dir, "fixes").withColumn("ts", F.lit(None).cast("timestamp_ntz"))
    return prep.clean(fixes, cap=250.0, base_s=F.col("interval_s"))


def crossings_of(spark: SparkSession, sf_dir: str, cfg: Matching = Matching(), roads: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Roads, profiles, and crossings by the distance rule with the roads' attributes."""
    roads = fixtures.prior_roads(spark, sf_dir) if roads is None else roads
    laid = profiles.lay(roads, cfg)
    found = match.candidates(world_links(spark, sf_dir), laid, cfg).withColumn("pid", F.struct("trace_id", "seg_no"))
    return roads, laid, found.join(roads.select("road_id", "oneway", "class"), "road_id")


def matched_world(spark: SparkSession, sf_dir: str, cfg: Matching = Matching()) -> DataFrame:
    _, _, found = crossings_of(spark, sf_dir, cfg)
    return found.where(match.accepts(cfg, F.col("cos_angle"), F.col("oneway")))


@query
def profiles_laid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.lay(fixtures.prior_roads(spark, sf_dir)).select("road_id", "prof_no", *r6("px", "py", "tx", "ty", digits=4))


@query
def match_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, _, found = crossings_of(spark, sf_dir)
    return found.groupBy("road_id", "prof_no").agg(F.count("*").alias("n"), F.round(F.avg("offset_m"), 4).alias("offset_m"), F.round(F.avg("cos_angle"), 4).alias("cos_angle"))


@query
def match_filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matched_world(spark, sf_dir).select("road_id", "prof_no", "trace_id", "seg_no", *r6("offset_m", "speed_kmh", digits=4))


@query
def match_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Crossings kept by distance alone, with the angle, with all three rules."""
    _, _, found = crossings_of(spark, sf_dir)
    ok = lambda rules: F.count_if(match.accepts(Matching(rules=frozenset(rules)), F.col("cos_angle"), F.col("oneway")))
    return found.groupBy("class").agg(F.count("*").alias("n_dist"), ok({"dist", "angle"}).alias("n_angle"), ok({"dist", "angle", "dir"}).alias("n_all"))


@query
def width_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, _, found = crossings_of(spark, sf_dir)
    own = found.where(match.accepts(Matching(), F.col("cos_angle"), F.col("oneway")))
    return own.select("road_id", "trace_id", "offset_m", F.explode(F.array(F.lit(10), F.lit(20), F.lit(30))).alias("width_m")).where(F.abs("offset_m") <= F.col("width_m") / 2).groupBy(F.col("width_m").cast("long").alias("width_m")).agg(F.count("*").alias("n"), F.count_distinct("road_id", "trace_id").alias("n_traces"))


@query
def angle_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, _, found = crossings_of(spark, sf_dir)
    limits = [5, 10, 15, 20, 30, 45]
    kept = [F.count_if(match.accepts(replace(Matching(), max_deg=float(d)), F.col("cos_angle"), F.col("oneway"))).alias(f"deg_{d}") for d in limits]
    return found.groupBy("class").agg(*kept)


@query
def match_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated crossings of a profile by a trip: all, the first, the mean."""
    own = matched_world(spark, sf_dir)
    each = lambda how: match.once(own, how).agg(F.count("*").alias("n"), F.round(F.avg("offset_m"), 6).alias("mean_m")).withColumn("dedup", F.lit(how))
    return each("all").unionByName(each("first")).unionByName(each("mean"))


@query
def nearest_road(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.nearest_road(matched_world(spark, sf_dir)).groupBy("road_id").agg(F.count("*").alias("n"))


@query
def traces_per_road(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = match.traces_per_road(matched_world(spark, sf_dir))
    roads = fixtures.of_world(spark, sf_dir, "roads").select("road_id", "class")
    return roads.join(counts, "road_id", "left").select("road_id", "class", F.coalesce("n_traces", F.lit(0)).cast("long").alias("n_traces"))


@query
def neighbour_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    roads = fixtures.prior_roads(spark, sf_dir)
    return neighbours.classify(neighbours.find(roads, profiles.lay(roads)))


# Centrelines.


#: Rounds that SQL can repeat: as many for each profile.
FIXED = Clustering(tol=0.0, max_iter=25)


def own_world(spark: SparkSession, sf_dir: str, separate: bool = True, **how) -> tuple[DataFrame, DataFrame, DataFrame]:
    roads = fixtures.prior_roads(spark, sf_dir)
    laid = profiles.lay(roads)
    return roads, laid, centerline.own_crossings(roads, world_links(spark, sf_dir), laid, clustering=FIXED, separate=separate, **how)


def refined(spark: SparkSession, sf_dir: str, separate: bool = True, trimming: Trimming = Trimming()) -> tuple[DataFrame, DataFrame, DataFrame]:
    roads, laid, own = own_world(spark, sf_dir, separate)
    return roads, laid, centerline.vertices(centerline.trim(own, trimming), laid)


@query
def center_vertices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return refined(spark, sf_dir)[2].select("road_id", "prof_no", *r6("x", "y", "offset_m", "sigma_m", "stderr_m", digits=4), "n", "from_prior")


@query
def center_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = centerline.chain(refined(spark, sf_dir)[2])
    length = F.aggregate(F.sequence(F.lit(2), F.size("vertices")), F.lit(0.0), lambda s, i: s + F.sqrt(F.pow(F.element_at("vertices", i)["x"] - F.element_at("vertices", i - 1)["x"], 2) + F.pow(F.element_at("vertices", i)["y"] - F.element_at("vertices", i - 1)["y"], 2)))
    return lines.select("road_id", F.size("vertices").cast("long").alias("n_vertices"), F.round(length, 4).alias("length_m"))


@query
def displacement(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.displacement(refined(spark, sf_dir)[2]).select("n", *r6("max_m", "mean_m", "p90_m", digits=4))


@query
def sigma_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    about = fixtures.of_world(spark, sf_dir, "roads").select("road_id", "lanes", "class")
    found = refined(spark, sf_dir)[2].where(~F.col("from_prior")).join(about, "road_id")
    return found.groupBy(F.col("lanes").cast("long").alias("lanes"), "class").agg(F.count("*").alias("n_vertices"), F.round(F.avg("sigma_m"), 4).alias("sigma_m"), F.round(F.avg("stderr_m"), 4).alias("stderr_m"), F.round(F.avg("n"), 4).alias("n_crossings"))


@query
def buffer_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Result and prior map within 2, 5 and 7 m of the reference, in the layout of the published table."""
    roads, _, found = refined(spark, sf_dir)
    reference = fixtures.true_roads(spark, sf_dir)
    score = lambda lines, name: evaluate.buffer_share(lines, reference).withColumn("map", F.lit(name))
    both = score(centerline.chain(found), "result").unionByName(score(roads, "prior"))
    return both.select("map", "radius_m", "n_inside", "n_total", F.round("share", 6).alias("share"))


@query
def buffer_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return buffer_table(spark, sf_dir).groupBy("map").pivot("radius_m", [2.0, 5.0, 7.0]).agg(F.first("share")).toDF("map", "within_2", "within_5", "within_7")


def written(df: DataFrame) -> DataFrame:
    """``df`` as a table in the session's shared folder."""
    spark = df.sparkSession
    path = f"{shared(spark)}/round-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.parquet(path)


@query
def refine_twice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The share within each radius after one round and after a second on the refined map."""
    reference = fixtures.true_roads(spark, sf_dir)
    out = None
    for i, v in enumerate(centerline.refine_rounds(fixtures.prior_roads(spark, sf_dir), rounds=2, settle=written, links=written(world_links(spark, sf_dir)))):
        one = evaluate.buffer_share(centerline.chain(v), reference).select(F.lit(i + 1).alias("round"), "radius_m", "n_inside", "n_total", F.round("share", 6).alias("share"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def worse_than_prior(spark: SparkSession, sf_dir: str) -> DataFrame:
    roads, laid, found = refined(spark, sf_dir)
    return evaluate.worse_than_prior(found, laid, fixtures.true_roads(spark, sf_dir), neighbours.classify(neighbours.find(roads, laid)))


@query
def failure_causes(spark: SparkSession, sf_dir: str) -> DataFrame:
    roads, laid, found = refined(spark, sf_dir)
    return evaluate.failure_causes(found, laid, fixtures.true_roads(spark, sf_dir), neighbours.classify(neighbours.find(roads, laid)))


@query
def sigma_by_traces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Deviation and standard error of vertices by their number of crossings, and over all (bucket -1)."""
    found = refined(spark, sf_dir)[2].where(~F.col("from_prior"))
    bucket = sum(((F.col("n") > k).cast("long") for k in (4, 8, 16, 32)), F.lit(0).cast("long"))
    got = found.select("n", "sigma_m", "stderr_m", F.explode(F.array(bucket, F.lit(-1).cast("long"))).alias("bucket")).groupBy("bucket")
    return got.agg(F.count("*").alias("n_vertices"), F.round(F.avg("sigma_m"), 4).alias("sigma_m"), F.round(F.avg("stderr_m"), 4).alias("stderr_m"))


@query
def rmse_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Root mean squared distance to the true road: prior, plain mean, trimmed, with and without separation. What the profiles have is written down, crossings only of close roads:
    all others' are the same with separation and without."""
    reference, roads, links = fixtures.true_roads(spark, sf_dir), fixtures.prior_roads(spark, sf_dir), world_links(spark, sf_dir)
    laid = written(centerline.flagged(roads, profiles.lay(roads)))
    close, alone = laid.where("class_no is not null"), laid.where("class_no is null").select("road_id", "prof_no")
    mixed = centerline.own_crossings(roads, links, laid, separate=False, keep=[])
    near = written(centerline.own_crossings(roads, links, close, clustering=FIXED, keep=[]))
    means = {"mixed": written(centerline.moments(mixed)), "near": written(centerline.moments(near))}
    trims = {k: written(centerline.moments(centerline.trim(df, known=means[k]))) for k, df in (("mixed", mixed), ("near", near))}
    own = lambda found: found["near"].unionByName(found["mixed"].join(alone, ["road_id", "prof_no"], "left_semi"))
    prior = laid.select("road_id", "prof_no", F.col("px").alias("x"), F.col("py").alias("y"))
    ways = {"prior": prior} | {k: centerline.placed(found, laid) for k, found in (("mean", own(means)), ("trimmed", own(trims)), ("unseparated", trims["mixed"]))}
    out = None
    for name, v in ways.items():
        one = evaluate.rmse(v, reference).select(F.lit(name).alias("method"), F.round("rmse_m", 4).alias("rmse_m"))
        out = one if out is None else out.unionByName(one)
    return out


# Junctions.


def world_paths(spark: SparkSession, sf_dir: str, link_across: str = "turn") -> tuple[DataFrame, DataFrame]:
    roads, _, found = crossings_of(spark, sf_dir)
    own = found.where(match.accepts(Matching(), F.col("cos_angle"), F.col("oneway")))
    # roads that no junction ends on take part in no turn
    inner = own.join(roads.where("from_node is not null and to_node is not null").select("road_id"), "road_id")
    return turns.paths(inner, link_across), turns.classify(turns.exits(roads))


@query
def junction_exits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return turns.classify(turns.exits(fixtures.prior_roads(spark, sf_dir))).select("node_id", "in_road", "out_road", "movement")


@query
def turn_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return turns.counts(*world_paths(spark, sf_dir)).select("node_id", "in_road", "n_straight", "n_left", "n_right")


@query
def turn_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return turns.verdicts(turns.counts(*world_paths(spark, sf_dir))).select("node_id", "in_road", "verdicts", "trivial")


@query
def turn_recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdicts against the turns that the world plants."""
    found = turns.verdicts(turns.counts(*world_paths(spark, sf_dir)))
    used = fixtures.of_world(spark, sf_dir, "allowed").select("in_road", "in_rev", "out_road", F.lit(True).alias("used"))
    every = fixtures.of_world(spark, sf_dir, "true_exits").join(used, ["in_road", "in_rev", "out_road"], "left").withColumn("used", F.coalesce("used", F.lit(False)))
    can, may = (lambda m: F.bool_or((F.col("movement") == m) & F.col("used"))), (lambda m: F.bool_or((F.col("movement") == m) & ~F.col("used")))
    bans = F.concat_ws(",", F.when(may("straight") & can("left") & can("right"), "BAN_STRAIGHT"), F.when(may("left"), "BAN_LEFT"), F.when(may("right"), "BAN_RIGHT"))
    expected = every.groupBy("node_id", "in_road").agg(F.when(F.count_if("used") == 1, F.concat(F.lit("ONLY_"), F.upper(F.max(F.when(F.col("used"), F.col("movement")))))).otherwise(bans).alias("expected"))
    return found.join(expected, ["node_id", "in_road"]).agg(F.count("*").alias("n_approaches"), F.count_if(F.col("verdicts") == F.col("expected")).alias("n_right"), F.count_if(F.col("verdicts") != "").alias("n_verdicts"))


@query
def turn_counts_as_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with trips as the angle rule cut them: sparse loggers lose their turns."""
    found = turns.counts(*world_paths(spark, sf_dir, "none"))
    return found.agg(F.sum("n_straight").alias("n_straight"), F.sum("n_left").alias("n_left"), F.sum("n_right").alias("n_right"))


@query
def oneway_inferred(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, _, found = crossings_of(spark, sf_dir)
    return turns.oneway(found.where(match.accepts(Matching(rules=frozenset({"dist", "angle"})), F.col("cos_angle"), F.col("oneway"))))


@query
def lanes_world(spark: SparkSession, sf_dir: str) -> DataFrame:
    about = fixtures.of_world(spark, sf_dir, "roads").select("road_id", F.col("lanes").cast("long").alias("lanes_true"))
    est = lanes.estimate(own_world(spark, sf_dir, settle=written, keep=["trace_id"])[2], ["road_id"], traces=F.count_distinct("trace_id"))
    return about.join(est, "road_id").select("road_id", "lanes_true", "n", *r6("sigma_m", digits=4), "lanes", "n_traces", "reliable")


# Direct crossings: trimming, lanes, clustering, increments.


def trimmed(method: str, digits: int = 6) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = fixtures.crossings(spark, sf_dir).drop("offset_m").withColumnRenamed("offset_out_m", "offset_m").select("road_id", "prof_no", "nid", "offset_m")
        return centerline.moments(centerline.trim(d, Trimming(method))).select("road_id", "prof_no", "n", *r6("offset_m", "sigma_m", "stderr_m", digits=digits))

    return run


QUERIES |= {f"trim_{m}": trimmed(m) for m in ("normal", "mad", "quantile", "iterated", "none")}


@query
def lane_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    est = lanes.estimate(fixtures.crossings(spark, sf_dir), ["road_id", "lanes_true"], traces=F.count_distinct("trip_id"))
    return est.select("road_id", "lanes_true", "n", *r6("mean_m", "sigma_m", "width_m"), "lanes", "n_traces", "reliable")


def yearly(spark: SparkSession, sf_dir: str, cfg: Lanes = Lanes()) -> DataFrame:
    return lanes.estimate(fixtures.crossings(spark, sf_dir), ["road_id", "prof_no", "batch_year", "lanes_true"], cfg, pool="raw").where("sigma_m is not null")


@query
def lane_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.lane_accuracy(yearly(spark, sf_dir)).withColumn("share", F.round("share", 6))


@query
def lane_rounding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for how in ("round", "floor", "ceil"):
        one = yearly(spark, sf_dir, Lanes(rounding=how)).agg(F.count_if(F.col("lanes") == F.col("lanes_true")).alias("n_right"), F.count("*").alias("n")).withColumn("rounding", F.lit(how))
        out = one if out is None else out.unionByName(one)
    return out


@query
def lane_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lanes.error_by_traces(yearly(spark, sf_dir)).withColumn("mean_error", F.round("mean_error", 6))


@query
def lane_pooling(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = fixtures.crossings(spark, sf_dir)
    out = None
    for pool in ("residual", "raw", "mean_sigma"):
        one = lanes.gaussian(d, ["road_id"], pool).select("road_id", F.lit(pool).alias("pool"), *r6("sigma_m"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def lane_sigma_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roads right with the raw, the trimmed and the corrected deviation: trimming narrows roads."""
    d = fixtures.crossings(spark, sf_dir)
    cut = centerline.trim(d.select("road_id", "prof_no", "lanes_true", "trip_id", "offset_m"))
    out = None
    for name, rows, source in (("raw", d, "raw"), ("trimmed", cut, "raw"), ("corrected", cut, "corrected")):
        one = lanes.estimate(rows, ["road_id", "lanes_true"], sigma_source=source).agg(F.count_if(F.col("lanes") == F.col("lanes_true")).alias("n_right"), F.count("*").alias("n"), F.round(F.avg("sigma_m"), 6).alias("sigma_m")).withColumn("source", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query
def lane_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lanes.histogram(fixtures.crossings(spark, sf_dir))


@query
def lane_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = fixtures.crossings(spark, sf_dir)
    return lanes.mixture(d).join(d.select("road_id", "lanes_true").distinct(), "road_id").select("road_id", "lanes", "lanes_true")


def close(spark: SparkSession, sf_dir: str, speed: str = "speed_kmh") -> DataFrame:
    """Crossings of close roads: the road's own lie near the profile's end."""
    return fixtures.crossings(spark, sf_dir).select("road_id", "prof_no", F.col("nid").alias("pid"), "own", F.col("offset2_m").alias("offset_m"), F.col(speed).alias("speed_kmh"))


@query
def fcm_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fcm.fit_profiles(close(spark, sf_dir)).select("road_id", "prof_no", "pid", *r6("u_end"))


@query
def fcm_expression(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same fit as a fold of Spark's own functions."""
    got = fcm.fit_by_expression(close(spark, sf_dir))
    return got.groupBy("road_id", "prof_no").agg(F.count("*").alias("n"), F.round(F.sum("u_end"), 4).alias("weight_end"))


@query
def fcm_selected(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = fcm.keep_own(fcm.select_cluster(fcm.fit_profiles(close(spark, sf_dir)).withColumn("class_no", F.lit(1))))
    return own.groupBy("road_id", "prof_no").agg(F.count("*").alias("n"), F.round(F.avg("offset_m"), 6).alias("offset_m"), F.round(F.avg("speed_kmh"), 6).alias("speed_kmh"))


def scored(df: DataFrame, kept: Column) -> DataFrame:
    return evaluate.separation(df, kept).select("n_kept", "n_own", "n_good", *r6("precision", "recall"))


@query
def fcm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(fcm.fit_profiles(close(spark, sf_dir)), F.col("u_end") > 0.5)


@query
def membership_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    cuts = F.explode(F.array(*(F.lit(c) for c in (0.5, 0.6, 0.7, 0.8, 0.9)))).alias("cut")
    got = fcm.fit_profiles(close(spark, sf_dir)).select("own", F.round("u_end", 6).alias("u_end"), cuts)
    return evaluate.separation(got, F.col("u_end") > F.col("cut"), by=["cut"]).select("cut", "n_kept", "n_own", "n_good", *r6("precision", "recall"))


@query
def fcm_velocity_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, speed, features in (("location", "speed_kmh", "offset"), ("speeds differ", "speed_kmh", "offset+speed"), ("speeds equal", "speed_same_kmh", "offset+speed")):
        one = scored(fcm.fit_profiles(close(spark, sf_dir, speed), features=features), F.round("u_end", 6) > 0.5).withColumn("features", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query
def fcm_init_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the rounds begin: the ends of the profile, crossings that a seed picks, or random coefficients."""
    out = None
    for name, how, seed in (("ends", "ends", 0), ("random 1", "random", 1), ("random 2", "random", 2), ("coefficients 1", "coefficients", 1)):
        for rounds in (1, 3, 25):
            one = scored(fcm.fit_profiles(close(spark, sf_dir), init=how, seed=seed, rounds=rounds), F.round("u_end", 6) > 0.5).withColumns({"init": F.lit(name), "rounds": F.lit(rounds)})
            out = one if out is None else out.unionByName(one)
    return out


@query
def kmeans_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(fcm.fit_profiles(close(spark, sf_dir), hard=True), F.col("u_end") > 0.5)


@query
def fcm_binned(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = fcm.fit_binned(close(spark, sf_dir), bin_m=0.25)
    return got.groupBy("road_id", "prof_no").agg(F.sum("n").alias("n"), F.round(F.sum(F.col("n") * F.col("u_end")), 4).alias("weight_end"), F.round(F.max("c_start"), 4).alias("c_start"), F.round(F.max("c_end"), 4).alias("c_end"))


@query
def fcm_tolerance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The NumPy form with a real tolerance and three clusters."""
    return fcm.fit_groups(close(spark, sf_dir), c=3).groupBy("road_id", "prof_no").agg(F.count("*").alias("n"), F.max("rounds").alias("rounds"))


@query
def fcm_fuzzifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fuzzifiers other than two."""
    fit = lambda m: fcm.fit_profiles(close(spark, sf_dir), m=m).groupBy("road_id", "prof_no").agg(F.count("*").alias("n"), F.round(F.sum("u_end"), 3).alias("weight_end")).withColumn("m", F.lit(m))
    return fit(1.5).unionByName(fit(3.0))


@query
def fcm_stopped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each profile's rounds end when no coefficient changes by a thousandth."""
    got = fcm.fit_profiles(close(spark, sf_dir), tol=1e-3, rounds=100).groupBy("road_id", "prof_no")
    return got.agg(F.count("*").alias("n"), *(F.round(f("u_end" if n == "weight_end" else n), 4).alias(n) for n, f in (("weight_end", F.sum), ("c_start", F.max), ("c_end", F.max))))


@query
def fcm_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Global clustering of vectors: purity of fuzzy c-means and of k-means against the labels."""
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    first = v.groupBy("label").agg(F.min_by("embedding", "vec_id").alias("e")).orderBy("label").collect()
    start = np.array([r.e for r in first])
    out = None
    for name, m, hard in (("fuzzy 1.1", 1.1, False), ("k-means", 1.1, True)):
        centres, rounds = fcm.fit_global(v, start, m=m, hard=hard, max_iter=30)
        each = fcm.assign_global(v, centres, "vec_id", m=m).join(v.select("vec_id", "label"), "vec_id").groupBy("cluster", "label").agg(F.count("*").alias("n"))
        one = each.groupBy("cluster").agg(F.max("n").alias("top"), F.sum("n").alias("n")).agg(F.round(F.sum("top") / F.sum("n"), 6).alias("purity"), F.sum("n").alias("n")).withColumns({"method": F.lit(name), "rounds": F.lit(rounds)})
        out = one if out is None else out.unionByName(one)
    return out


def by_year(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = fixtures.crossings(spark, sf_dir)
    state = None
    for year in range(1995, 2002):
        batch = incremental.to_state(d.where(F.col("batch_year") == year))
        state = batch if state is None else incremental.merge(state, batch)
    return state


@query
def incremental_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_year(spark, sf_dir).select("road_id", "prof_no", "n", *r6("s_o", "ss_o", "s_v", "ss_v", digits=4), F.size("bins").cast("long").alias("n_bins"))


@query
def incremental_vertices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return incremental.to_vertices(by_year(spark, sf_dir)).select("road_id", "prof_no", "n", *r6("offset_m", "sigma_m"))


@query
def incremental_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Close roads over batches: merged cells are clustered together, which is what clustering everything gives."""
    d = close(spark, sf_dir).withColumn("half", F.col("pid") % 2)
    merged = incremental.merge_cells(incremental.to_cells(d.where("half = 0")), incremental.to_cells(d.where("half <> 0")))
    got = fcm.fit_cells(merged, bin_m=incremental.BIN_M)
    return got.groupBy("road_id", "prof_no").agg(F.sum("n").alias("n"), F.round(F.sum(F.col("n") * F.col("u_end")), 4).alias("weight_end"), F.round(F.max("c_start"), 4).alias("c_start"), F.round(F.max("c_end"), 4).alias("c_end"))


@query
def incremental_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The map after each of three batches of trips, from a state on disk that each batch is merged into: shares within the radii, crossings, deviation."""
    roads, laid, found = crossings_of(spark, sf_dir)
    laid = incremental.tile_of(laid, 1000.0)
    own = written(found.where(match.accepts(Matching(), F.col("cos_angle"), F.col("oneway"))).select("road_id", "prof_no", "trace_id", "offset_m", "speed_kmh").join(laid.select("road_id", "prof_no", "tile"), ["road_id", "prof_no"]))
    classes, reference = written(neighbours.classify(neighbours.find(roads, laid.drop("tile")))), fixtures.true_roads(spark, sf_dir)
    path, out = f"{shared(spark)}/map-{uuid.uuid4().hex}", None
    for number in (1, 2, 3):
        incremental.merge_into(path, incremental.to_cells(own.where(F.col("trace_id") % 3 == number - 1), keys=["tile", *incremental.KEYS]), number)
        vertices = written(incremental.refined(incremental.state_at(spark, path), laid, classes, FIXED))
        score = evaluate.buffer_share(centerline.chain(vertices), reference)
        about = vertices.agg(F.sum("n").alias("n_crossings"), F.round(F.avg("sigma_m"), 3).alias("sigma_m"))
        one = score.join(F.broadcast(about)).select(F.lit(number).alias("batch"), "radius_m", "n_inside", "n_total", F.round("share", 6).alias("share"), "n_crossings", "sigma_m")
        out = one if out is None else out.unionByName(one)
    return out

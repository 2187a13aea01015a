"""Cleaning, profiles and matching: brute force, invariants and edges."""

import math

import duckdb
import pytest
from conftest import DATA, rows
from pyspark.sql import functions as F
from roadmend.config import Cleaning, Matching
from roadmend.functions import geo
from roadmend.operators import centerline, match, neighbours, prep, profiles, turns
from roadmend.plans import workloads
from roadmend.sources import fixtures

SF = f"{DATA}/sf0.001"


def links(spark, *rows):
    return spark.createDataFrame([(i, 0, 0, i, 50.0, *map(float, r)) for i, r in enumerate(rows)], "trace_id long, gap_no long, trip_no long, seg_no long, speed_kmh double, ax double, ay double, bx double, by double")


def road(spark, *points, oneway=False, road_id=1):
    return spark.createDataFrame([(road_id, [{"x": float(x), "y": float(y)} for x, y in points], oneway)], "road_id long, vertices array<struct<x double, y double>>, oneway boolean")


def test_profiles_along_a_bent_road(spark):
    got = profiles.lay(road(spark, (0, 0), (50, 0), (50, 50)), Matching(spacing_m=20)).orderBy("prof_no").collect()
    assert [(round(r.px), round(r.py)) for r in got] == [(0, 0), (20, 0), (40, 0), (50, 10), (50, 30), (50, 50)]
    assert [(r.tx, r.ty) for r in got][:4] == [(1, 0), (1, 0), (1, 0), (0, 1)]
    each = profiles.lay(road(spark, (0, 0), (50, 0), (50, 50)), Matching(spacing_m=20), phase="segment").orderBy("prof_no").collect()
    assert [(round(r.px), round(r.py)) for r in each] == [(0, 0), (20, 0), (40, 0), (50, 0), (50, 20), (50, 40)]
    more = profiles.lay(road(spark, (0, 0), (50, 0), (50, 50)), Matching(spacing_m=20), include_vertices=True)
    assert (50.0, 0.0) in {(r.px, r.py) for r in more.collect()}


def test_a_road_without_length_has_no_profiles(spark):
    assert profiles.lay(road(spark, (5, 5), (5, 5))).count() == 0


def test_crossing_sides_and_ends(spark):
    laid = profiles.lay(road(spark, (0, 0), (40, 0)), Matching(spacing_m=20, width_m=30))
    # left of the road is a negative offset; a fix exactly on the line counts once; beyond the half width not at all
    found = match.candidates(links(spark, (10, 5, 30, 5), (10, -5, 20, -5), (20, -5, 30, -5), (10, 16, 30, 16), (30, 0, 10, 0)), laid)
    got = {(r.trace_id, r.prof_no): (r.offset_m, r.cos_angle) for r in found.collect()}
    assert got[(0, 1)] == (-5.0, 1.0)
    assert ((1, 1) in got) + ((2, 1) in got) == 1
    assert not any(k[0] == 3 for k in got)
    assert got[(4, 1)][1] == -1.0


@pytest.mark.parametrize("deg,kept", [(19.9, True), (20.0, True), (20.1, False)])
def test_angle_limit(spark, deg, kept):
    laid = profiles.lay(road(spark, (0, 0), (40, 0)), Matching(spacing_m=20))
    t = math.tan(math.radians(deg))
    found = match.match_traces(links(spark, (10, -10 * t, 30, 10 * t)), road(spark, (0, 0), (40, 0)), laid)
    assert (found.where("prof_no = 1").count() == 1) is kept


def test_directed_roads_take_their_direction_only(spark):
    for oneway, n in ((False, 2), (True, 1)):
        r = road(spark, (0, 0), (40, 0), oneway=oneway)
        found = match.match_traces(links(spark, (10, 1, 30, 1), (30, 1, 10, 1)), r, profiles.lay(r))
        assert found.where("prof_no = 1").count() == n


def some_links(spark):
    return workloads.world_links(spark, SF).where("trace_id % 7 = 0")


def test_grid_join_equals_all_pairs(spark):
    laid = profiles.lay(fixtures.prior_roads(spark, SF))
    own = some_links(spark)
    key = lambda df: sorted((r.road_id, r.prof_no, r.trace_id, r.seg_no, round(r.offset_m, 6)) for r in df.collect())
    want = key(match.candidates_bruteforce(own, laid))
    assert want and key(match.candidates(own, laid)) == want
    assert key(match.candidates(own, laid, Matching(cell_m=23.0))) == want


def test_narrow_profiles_only_lose_crossings(spark):
    roads, own = fixtures.prior_roads(spark, SF), some_links(spark)
    at = lambda w: {(r.road_id, r.prof_no, r.trace_id, r.seg_no) for r in match.candidates(own, profiles.lay(roads, Matching(width_m=w)), Matching(width_m=w)).collect()}
    assert at(10.0) < at(20.0) < at(30.0)


def test_reversing_a_road_flips_offsets_and_keeps_the_line(spark):
    own = links(spark, (10, 3, 30, 4), (9, -2, 33, -2))
    a, b = road(spark, (0, 0), (40, 0)), road(spark, (40, 0), (0, 0))
    found = {}
    for name, r in (("a", a), ("b", b)):
        laid = profiles.lay(r)
        v = centerline.vertices(match.match_traces(own, r, laid), laid).where("prof_no = 1").first()
        found[name] = (round(v.x, 9), round(v.y, 9), round(v.offset_m, 9))
    assert found["a"][:2] == found["b"][:2] and found["a"][2] == -found["b"][2]


def test_speed_closed_form_equals_trying(spark):
    df = spark.createDataFrame([(float(m),) for m in [0.5, 27.7777, 69.4, 69.444444, 69.45, 138.888888, 138.9, 300, 560, 1000]], "len_m double")
    for cap in (100.0, 250.0):
        a = prep.derive_speed(df, cap).orderBy("len_m").collect()
        b = prep.derive_speed_iterative(df, cap).orderBy("len_m").collect()
        assert [(r.interval_s, r.speed_kmh) for r in a] == [(r.interval_s, r.speed_kmh) for r in b]
        assert all(r.speed_kmh <= cap for r in a)


def test_cuts(spark):
    def run(points, cfg=Cleaning()):
        df = spark.createDataFrame([(1, i, None, float(x), float(y)) for i, (x, y) in enumerate(points)], "trace_id long, seq long, ts timestamp_ntz, x double, y double")
        return [(r.trip_no, r.gap_no, r.seg_no) for r in prep.split_trips(prep.link_fixes(prep.order_fixes(df)), cfg).orderBy("seg_no").collect()]

    assert run([(0, 0), (300, 0), (600, 0)]) == [(0, 0, 1), (0, 0, 2)]
    assert run([(0, 0), (10, 0), (310.5, 0), (320, 0)]) == [(0, 0, 1), (1, 1, 3)]
    assert run([(0, 0), (10, 0), (10, 10), (10, 20)]) == [(0, 0, 1), (1, 0, 2), (1, 0, 3)]
    assert run([(0, 0), (10, 0), (10, 0), (20, 0)]) == [(0, 0, 1), (0, 0, 2)]
    assert run([(0, 0)]) == []
    assert run([(0, 0), (10, 0), (10, 10)], Cleaning(rules=frozenset({"gap"}))) == [(0, 0, 1), (0, 0, 2)]


def test_heading_wraps(spark):
    got = spark.range(1).select(geo.wrapped(F.lit(358.0)).alias("a"), geo.wrapped(F.lit(-358.0)).alias("b"), geo.wrapped(F.lit(180.0)).alias("c")).first()
    assert (round(got.a, 9), round(got.b, 9), got.c) == (-2, 2, -180)


def test_missing_stamps_keep_their_place(spark):
    df = spark.sql("SELECT * FROM VALUES (1L, 0L, timestamp_ntz'2024-01-01 00:00:00'), (1L, 1L, null), (1L, 2L, timestamp_ntz'2024-01-01 00:00:02'), (1L, 3L, timestamp_ntz'2024-01-01 00:00:01') AS t(trace_id, seq, ts)")
    assert [r.seq for r in prep.order_fixes(df).orderBy("ord").collect()] == [0, 1, 3, 2]


def test_planted_neighbours_and_junctions(spark):
    roads = fixtures.prior_roads(spark, SF)
    got = {r.road_id: r.class_no for r in neighbours.classify(neighbours.find(roads, profiles.lay(roads))).collect()}
    assert {k: got[k] for k in (101, 106, 111, 116, 121)} == {101: 3, 106: 1, 111: 4, 116: 2, 121: 3}
    assert turns.classify(turns.exits(roads)).count() == 94
    r = workloads.turn_recovery(spark, SF).first()
    assert r.n_right == r.n_approaches == 56
    truth = {r.road_id: r.oneway for r in roads.collect()}
    assert all(r.oneway == truth[r.road_id] for r in workloads.oneway_inferred(spark, SF).collect())


def test_matcher_plan_has_no_nested_loops(spark):
    roads = fixtures.prior_roads(spark, SF)
    plan = match.match_traces(workloads.world_links(spark, SF), roads, profiles.lay(roads))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_trimming_shares_one_exchange(spark):
    plan = centerline.moments(centerline.trim(fixtures.crossings(spark, SF).select("road_id", "prof_no", "offset_m")))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1


def test_filters_and_columns_reach_the_scan(spark):
    from roadmend.plans import relational

    plan = relational.scan_parquet(spark, SF)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual(l_shipdate" in plan and "l_extendedprice" not in plan.split("ReadSchema")[1]


def test_dropped_short_trips_and_repeats(spark):
    df = spark.createDataFrame([(1, 0, 1), (1, 0, 2), (1, 1, 3)], "trace_id long, trip_no long, seg_no long")
    assert prep.drop_short(df, 2).count() == 2
    x = spark.createDataFrame([(1, 1, 7, 0, 1, 2.0, 50.0, 1.0), (1, 1, 7, 0, 2, 4.0, 60.0, 1.0)], "road_id long, prof_no long, trace_id long, trip_no long, seg_no long, offset_m double, speed_kmh double, cos_angle double")
    assert match.once(x, "first").first().offset_m == 2.0 and match.once(x, "mean").first().offset_m == 3.0


def test_join_hashes_few_rows_at_a_time(spark, monkeypatch):
    from roadmend.plans import relational

    whole = rows(relational.join_trip_lines(spark, SF).toPandas())
    monkeypatch.setattr(relational, "HASHED_ROWS", 100)
    got = relational.join_trip_lines(spark, SF)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "strategy=broadcast" not in plan and "strategy=shuffle_hash" in plan and plan.count("RepartitionByExpression") == 2
    assert rows(got.toPandas()) == whole


def test_fixes_are_made_beside_their_order(spark):
    links = workloads.world_links(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert links.count("Exchange hashpartitioning") == 1 and "SortMergeJoin" not in links


def test_only_close_roads_are_shuffled(spark):
    """The others' crossings are the same rows as without separation, and pass without an exchange by profile."""
    from roadmend.plans.workloads import FIXED, written

    roads = fixtures.prior_roads(spark, SF)
    laid, found = written(centerline.flagged(roads, profiles.lay(roads))), workloads.world_links(spark, SF)
    alone = centerline.own_crossings(roads, found, laid.where("class_no is null"), clustering=FIXED, keep=["trace_id"]).where("u_own = 1")
    assert alone._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning(road_id") <= 1
    own = centerline.own_crossings(roads, found, laid, clustering=FIXED, keep=["trace_id"], settle=written)
    mixed = centerline.own_crossings(roads, found, laid, separate=False, keep=["trace_id"])
    n = lambda df, what: {(r.road_id, r.prof_no): r["count"] for r in df.join(laid.where(what).select("road_id", "prof_no"), ["road_id", "prof_no"], "left_semi").groupBy("road_id", "prof_no").count().collect()}
    assert n(own, "class_no is null") == n(mixed, "class_no is null")
    assert 0 < sum(n(own, "class_no is not null").values()) < sum(n(mixed, "class_no is not null").values())


def test_trimming_by_written_moments_shuffles_no_crossing(spark):
    from roadmend.plans.workloads import written

    d = fixtures.crossings(spark, SF).select("road_id", "prof_no", "nid", "offset_m")
    kept = centerline.trim(d, known=written(centerline.moments(d)))
    assert "Exchange hashpartitioning" not in kept._jdf.queryExecution().executedPlan().toString()
    assert {r.nid for r in kept.collect()} == {r.nid for r in centerline.trim(d).collect()}


def test_top_order_does_not_hang_on_the_shuffle(spark, duck):
    """A sorter that spills every 16 rows merges rows of equal keys in any order, as blocks fetched from several executors come in any order."""
    from roadmend.plans import relational

    want = rows(duck.execute(relational.SQL["lateral_top_order"]).df())
    conf, key = spark._jvm.org.apache.spark.SparkEnv.get().conf(), "spark.shuffle.spill.numElementsForceSpillThreshold"
    conf.set(key, "16")
    try:
        got = relational.lateral_top_order(spark, SF)
        assert rows(got.toPandas()) == want
    finally:
        conf.remove(key)
    window = next(x for x in got._jdf.queryExecution().optimizedPlan().toString().splitlines() if "row_number() windowspec" in x)
    assert "o_totalprice" in window and "o_orderkey" in window


def test_top_order_puts_a_missing_key_last(spark, tmp_path):
    from roadmend.plans import relational

    spark.createDataFrame([(1,)], "c_custkey long").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(None, 1, 2.0), (7, 1, 2.0), (3, 1, None)], "o_orderkey long, o_custkey long, o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    with duckdb.connect() as c:
        for t in ("customer", "orders"):
            c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
        want = rows(c.execute(relational.SQL["lateral_top_order"]).df())
    assert rows(relational.lateral_top_order(spark, str(tmp_path)).toPandas()) == want == [(1.0, 7.0)]

"""Clustering, centrelines, lanes, scores and increments: invariants, edges, planted truth."""

from dataclasses import replace

import numpy as np
import pytest
from conftest import DATA
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from roadmend.config import Clustering, Lanes, Trimming
from roadmend.operators import centerline, evaluate, fcm, incremental, lanes
from roadmend.plans import workloads
from roadmend.sources import fixtures

SF = f"{DATA}/sf0.001"


@settings(max_examples=60, deadline=None, derandomize=True)
@given(st.lists(st.floats(-15, 15), min_size=2, max_size=40), st.sampled_from([1.5, 2.0, 3.0]), st.integers(2, 3))
def test_memberships_sum_to_one_and_the_objective_falls(values, m, c):
    x = np.array(sorted(values))[:, None]
    start = x[np.linspace(0, len(x) - 1, c).round().astype(int)]
    _, u, trail = fcm.fit(x, start, Clustering(m=m, max_iter=20))
    assert np.allclose(u.sum(axis=1), 1)
    assert all(b <= a * (1 + 1e-9) + 1e-9 for a, b in zip(trail, trail[1:], strict=False))


def test_a_point_on_a_centre_belongs_to_it():
    u = fcm.memberships(np.array([[0.0], [1.0], [5.0]]), np.array([[0.0], [5.0], [5.0]]))
    assert u[0].tolist() == [1, 0, 0] and u[2].tolist() == [0, 0.5, 0.5]


def crossings(spark, rows):
    return spark.createDataFrame([(1, 1, i, float(o), float(v)) for i, (o, v) in enumerate(rows)], "road_id long, prof_no long, pid long, offset_m double, speed_kmh double")


def test_two_groups_are_told_apart(spark):
    df = crossings(spark, [(-5, 40), (-4.5, 42), (-5.5, 38), (4, 90), (5, 88), (4.5, 92)])
    got = {r.pid: r.u_end for r in fcm.fit_profiles(df).collect()}
    assert all(got[i] < 0.1 for i in (0, 1, 2)) and all(got[i] > 0.9 for i in (3, 4, 5))


@pytest.mark.parametrize("rows", [[(1, 50)], [(2, 50), (2, 50), (2, 50)], [(1, 50), (3, 50)]])
def test_degenerate_profiles(spark, rows):
    got = fcm.fit_profiles(crossings(spark, rows)).collect()
    assert len(got) == len(rows) and all(abs(r.u_start + r.u_end - 1) < 1e-12 for r in got)


def test_empty_table(spark):
    assert fcm.fit_profiles(crossings(spark, []) if False else crossings(spark, [(1, 1)]).where("false")).count() == 0


def test_three_forms_agree(spark):
    df = workloads.close(spark, SF)
    a = {(r.road_id, r.prof_no, r.pid): r.u_end for r in fcm.fit_profiles(df).collect()}
    b = {(r.road_id, r.prof_no, r.pid): r.u_end for r in fcm.fit_by_expression(df).collect()}
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-9
    c = {(r.road_id, r.prof_no, r.pid): r.u_2 for r in fcm.fit_groups(df, cfg=Clustering(tol=0.0, max_iter=25)).collect()}
    assert np.mean([abs(a[k] - c[k]) for k in a]) < 1e-6
    whole = fcm.fit_binned(df, bin_m=0.01, bin_kmh=0.1).groupBy("road_id", "prof_no").agg(F.sum(F.col("n") * F.col("u_end")).alias("w")).collect()
    fine = df.sparkSession.createDataFrame([(k[0], k[1], v) for k, v in a.items()], "road_id long, prof_no long, u double").groupBy("road_id", "prof_no").agg(F.sum("u").alias("w"))
    want = {(r.road_id, r.prof_no): r.w for r in fine.collect()}
    assert max(abs(r.w - want[r.road_id, r.prof_no]) / want[r.road_id, r.prof_no] for r in whole) < 0.02


def test_profiles_without_class_pass(spark):
    df = crossings(spark, [(-5, 40), (5, 90)])
    none = spark.createDataFrame([(9, 1)], "road_id long, class_no long")
    assert [r.u_own for r in fcm.separate(df, none).collect()] == [1.0, 1.0]
    own = fcm.separate(df, spark.createDataFrame([(1, 1)], "road_id long, class_no long")).collect()
    assert [r.offset_m for r in own] == [5.0]
    own = fcm.separate(df, spark.createDataFrame([(1, 4)], "road_id long, class_no long")).collect()
    assert [r.offset_m for r in own] == [-5.0]


def test_histograms_separate_like_rows(spark):
    d = workloads.close(spark, SF)
    classes = d.select("road_id").distinct().withColumn("class_no", F.lit(1))
    ids = lambda df: {(r.road_id, r.prof_no, r.pid) for r in df.collect()}
    exact, binned = ids(fcm.separate(d, classes)), ids(fcm.separate(d, classes, bin_m=0.1))
    assert len(exact ^ binned) < 0.02 * len(exact)


def test_guard_and_vote(spark):
    df = fcm.select_cluster(fcm.fit_profiles(crossings(spark, [(0, 50), (0.1, 50)])).withColumn("class_no", F.lit(1)))
    assert [r.u_own for r in fcm.separable(df, min_sep_m=1.0).collect()] == [1.0, 1.0]
    assert len({r.u_own for r in fcm.trip_vote(df.withColumn("trace_id", F.lit(1)), ["trace_id"]).collect()}) == 1


def test_stricter_cuts_trade_recall_for_precision(spark):
    got = workloads.membership_sweep(spark, SF).orderBy("cut").collect()
    assert all(a.precision <= b.precision and a.recall >= b.recall for a, b in zip(got, got[1:], strict=False))


def test_speed_helps_where_speeds_differ(spark):
    got = {r.features: r.recall for r in workloads.fcm_velocity_ablation(spark, SF).collect()}
    assert got["speeds differ"] > got["location"] > got["speeds equal"]


@pytest.mark.parametrize("method", ["normal", "iterated", "mad", "quantile", "none"])
def test_trimming_edges(spark, method):
    one = crossings(spark, [(3, 50)])
    assert centerline.trim(one, Trimming(method)).count() == 1
    same = crossings(spark, [(3, 50)] * 5)
    assert centerline.trim(same, Trimming(method)).count() == 5
    far = crossings(spark, [(x / 10, 50) for x in range(40)] + [(14, 50)])
    assert centerline.trim(far, Trimming(method)).where("offset_m = 14").count() == (method == "none")


def test_vertices_fall_back_on_the_prior(spark):
    laid = spark.createDataFrame([(1, 0, 0.0, 0.0, 1.0, 0.0), (1, 1, 20.0, 0.0, 1.0, 0.0)], "road_id long, prof_no long, px double, py double, tx double, ty double")
    got = centerline.vertices(crossings(spark, [(2, 50), (4, 50)]), laid).orderBy("prof_no").collect()
    assert (got[0].x, got[0].y, got[0].from_prior) == (0.0, 0.0, True) and (got[1].x, got[1].y, got[1].n) == (20.0, -3.0, 2)
    assert centerline.vertices(crossings(spark, [(2, 50)]), laid, "drop").count() == 1


@pytest.mark.parametrize("width,lanes_", [(5.4, 1), (5.5, 2), (7.0, 2), (8.74, 2), (8.76, 3), (14.0, 4)])
def test_lane_counts(spark, width, lanes_):
    assert spark.range(1).select(lanes.count(F.lit(width)).alias("n")).first().n == lanes_


def test_reliability_needs_more_than_sixteen(spark):
    got = spark.createDataFrame([(16,), (17,)], "n long").select(lanes.reliable(F.col("n"), Lanes()).alias("r")).collect()
    assert [r.r for r in got] == [False, True]


def line(spark, points, road_id=1):
    return spark.createDataFrame([(road_id, [{"x": float(x), "y": float(y)} for x, y in points])], "road_id long, vertices array<struct<x double, y double>>")


def test_buffer_is_exact_at_the_edge(spark):
    ref = line(spark, [(0, 0), (50, 0), (100, 0)])
    share = lambda pts: {r.radius_m: r.share for r in evaluate.buffer_share(line(spark, pts), ref).collect()}
    assert share([(10, 2), (90, 2)]) == {2.0: 1.0, 5.0: 1.0, 7.0: 1.0}
    assert share([(10, 2.01), (90, 2.01)])[2.0] == 0.0
    assert share([(10, 1), (90, 6)]) == {2.0: 0.0, 5.0: 0.0, 7.0: 1.0}
    assert share([(-6, 0), (50, 0)])[7.0] == 1.0 and share([(-6, 0), (50, 0)])[5.0] == 0.0
    assert share([(0, 500), (10, 500)]) == {2.0: 0.0, 5.0: 0.0, 7.0: 0.0}


def test_buffer_agrees_with_sampling_and_grows(spark):
    roads, truth = fixtures.prior_roads(spark, SF), fixtures.true_roads(spark, SF)
    exact = {r.radius_m: r.n_inside for r in evaluate.buffer_share(roads, truth).collect()}
    sampled = {r.radius_m: r.n_inside for r in evaluate.buffer_share_sampled(roads, truth).collect()}
    tiles = {r.radius_m: r.n_inside for r in evaluate.buffer_share_by_tile(roads, truth).collect()}
    assert all(abs(exact[k] - tiles[k]) <= 2 for k in exact)
    assert all(abs(exact[k] - sampled[k]) <= 2 for k in exact) and exact[2.0] < exact[5.0] < exact[7.0]


def test_the_result_fits_better_than_the_prior(spark):
    got = {(r.map, r.radius_m): r.share for r in workloads.buffer_table(spark, SF).collect()}
    assert all(got["result", r] > got["prior", r] for r in (2.0, 5.0, 7.0))
    rmse = {r.method: r.rmse_m for r in workloads.rmse_by_method(spark, SF).collect()}
    assert rmse["trimmed"] < rmse["unseparated"] < rmse["prior"]


def test_more_traces_give_better_lanes(spark):
    got = {r.reliable: r.share for r in workloads.lane_accuracy(spark, f"{DATA}/sf0.01").collect()}
    assert got[True] > got[False]


def test_batches_merge_in_any_order(spark):
    d = fixtures.crossings(spark, SF)
    parts = [incremental.to_state(d.where(F.col("nid") % 3 == k)) for k in range(3)]
    key = lambda s: sorted((r.road_id, r.prof_no, r.n, round(r.s_o, 6), tuple(sorted(r.bins.items()))) for r in s.collect())
    a = key(incremental.merge(incremental.merge(parts[0], parts[1]), parts[2]))
    assert a == key(incremental.merge(parts[2], incremental.merge(parts[1], parts[0]))) == key(incremental.to_state(d))
    exact = {(r.road_id, r.prof_no): r.offset_m for r in centerline.moments(centerline.trim(d)).collect()}
    binned = incremental.to_vertices(incremental.to_state(d)).collect()
    assert np.mean([abs(exact[r.road_id, r.prof_no] - r.offset_m) for r in binned]) < 0.2


def test_a_batch_rewrites_its_own_tiles_and_survives_a_crash(spark, tmp_path):
    d = fixtures.crossings(spark, SF).withColumn("tile", F.concat(F.lit("t"), F.col("road_id") % 4))
    path, keys = str(tmp_path / "state"), ["tile", *incremental.KEYS]
    batch = lambda k, where="true": incremental.to_state(d.where(F.col("nid") % 3 == k).where(where), keys=keys)
    incremental.merge_into(path, batch(0), 1)
    incremental.merge_into(path, batch(1, "tile = 't1'"), 2)
    assert sorted(p.name for p in (tmp_path / "state/data/batch=2").iterdir() if p.is_dir()) == ["tile=t1"]
    names = {(r.tile, r.batch) for r in spark.read.parquet(f"{path}/manifest/v2").collect()}
    assert names == {("t0", 1), ("t1", 2), ("t2", 1), ("t3", 1)}
    # a batch whose data is there but not its manifest
    batch(2).where("false").write.parquet(f"{path}/data/batch=3/tile=t1")
    (tmp_path / "state/manifest/v3").mkdir()
    key = lambda s: sorted((r.road_id, r.prof_no, r.n, round(r.s_o, 6)) for r in s.collect())
    assert key(incremental.state_at(spark, path)) == key(incremental.to_state(d.where("nid % 3 = 0 or nid % 3 = 1 and tile = 't1'")))
    for _ in range(2):  # the second call is of a batch that is merged already
        incremental.merge_into(path, batch(2), 3)
        assert key(incremental.state_at(spark, path)) == key(incremental.to_state(d.where("nid % 3 in (0, 2) or nid % 3 = 1 and tile = 't1'")))


def test_separation_obeys_its_settings(spark):
    """Against the in-memory form, for fuzzifiers, tolerances and rounds; crossings without a speed or an offset have a defined place."""
    rng = np.random.default_rng(4)
    o, v = np.concatenate([rng.normal(-4, 1.5, 60), rng.normal(4, 1.5, 40)]), np.concatenate([rng.normal(50, 5, 60), rng.normal(90, 5, 40)])
    df = crossings(spark, list(zip(o.tolist(), v.tolist(), strict=True)))
    x = np.column_stack([o, v * o.std(ddof=1) / v.std(ddof=1)])
    start = x[[o.argmin(), o.argmax()]]
    seen = set()
    for cfg in (Clustering(), Clustering(m=1.5), Clustering(m=3.0), Clustering(tol=0.05), Clustering(tol=0.0, max_iter=1)):
        c, u, _ = fcm.fit(x, start, cfg)
        order = np.argsort(c[:, 0])
        got = sorted((r.pid, r.u_end) for r in fcm.separate(df.withColumn("class_no", F.lit(1)), cfg=replace(cfg, min_membership=-1.0)).collect())
        assert np.allclose([g[1] for g in got], u[:, order[1]], atol=1e-9)
        seen.add(round(sum(g[1] for g in got), 6))
    assert len(seen) == 5
    holes = df.select("road_id", "prof_no", "pid", F.when(F.col("pid") != 3, F.col("offset_m")).alias("offset_m"), F.when(F.col("pid") != 90, F.col("speed_kmh")).alias("speed_kmh"))
    got = {r.pid: r for r in fcm.fit_profiles(holes).collect()}
    assert got[3].u_end is None and got[90].u_end is not None and len(got) == 100
    folded = {r.pid: r.u_end for r in fcm.fit_by_expression(holes).collect()}
    assert set(folded) == set(got) - {3} and all(abs(folded[p] - got[p].u_end) < 1e-6 for p in folded)
    assert fcm.fit_groups(holes).count() == 99


def test_roads_between_two_neighbours_keep_the_middle(spark):
    rng = np.random.default_rng(5)
    o = np.concatenate([rng.normal(-9, 0.8, 40), rng.normal(0, 0.8, 40), rng.normal(9, 0.8, 40)])
    df = crossings(spark, [(x, 60.0) for x in o.tolist()])
    both = spark.createDataFrame([(1, 2, True, None)], "road_id long, n_neighbours long, both_sides boolean, class_no long")
    kept = {r.pid for r in fcm.separate(df, both).collect()}
    assert kept == {r.pid for r in df.where("offset_m between -4.5 and 4.5").collect()}
    assert {r.pid for r in fcm.separate(df, both, bin_m=0.1).collect()} == kept


def test_a_second_round_moves_roads_closer(spark):
    got = {(r.round, r.radius_m): r.share for r in workloads.refine_twice(spark, SF).collect()}
    assert got[2, 2.0] >= got[1, 2.0] - 0.01 and got[2, 7.0] >= got[1, 7.0] - 0.01
    roads = fixtures.prior_roads(spark, SF)
    assert incremental.advance(roads, workloads.refined(spark, SF)[2]).count() == 45


def test_global_clusters_cover_all_vectors(spark):
    # labels of the given vectors hardly follow their places, so purity is only a little above chance
    assert all(r.n == 500 and r.purity >= 0.1 for r in workloads.fcm_vectors(spark, SF).collect())

"""Streams against batches, sources and sinks, SQL functions, and the entry points."""

import importlib
import sys

import pytest
from conftest import DATA
from pyspark.sql import functions as F
from roadmend.functions import sqlfuncs
from roadmend.operators import incremental
from roadmend.sources import fixtures, io, schema
from roadmend.streaming import trips

SF = f"{DATA}/sf0.001"


def files(spark, path, df, n):
    """``df`` as n files, written one after another."""
    for k in range(n):
        df.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(str(path))


def fixes(spark):
    d = fixtures.logger(spark, SF).select("trace_id", "seq", F.col("ts_true").cast("timestamp").alias("ts"), "x", "y")
    return d.withColumn("part", F.least(F.floor(F.col("seq") / 30), F.lit(2)))


def test_splitter_in_small_batches_and_after_a_restart(spark, tmp_path):
    d = fixes(spark)
    files(spark, tmp_path / "in", d.where("part < 2"), 2)
    out, at = str(tmp_path / "out"), str(tmp_path / "check")

    def run():
        links = trips.split_trips(trips.read(spark, str(tmp_path / "in"), files_per_batch=1), late="60 days", idle_ms=10**11)
        links.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()

    run()
    d.where("part = 2").drop("part").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    run()
    got = sorted((r.trace_id, r.trip_no, round(r.len_m, 4)) for r in spark.read.parquet(out).collect())
    from roadmend.plans import workloads

    want = sorted((r.trace_id, r.trip_no, round(r.len_m, 4)) for r in workloads.trip_split(spark, SF).collect())
    assert [g[:2] for g in got] == [w[:2] for w in want] and all(abs(g[2] - w[2]) < 0.001 for g, w in zip(got, want, strict=True))


def test_repeats_go_once_and_late_rows_are_dropped(spark, tmp_path):
    base = fixes(spark).select("trace_id", "seq", "ts", "x", "y")
    base.unionByName(base.where("seq % 53 = 0")).coalesce(1).write.parquet(str(tmp_path / "a"))
    got = trips.run_to_end(trips.deduplicated(trips.read(spark, str(tmp_path / "a")), ["trace_id", "seq"]))
    assert got.count() == base.count()
    base.where("ts > '2024-01-20'").coalesce(1).write.parquet(str(tmp_path / "b"))
    late = trips.counts(trips.read(spark, str(tmp_path / "b"), files_per_batch=1), late="1 hour")
    q = late.writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    before = spark.table("late").agg(F.sum("n")).first()[0]
    base.where("ts < '2024-01-02'").coalesce(1).write.mode("append").parquet(str(tmp_path / "b"))
    q = late.writeStream.format("noop").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert before and sum(p["numRowsDroppedByWatermark"] for r in q.recentProgress for p in r["stateOperators"]) > 0


def test_running_map_merges_each_batch_once(spark, tmp_path):
    d = fixtures.crossings(spark, SF).select("road_id", "prof_no", "offset_m", "speed_kmh", (F.col("nid") % 3).alias("part"))
    files(spark, tmp_path / "in", d, 3)
    stream = spark.readStream.schema(d.drop("part").schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    trips.running_map(stream, str(tmp_path / "map"), str(tmp_path / "check")).awaitTermination()
    trips.running_map(stream, str(tmp_path / "map"), str(tmp_path / "check")).awaitTermination()
    key = lambda s: sorted((r.road_id, r.prof_no, r.n, round(r.s_o, 6)) for r in s.collect())
    assert key(incremental.state_at(spark, str(tmp_path / "map"))) == key(incremental.to_state(d))


def test_stream_meets_map_and_stream(spark, tmp_path):
    fixes(spark).drop("part").coalesce(1).write.parquet(str(tmp_path / "a"))
    laid = spark.createDataFrame([(1, 0, 10.0, 10.0)], "road_id long, prof_no long, px double, py double")
    near = trips.run_to_end(trips.near_profiles(trips.read(spark, str(tmp_path / "a")), laid))
    want = fixes(spark).where("floor(x / 60) = 0 and floor(y / 60) = 0").count()
    assert near.count() == want
    with_cell = lambda: trips.read(spark, str(tmp_path / "a")).withColumn("cell", F.floor(F.col("x") / 500))
    met = trips.run_to_end(trips.meetings(with_cell(), with_cell()))
    assert met.where("abs(unix_micros(a_ts) - unix_micros(b_ts)) > 600000000").count() == 0


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "json"])
def test_round_trips(spark, tmp_path, fmt):
    d = fixtures.logger(spark, SF).select("trace_id", "seq", "ts", "x", "y").limit(50)
    io.write_fixes(d, str(tmp_path / fmt), fmt)
    back = io.read_fixes(spark, str(tmp_path / fmt), fmt)
    assert sorted(map(str, back.collect())) == sorted(map(str, d.collect()))
    with pytest.raises(TypeError):
        schema.assert_schema(d.withColumn("x", F.lit("1")), schema.FIX)


TRACE = '<gpx xmlns="http://example.org/trace"><trk><trkseg><trkpt lat="52.1" lon="10.2"><time>2024-01-01T00:00:00</time></trkpt><trkpt lat="52.2" lon="10.3"></trkpt></trkseg></trk></gpx>'


def test_xml_traces(spark, tmp_path):
    (tmp_path / "a.xml").write_text(TRACE)
    got = io.read_xml(spark, str(tmp_path / "a.xml")).orderBy("lat").collect()
    assert [(r.lon, r.lat, r.ts is None) for r in got] == [(10.2, 52.1, False), (10.3, 52.2, True)]
    spark.dataSource.register(io.TraceSource)
    rows = spark.read.format("traces").option("paths", str(tmp_path / "a.xml")).load().orderBy("seq").collect()
    assert [(r.trace_id, r.seq, r.lon) for r in rows] == [(0, 0, 10.2), (0, 1, 10.3)]


def test_wkb_lines(spark):
    roads = fixtures.prior_roads(spark, SF).select("road_id", "vertices", io.to_wkb(F.col("vertices")).alias("wkb"))
    for r in roads.limit(3).collect():
        assert io.from_wkb(bytes(r.wkb)) == [(v.x, v.y) for v in r.vertices]
    spark.conf.set("spark.sql.geospatial.enabled", "true")
    back = roads.limit(1).select(F.expr("st_asbinary(st_geomfromwkb(wkb))").alias("b"), "wkb").first()
    assert bytes(back.b) == bytes(back.wkb)


def test_state_tables_prune_and_bucketed_joins_dont_shuffle(spark, tmp_path):
    laid = spark.createDataFrame([(1, 0, 1.0, 1.0), (2, 0, 15000.0, 1.0)], "road_id long, prof_no long, px double, py double")
    io.write_state(incremental.tile_of(laid), str(tmp_path / "s"))
    one = spark.read.parquet(str(tmp_path / "s")).where("tile = '1_0'")
    assert one.count() == 1 and "PartitionFilters: [isnotnull(tile" in one._jdf.queryExecution().toString()
    for name in ("left_t", "right_t"):
        io.write_bucketed(fixtures.crossings(spark, SF).select("road_id", "offset_m"), name, 4, ["road_id"])
    plan = spark.table("left_t").hint("merge").join(spark.table("right_t"), "road_id")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    r = spark.sql("SELECT turn_deg(170D, -170D) a, turn_deg_arrow(170D, -170D) b, heading_deg(0D, 2D) c, speed_capped(100D, 250D) d, lane_count(7D) e, angle_ok(-0.99D, true, 20D) f").first()
    assert (r.a, r.b, r.c, r.d, r.e, r.f) == (20.0, 20.0, 90.0, 180.0, 2, False)
    fixtures.crossings(spark, SF).createOrReplaceTempView("crossings_v")
    m = spark.sql("SELECT trimmed_mean(offset_out_m) t, fuzzy_center(offset2_m) f FROM crossings_v").first()
    assert abs(m.t) < 1 and m.f > 1
    laid = spark.sql("SELECT * FROM lay_profiles(array(named_struct('x', 0D, 'y', 0D), named_struct('x', 50D, 'y', 0D)), 20D, 30D)").collect()
    assert [r.px for r in laid] == [0, 20, 40]
    assert spark.sql("SELECT * FROM cells_of(0D, 0D, 70D, 10D, 60D)").count() == 2


def test_entry_points_with_and_without_the_text_operators(spark, monkeypatch):
    import __spark_entry__ as entry

    assert entry.entry(spark).schema.names == ["map", "radius_m", "n_inside", "n_total", "share"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
    for gone in ("roadmend.llm.queries", "roadmend.llm", "corpus_pipeline"):
        monkeypatch.setitem(sys.modules, gone, None)
    monkeypatch.delattr(sys.modules["roadmend"], "llm", raising=False)
    alone = importlib.reload(entry)
    assert "buffer_table" in alone.queries() and not any(n.startswith("op") or n == "pipeline" for n in alone.queries())
    monkeypatch.undo()
    importlib.reload(entry)


def test_projection_round_trip(spark):
    from roadmend.functions import geo

    x, y = geo.to_plane(F.lit(10.01), F.lit(52.02), 10.0, 52.0)
    lon, lat = geo.to_degrees(x, y, 10.0, 52.0)
    r = spark.range(1).select(lon.alias("lon"), lat.alias("lat"), y.alias("y")).first()
    assert abs(r.lon - 10.01) < 1e-9 and abs(r.lat - 52.02) < 1e-9 and abs(r.y - 2226.4) < 0.1

"""How the given tables carry roads, traces and crossings: one SQL text for each, which Spark and DuckDB read alike.

The texts hold integer arithmetic, the four operations on doubles and square roots only (the logger also sines), so both engines make the same rows. ``{table}`` stands for
a table; ``series`` is the one thing that the dialects say differently.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def noise(i: str) -> str:
    """About normal with mean 0 and deviation 1, from an integer."""
    part = lambda a, b, m: f"((({i}) * {a} + {b}) % {m}) / {m}e0"
    return f"(({part(7919, 13, 1009)} + {part(104729, 7, 1013)} + {part(15485863, 3, 1019)} + {part(32452843, 1, 1021)} - 2e0) * sqrt(3e0))"


def whole(a: str, b: int) -> str:
    return f"cast(floor(({a}) / {b}e0) as bigint)"


def series(dialect: str, last: str, name: str) -> str:
    """Joins each row with 0, 1, ... up to ``last``."""
    if dialect == "spark":
        return f"LATERAL VIEW explode(sequence(cast(0 as bigint), {last})) {name}_t AS {name}"
    return f", unnest(generate_series(cast(0 as bigint), {last})) {name}_t({name})"


#: Direct crossings: a row of lineitem is a crossing of a road's profile.
_NID = "(l_orderkey * 1009 + l_partkey)"
_WIDTH = "(CASE WHEN l_suppkey % 4 = 0 THEN 5e0 ELSE 3.5e0 * (1 + l_suppkey % 4) END)"
CROSSINGS = f"""
SELECT l_suppkey AS road_id, cast(l_linenumber AS bigint) AS prof_no, l_orderkey AS trip_id, cast(year(l_shipdate) AS bigint) AS batch_year, {_NID} AS nid,
       1 + l_suppkey % 4 AS lanes_true, {_WIDTH} AS width_true, {_WIDTH} / 2e0 * {noise(_NID)} AS offset_m,
       {_WIDTH} / 2e0 * {noise(_NID)} + CASE WHEN {_NID} % 50 = 0 THEN 12e0 ELSE 0e0 END AS offset_out_m,
       l_linestatus = 'O' AS own, 2e0 * {noise(_NID)} + CASE WHEN l_linestatus = 'O' THEN 2.5e0 ELSE -2.5e0 END AS offset2_m,
       70e0 + 200e0 * (l_discount - 0.05e0) + CASE WHEN l_linestatus = 'O' THEN 30e0 ELSE 0e0 END AS speed_kmh,
       70e0 + 200e0 * (l_discount - 0.05e0) AS speed_same_kmh
FROM {{lineitem}}
"""

#: A logger's raw fixes: steps and turns of the events of a user.
LOGGER = """
SELECT trace_id, seq, ts, ts_true, event_id, zone,
       cast(sum(cast(round(step_m * cos(radians(heading)) * 1e6) AS bigint)) OVER (PARTITION BY trace_id ORDER BY seq ROWS UNBOUNDED PRECEDING) AS bigint) / 1e6 AS x,
       cast(sum(cast(round(step_m * sin(radians(heading)) * 1e6) AS bigint)) OVER (PARTITION BY trace_id ORDER BY seq ROWS UNBOUNDED PRECEDING) AS bigint) / 1e6 AS y
FROM (SELECT *, cast(sum(k - 49) OVER (PARTITION BY trace_id ORDER BY seq ROWS UNBOUNDED PRECEDING) AS bigint) * 0.95e0 AS heading
      FROM (SELECT user_id AS trace_id, cast(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS bigint) AS seq, event_id, CASE WHEN event_type = 'signup' THEN NULL ELSE ts END AS ts, ts AS ts_true,
                   value AS step_m, cast(regexp_extract(props, '([0-9]+)', 1) AS bigint) AS k, CASE WHEN user_id % 2 = 1 THEN 'urban' ELSE 'highway' END AS zone FROM {events}) a) b
"""

_PAIRED = "(101, 106, 111, 116, 121)"


def _lateral(road: str, s: str) -> str:
    return f"({road}.bulge * 4e0 * ({s}) * (1e0 - ({s})) + {road}.side * (18e0 - 8e0 * ({s})))"


def _at(road: str, s: str, lateral: str) -> tuple[str, str]:
    """x and y at part ``s`` of a road's chord and so far to its left."""
    return f"{road}.x0 + 400e0 * ({s}) * {road}.tx - ({lateral}) * {road}.ty", f"{road}.y0 + 400e0 * ({s}) * {road}.ty + ({lateral}) * {road}.tx"


def world(dialect: str) -> dict[str, str]:
    """The grid world as common table expressions: junctions, roads, true and prior vertices, exits, trips, fixes."""
    on = lambda last, name: series(dialect, last, name)
    along = "CASE WHEN t.rev THEN 1e0 - {d} / 400e0 ELSE {d} / 400e0 END".format
    out_along = "CASE WHEN x.out_rev THEN 1e0 - {d} / 400e0 ELSE {d} / 400e0 END".format
    tx, ty = _at("r", "i / 20e0", _lateral("r", "i / 20e0"))
    px, py = _at("r", "i / 4e0", "r.shift + r.side * (18e0 - 8e0 * (i / 4e0))")
    step = "t.v * t.dt"
    home = along(d=f"k * {step}")
    hx, hy = _at("t", home, f"{_lateral('t', home)} + t.lat + 0.3e0 * {noise('t.o_orderkey * 4096 + k')}")
    gone = out_along(d=f"(24e0 + k * {step})")
    gx, gy = _at("x", gone, f"{_lateral('x', gone)} + x.lat_out + 0.3e0 * {noise('t.o_orderkey * 4096 + 2000 + k')}")
    a, b = along(d="376e0"), out_along(d="24e0")
    ax, ay = _at("t", a, f"{_lateral('t', a)} + t.lat")
    cx, cy = _at("x", b, f"{_lateral('x', b)} + x.lat_out")
    blend = "CASE WHEN x.movement = 'straight' THEN 0.5e0 ELSE 1e0 END"
    mx, my = f"x.nx + {blend} * (-t.lat * t.ty - x.lat_out * x.ty)", f"x.ny + {blend} * (t.lat * t.tx + x.lat_out * x.tx)"
    bend = lambda p0, p1, p2: f"(1e0 - u) * (1e0 - u) * ({p0}) + 2e0 * u * (1e0 - u) * ({p1}) + u * u * ({p2})"
    parts = {
        "junctions": "SELECT cast(n_nationkey AS bigint) AS node_id, 400e0 * (n_nationkey % 5) AS x, 400e0 * floor(n_nationkey / 5e0) AS y, cast(n_regionkey AS bigint) AS district FROM {nation}",
        "edges": """
SELECT 100 + a.node_id AS road_id, a.node_id AS from_node, b.node_id AS to_node, a.x AS x0, a.y AS y0, 1e0 AS tx, 0e0 AS ty, a.district FROM junctions a JOIN junctions b ON b.node_id = a.node_id + 1 AND a.node_id % 5 < 4
UNION ALL SELECT 200 + a.node_id, a.node_id, b.node_id, a.x, a.y, 0e0, 1e0, a.district FROM junctions a JOIN junctions b ON b.node_id = a.node_id + 5
UNION ALL SELECT 300 + a.node_id, NULL, NULL, a.x, a.y, 1e0, 0e0, a.district FROM junctions a WHERE a.node_id IN (1, 6, 11, 16, 21)""",
        "roads": f"""
SELECT *, CASE WHEN lanes = 1 THEN 5e0 ELSE 3.5e0 * lanes END AS width, main_id % 2 = 0 AS oneway, CASE WHEN paired THEN 0e0 ELSE ((road_id * 11) % 7 - 3) * 2e0 END AS bulge,
       CASE WHEN road_id < 300 THEN 0e0 WHEN road_id IN (311, 316) THEN -1e0 ELSE 1e0 END AS side, ((main_id * 7) % 13 - 6) * 1e0 AS shift,
       CASE WHEN paired THEN CASE WHEN road_id < 300 THEN 90e0 ELSE 40e0 END WHEN class_no = 0 THEN 90e0 WHEN class_no = 1 THEN 50e0 ELSE 30e0 END AS speed,
       CASE class_no WHEN 0 THEN 'highway' WHEN 1 THEN 'city' ELSE 'local' END AS class
FROM (SELECT *, CASE WHEN paired THEN 1 ELSE 1 + {whole("road_id", 3)} % 3 END AS lanes, road_id % 3 AS class_no, cast(row_number() OVER (ORDER BY road_id) - 1 AS bigint) AS rank
      FROM (SELECT *, CASE WHEN road_id >= 300 THEN road_id - 200 ELSE road_id END AS main_id, (CASE WHEN road_id >= 300 THEN road_id - 200 ELSE road_id END) IN {_PAIRED} AS paired FROM edges) a) b""",
        "true_vertices": f"SELECT r.road_id, i AS vertex_no, {tx} AS x, {ty} AS y FROM roads r {on('cast(20 as bigint)', 'i')}",
        "prior_vertices": f"SELECT r.road_id, i AS vertex_no, {px} AS x, {py} AS y FROM roads r {on('cast(4 as bigint)', 'i')}",
        "ends": """
SELECT road_id, false AS rev, to_node AS node_id, tx AS hx, ty AS hy FROM roads WHERE to_node IS NOT NULL
UNION ALL SELECT road_id, true, from_node, -tx, -ty FROM roads WHERE to_node IS NOT NULL AND NOT oneway""",
        "starts": """
SELECT road_id, false AS rev, from_node AS node_id, tx AS hx, ty AS hy FROM roads WHERE to_node IS NOT NULL
UNION ALL SELECT road_id, true, to_node, -tx, -ty FROM roads WHERE to_node IS NOT NULL AND NOT oneway""",
        "true_exits": """
SELECT a.road_id AS in_road, a.rev AS in_rev, a.node_id, b.road_id AS out_road, b.rev AS out_rev,
       CASE WHEN a.hx * b.hx + a.hy * b.hy > 0.5e0 THEN 'straight' WHEN a.hx * b.hy - a.hy * b.hx > 0e0 THEN 'left' ELSE 'right' END AS movement
FROM ends a JOIN starts b ON a.node_id = b.node_id AND a.road_id <> b.road_id""",
        "planted": """
SELECT *, CASE in_road % 7 WHEN 0 THEN movement = 'straight' WHEN 1 THEN movement = 'left' WHEN 2 THEN movement = 'right' WHEN 3 THEN movement <> 'straight' WHEN 4 THEN movement <> 'left' WHEN 5 THEN movement <> 'right' ELSE true END AS fits FROM true_exits""",
        "allowed": """
SELECT *, cast(row_number() OVER (PARTITION BY in_road, in_rev ORDER BY out_road) - 1 AS bigint) AS pick, count(*) OVER (PARTITION BY in_road, in_rev) AS n_picks
FROM (SELECT *, max(CASE WHEN fits THEN 1 ELSE 0 END) OVER (PARTITION BY in_road, in_rev) AS any_fits FROM planted) a WHERE fits OR any_fits = 0""",
        "trips": f"""
SELECT *, NOT oneway AND i % 2 = 1 AS rev, speed / 3.6e0 * (1e0 + 0.1e0 * {noise("o_orderkey + 7")}) AS v, width / 2e0 * {noise("o_orderkey * 64 + rank")} AS lat, CASE WHEN o_orderkey % 5 = 0 THEN 3e0 ELSE 1e0 END AS dt
FROM (SELECT r.*, o.o_orderkey, o.o_custkey, o.o_orderdate, CASE r.class_no WHEN 0 THEN {whole("o.o_orderkey", 45)} WHEN 1 THEN {whole("o.o_orderkey", 135)} ELSE {whole("o.o_orderkey", 720)} END AS i
      FROM {{orders}} o JOIN roads r ON o.o_orderkey % 45 = r.rank
      WHERE r.class_no = 0 OR r.class_no = 1 AND {whole("o.o_orderkey", 45)} % 3 = 0 OR r.class_no = 2 AND {whole("o.o_orderkey", 45)} % 16 = 0) a""",
        "turning": f"""
SELECT t.o_orderkey AS turn_order, a.out_road, a.out_rev, a.movement, q.x0, q.y0, q.tx, q.ty, q.bulge, q.side, q.width / 2e0 * {noise("t.o_orderkey * 64 + q.rank")} AS lat_out, n.x AS nx, n.y AS ny
FROM trips t JOIN allowed a ON a.in_road = t.road_id AND a.in_rev = t.rev AND a.pick = {whole("t.i", 2)} % a.n_picks JOIN roads q ON q.road_id = a.out_road JOIN junctions n ON n.node_id = a.node_id""",
        "fixes": f"""
SELECT t.o_orderkey AS trace_id, t.o_custkey AS logger_id, k AS seq, t.dt AS interval_s, {hx} AS x, {hy} AS y
FROM (SELECT t.*, CASE WHEN x.turn_order IS NULL THEN 400e0 ELSE 376e0 END AS reach FROM trips t LEFT JOIN turning x ON x.turn_order = t.o_orderkey) t {on(f"cast(floor(t.reach / ({step})) as bigint)", "k")}
UNION ALL
SELECT trace_id, logger_id, 1000 + c, interval_s, {bend("ax", "mx", "cx")}, {bend("ay", "my", "cy")}
FROM (SELECT t.o_orderkey AS trace_id, t.o_custkey AS logger_id, t.dt AS interval_s, c, (c + 1) / 6e0 AS u, {ax} AS ax, {ay} AS ay, {cx} AS cx, {cy} AS cy,
             {mx} AS mx, {my} AS my
      FROM trips t JOIN turning x ON x.turn_order = t.o_orderkey {on("cast(4 as bigint)", "c")} WHERE t.dt = 1e0) e
UNION ALL
SELECT t.o_orderkey, t.o_custkey, 2000 + k, t.dt, {gx}, {gy}
FROM trips t JOIN turning x ON x.turn_order = t.o_orderkey {on(f"cast(floor(100e0 / ({step})) as bigint)", "k")}""",
    }
    if dialect == "spark":
        # the same without joining trips with themselves: a trip takes one turn at most, so its stretches (on its road, round the corner, on the road after it)
        # come from its own row, and the fixes from them. Both straight stretches are one formula.
        straight = lambda r, rev, lat, d0, seed, seq, n: f"struct({r}.x0 AS p, {r}.y0 AS q, {r}.tx AS tx, {r}.ty AS ty, {r}.bulge AS bulge, {r}.side AS side, {rev} AS rev, {lat} AS lat, {d0} AS d0, {seed} AS seed, {seq} AS seq0, {n} AS n)"
        bent = f"struct({ax} AS p, {ay} AS q, {mx} AS tx, {my} AS ty, {cx} AS bulge, {cy} AS side, cast(NULL AS boolean) AS rev, 0e0 AS lat, 0e0 AS d0, 0L AS seed, 1000L AS seq0, CASE WHEN x.out_road IS NOT NULL AND t.dt = 1e0 THEN 5L ELSE 0L END AS n)"
        home = straight("t", "t.rev", "t.lat", "0e0", "t.o_orderkey * 4096", "0L", f"cast(floor(CASE WHEN x.out_road IS NULL THEN 400e0 ELSE 376e0 END / ({step})) as bigint) + 1")
        gone = straight("x", "x.out_rev", "x.lat_out", "24e0", "t.o_orderkey * 4096 + 2000", "2000L", f"CASE WHEN x.out_road IS NULL THEN 0L ELSE cast(floor(100e0 / ({step})) as bigint) + 1 END")
        parts["stretches"] = f"""
SELECT trace_id, logger_id, interval_s, v, s.*
FROM (SELECT trace_id, logger_id, t.dt AS interval_s, t.v AS v, explode(array({home}, {bent}, {gone})) AS s
      FROM (SELECT t.o_orderkey AS trace_id, t.o_custkey AS logger_id, struct(t.*) AS t, struct(a.out_road, a.out_rev, a.movement, q.x0, q.y0, q.tx, q.ty, q.bulge, q.side, q.width / 2e0 * {noise("t.o_orderkey * 64 + q.rank")} AS lat_out, n.x AS nx, n.y AS ny) AS x
            FROM trips t LEFT JOIN allowed a ON a.in_road = t.road_id AND a.in_rev = t.rev AND a.pick = {whole("t.i", 2)} % a.n_picks LEFT JOIN roads q ON q.road_id = a.out_road LEFT JOIN junctions n ON n.node_id = a.node_id) j) e
WHERE s.n > 0"""
        parts["fixes"] = f"""
SELECT trace_id, logger_id, seq0 + k AS seq, interval_s,
       CASE WHEN rev IS NULL THEN {bend("p", "tx", "bulge")} ELSE p + 400e0 * (along) * tx - (beside) * ty END AS x, CASE WHEN rev IS NULL THEN {bend("q", "ty", "side")} ELSE q + 400e0 * (along) * ty + (beside) * tx END AS y
FROM (SELECT *, (k + 1) / 6e0 AS u, {_lateral("b", "along")} + lat + 0.3e0 * {noise("seed + k")} AS beside
      FROM (SELECT *, CASE WHEN rev THEN 1e0 - (d0 + k * v * interval_s) / 400e0 ELSE (d0 + k * v * interval_s) / 400e0 END AS along FROM stretches {on("n - 1", "k")}) b) c"""
        parts["fixes"] = parts.pop("fixes")
    return parts


def with_world(dialect: str, select: str, more: dict[str, str] | None = None) -> str:
    """``select`` over the world's expressions; DuckDB computes those that are used."""
    parts = world(dialect) | (more or {})
    return "WITH " + ",\n".join(f"{k} AS ({v})" for k, v in parts.items()) + "\n" + select


def duck(text: str) -> str:
    """Table names in place."""
    for t in TABLES:
        text = text.replace("{" + t + "}", t)
    return text


def sparked(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    used = [t for t in TABLES if "{" + t + "}" in text]
    return spark.sql(text, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in used})


def crossings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sparked(spark, sf_dir, CROSSINGS)


def logger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sparked(spark, sf_dir, LOGGER)


#: Tables of the world that the 25 nations alone decide: some dozens of rows at any scale.
FIXED = ("junctions", "roads", "true_exits", "allowed")


def of_world(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the world's tables. Only the expressions that it needs are in the plan, and tables of fixed size come into it as rows."""
    parts, need = world("spark"), [name]
    rows: dict[str, DataFrame] = {}
    for k in reversed(list(parts)):
        if k in need or not any(re.search(rf"\b(FROM|JOIN) {k}\b", parts[n]) for n in need if n not in rows):
            continue
        need.append(k)
        if k in FIXED and name not in FIXED:
            some = of_world(spark, sf_dir, k)
            # as an Arrow table, so that Spark knows its size and joins by sending it to the tasks
            rows[k] = spark.createDataFrame(some.toArrow(), some.schema)
    text = "WITH " + ",\n".join(f"{k} AS ({v})" for k, v in parts.items() if k in need and k not in rows) + f"\nSELECT * FROM {name}"
    for k in rows:
        text = re.sub(rf"\b(FROM|JOIN) {k}\b", rf"\1 {{{k}}}", text)
    given = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in text}
    if name == "fixes":
        given["orders"] = dealt(given["orders"])
    return spark.sql(text, **given, **rows)


def dealt(orders: DataFrame, most: int = 50_000) -> DataFrame:
    """Orders in parts of about ``most`` by their key. All fixes of a trip are made where its order is, so nothing that goes by trip has to be shuffled."""
    parts = max(orders.sparkSession.sparkContext.defaultParallelism, -(-orders.count() // most))
    return orders.select("o_orderkey", "o_custkey", "o_orderdate").repartition(parts, "o_orderkey")


def lines(vertices: DataFrame) -> DataFrame:
    """Roads as polylines from vertex rows."""
    ordered = F.array_sort(F.collect_list(F.struct("vertex_no", "x", "y")))
    return vertices.groupBy("road_id").agg(F.transform(ordered, lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"))).alias("vertices"))


def prior_roads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The prior map: road_id, vertices, oneway and the attributes that the experiments group by."""
    about = of_world(spark, sf_dir, "roads").select("road_id", "oneway", "class", "lanes", "width", "from_node", "to_node", "paired", "main_id")
    return lines(of_world(spark, sf_dir, "prior_vertices")).join(about, "road_id")


def true_roads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines(of_world(spark, sf_dir, "true_vertices"))

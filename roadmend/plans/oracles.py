"""What each workload computes, as SQL for DuckDB over the same tables. Written apart from the operators: windows and joins on ranges
where they use grids and folds, a recursive query where they iterate."""

from __future__ import annotations

import math

from roadmend.operators import fcm
from roadmend.sources import fixtures
from roadmend.sources.fixtures import duck

SQL: dict[str, str] = {}
Z = 1.959964
D = duck(fixtures.CROSSINGS)


def chain(parts: dict[str, str], select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(f"{k} AS ({v})" for k, v in parts.items()) + "\n" + select


# The logger.

WRAP = "abs((({d} + 180e0) % 360e0 + 360e0) % 360e0 - 180e0)".format


def cleaning(fixes: str, gap: bool = True, turn: bool = True) -> dict[str, str]:
    """Links with cut flags and running numbers from fixes (trace_id, seq, x, y, ...)."""
    return {
        "l0": f"SELECT *, lag(x) OVER w AS ax, lag(y) OVER w AS ay, x AS bx, y AS by_ FROM {fixes} WINDOW w AS (PARTITION BY trace_id ORDER BY seq)",
        "l1": "SELECT *, sqrt((bx - ax) * (bx - ax) + (by_ - ay) * (by_ - ay)) AS len_m, degrees(atan2(by_ - ay, bx - ax)) AS heading FROM l0 WHERE ax IS NOT NULL AND (bx <> ax OR by_ <> ay)",
        "l2": f"SELECT *, {'len_m > 300' if gap else 'false'} AS is_gap, {'coalesce(' + WRAP(d='(heading - lag(heading) OVER w)') + ' > 45, false)' if turn else 'false'} AS is_turn FROM l1 WINDOW w AS (PARTITION BY trace_id ORDER BY seq)",
        "l3": "SELECT *, cast(sum(is_gap::int) OVER w AS bigint) AS gap_no, cast(sum((is_gap OR is_turn)::int) OVER w AS bigint) AS trip_no, row_number() OVER w AS seg_no FROM l2 WINDOW w AS (PARTITION BY trace_id ORDER BY seq)",
        "links": "SELECT * FROM l3 WHERE NOT is_gap",
    }


def speeds(cap: str, base: str = "1e0") -> str:
    k = f"(CASE WHEN len_m * 3.6 / {base} <= {cap} THEN {base} ELSE {base} + greatest(1e0, floor(len_m * 3.6 / {cap} - {base}) + 1e0) END)"
    return f"SELECT * EXCLUDE (interval_s), {k} AS interval_s, len_m * 3.6 / {k} AS speed_kmh FROM (SELECT *, 0 AS dummy FROM links)" if base != "1e0" else f"SELECT *, {k} AS interval_s, len_m * 3.6 / {k} AS speed_kmh FROM links"


E_PARTS = {"fixes": duck(fixtures.LOGGER)} | cleaning("fixes")
ZONE = "(CASE WHEN zone = 'urban' THEN 100e0 ELSE 250e0 END)"
SQL["trip_split"] = chain(E_PARTS, "SELECT trace_id, seg_no, gap_no, trip_no, round(len_m, 4) AS len_m FROM links")
SQL["trip_split_rules"] = " UNION ALL ".join(
    "SELECT * FROM (" + chain({"fixes": duck(fixtures.LOGGER)} | cleaning("fixes", g, t), f"SELECT count(*) AS n_links, count(DISTINCT (trace_id, trip_no)) AS n_trips, '{n}' AS rules FROM links") + ")" for n, g, t in (("gap", True, False), ("turn", False, True), ("both", True, True))
)
SQL["cleaning_report"] = chain(E_PARTS, """
SELECT count(*) AS n_links, count(DISTINCT trace_id) AS n_trips, round(sum(len_m), 1) AS metres, count(*) FILTER (is_gap) AS n_gaps, count(*) FILTER (is_turn) AS n_turns, 'raw' AS stage FROM l3
UNION ALL SELECT count(*), count(DISTINCT (trace_id, trip_no)), round(sum(len_m), 1), 0, count(*) FILTER (is_turn), 'clean' FROM links""")
for name, cap in (("speed_highway", "250e0"), ("speed_urban", "100e0")):
    SQL[name] = chain(E_PARTS | {"s": speeds(cap)}, "SELECT trace_id, seg_no, interval_s, round(speed_kmh, 4) AS speed_kmh FROM s")
SQL["speed_bins"] = chain(E_PARTS | {"s": speeds(ZONE)}, """
SELECT zone, cast((speed_kmh >= 30)::int + (speed_kmh >= 60)::int + (speed_kmh >= 90)::int + (speed_kmh >= 130)::int AS bigint) AS shade, count(*) AS n, round(avg(speed_kmh), 4) AS mean_kmh FROM s GROUP BY 1, 2""")
SQL["trip_speeds"] = chain(E_PARTS | {"s": speeds(ZONE)}, "SELECT trace_id, trip_no, count(*) AS n_links, round(avg(speed_kmh), 4) AS trip_kmh FROM s GROUP BY 1, 2")

# The grid world.

W = {k: duck(v) for k, v in fixtures.world("duck").items()}
COS = lambda d: repr(math.cos(math.radians(d)))
W_LINKS = W | cleaning("fixes") | {"s": speeds("250e0", "interval_s")}
W_PROFILES = {
    "pieces": """
SELECT a.road_id, a.vertex_no AS piece, a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_, sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) AS len_m
FROM prior_vertices a JOIN prior_vertices b ON a.road_id = b.road_id AND b.vertex_no = a.vertex_no + 1""",
    "spans": "SELECT *, coalesce(sum(len_m) OVER (PARTITION BY road_id ORDER BY piece ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start, piece = max(piece) OVER (PARTITION BY road_id) AS is_last FROM pieces",
    "profiles": """
SELECT road_id, k AS prof_no, ax + (k * 20e0 - start) * (bx - ax) / len_m AS px, ay + (k * 20e0 - start) * (by_ - ay) / len_m AS py, (bx - ax) / len_m AS tx, (by_ - ay) / len_m AS ty
FROM spans, unnest(generate_series(cast(ceil(start / 20) AS bigint), cast(CASE WHEN is_last THEN floor((start + len_m + 1e-9) / 20) ELSE ceil((start + len_m - 1e-9) / 20) - 1 END AS bigint))) t(k)""",
}
W_FOUND = W_LINKS | W_PROFILES | {
    "near": """
SELECT p.*, s.trace_id, s.gap_no, s.trip_no, s.seg_no, s.speed_kmh, s.len_m, (s.ax - px) * tx + (s.ay - py) * ty AS a, (s.bx - px) * tx + (s.by_ - py) * ty AS b,
       (s.ay - py) * tx - (s.ax - px) * ty AS la, (s.by_ - py) * tx - (s.bx - px) * ty AS lb
FROM profiles p JOIN s ON px BETWEEN least(s.ax, s.bx) - 16 AND greatest(s.ax, s.bx) + 16 AND py BETWEEN least(s.ay, s.by_) - 16 AND greatest(s.ay, s.by_) + 16""",
    "found": """
SELECT n.*, r.oneway, r.class, r.paired, -(la * (1 - a / (a - b)) + lb * (a / (a - b))) AS offset_m, (b - a) / len_m AS cosa, a / (a - b) AS part, (trace_id, seg_no) AS pid
FROM near n JOIN roads r USING (road_id) WHERE (a < 0) <> (b < 0) AND abs(la * (1 - a / (a - b)) + lb * (a / (a - b))) <= 15""",
}


def ok(deg: float | None = 20, direction: bool = True) -> str:
    angle = f"abs(cosa) >= {COS(deg)}" if deg else "true"
    return f"({angle}{' AND (NOT oneway OR cosa > 0)' if direction else ''})"


W_OWN = W_FOUND | {"own": f"SELECT * FROM found WHERE {ok()}"}
SQL["profiles_laid"] = chain(W | W_PROFILES, "SELECT road_id, prof_no, round(px, 4) AS px, round(py, 4) AS py, round(tx, 4) AS tx, round(ty, 4) AS ty FROM profiles")
SQL["match_candidates"] = chain(W_FOUND, "SELECT road_id, prof_no, count(*) AS n, round(avg(offset_m), 4) AS offset_m, round(avg(cosa), 4) AS cos_angle FROM found GROUP BY 1, 2")
SQL["match_filtered"] = chain(W_OWN, "SELECT road_id, prof_no, trace_id, seg_no, round(offset_m, 4) AS offset_m, round(speed_kmh, 4) AS speed_kmh FROM own")
SQL["match_rules"] = chain(W_FOUND, f"SELECT class, count(*) AS n_dist, count(*) FILTER ({ok(20, False)}) AS n_angle, count(*) FILTER ({ok()}) AS n_all FROM found GROUP BY 1")
SQL["width_ablation"] = chain(W_OWN, "SELECT cast(w AS bigint) AS width_m, count(*) AS n, count(DISTINCT (road_id, trace_id)) AS n_traces FROM own, (VALUES (10), (20), (30)) t(w) WHERE abs(offset_m) <= w / 2e0 GROUP BY 1")
SQL["angle_ablation"] = chain(W_FOUND, "SELECT class, " + ", ".join(f"count(*) FILTER ({ok(d)}) AS deg_{d}" for d in (5, 10, 15, 20, 30, 45)) + " FROM found GROUP BY 1")
SQL["match_once"] = chain(W_OWN, """
SELECT count(*) AS n, round(avg(offset_m), 6) AS mean_m, 'all' AS dedup FROM own
UNION ALL SELECT count(*), round(avg(offset_m), 6), 'first' FROM (SELECT arg_min(offset_m, seg_no) AS offset_m FROM own GROUP BY road_id, prof_no, trace_id, trip_no)
UNION ALL SELECT count(*), round(avg(offset_m), 6), 'mean' FROM (SELECT avg(offset_m) AS offset_m FROM own GROUP BY road_id, prof_no, trace_id, trip_no)""")
SQL["nearest_road"] = chain(W_OWN, "SELECT road_id, count(*) AS n FROM (SELECT road_id, first_value(road_id) OVER (PARTITION BY trace_id, seg_no ORDER BY abs(offset_m), road_id, prof_no) AS best FROM own) WHERE road_id = best GROUP BY 1")
SQL["traces_per_road"] = chain(W_OWN, "SELECT r.road_id, r.class, count(DISTINCT o.trace_id) AS n_traces FROM roads r LEFT JOIN own o USING (road_id) GROUP BY 1, 2")
W_CLASSES = {
    "beside": f"""
SELECT n.*, -(la * (1 - a / (a - b)) + lb * (a / (a - b))) AS offset_m FROM (
  SELECT p.road_id, p.prof_no, q.road_id AS neighbour_id, r.oneway, r2.oneway AS n_oneway, q.len_m, (q.ax - px) * p.tx + (q.ay - py) * p.ty AS a, (q.bx - px) * p.tx + (q.by_ - py) * p.ty AS b, (q.ay - py) * p.tx - (q.ax - px) * p.ty AS la, (q.by_ - py) * p.tx - (q.bx - px) * p.ty AS lb
  FROM profiles p JOIN pieces q ON p.road_id <> q.road_id JOIN roads r ON r.road_id = p.road_id JOIN roads r2 ON r2.road_id = q.road_id) n
WHERE (a < 0) <> (b < 0) AND abs(la * (1 - a / (a - b)) + lb * (a / (a - b))) <= 15 AND abs((b - a) / len_m) >= {COS(20)} AND (NOT (oneway AND n_oneway) OR b > a)""",
    "sides": "SELECT road_id, neighbour_id, oneway, avg(offset_m) < 0 AS on_left FROM beside GROUP BY 1, 2, 3 HAVING count(DISTINCT prof_no) >= 2",
    "classes": """
SELECT road_id, count(*) AS n_neighbours, bool_or(on_left) AND bool_or(NOT on_left) AS both_sides,
       CASE WHEN NOT (bool_or(on_left) AND bool_or(NOT on_left)) THEN cast(CASE WHEN oneway THEN 1 ELSE 3 END + CASE WHEN bool_or(on_left) THEN 0 ELSE 1 END AS bigint) END AS class_no FROM sides GROUP BY road_id, oneway""",
}
SQL["neighbour_classes"] = chain(W | W_PROFILES | W_CLASSES, "SELECT * FROM classes")


def fuzzy(src: str, rounds: int = 25, speed: bool = True, hard: bool = False, weight: str = "1e0", m: float = 2.0, tol: float = 0.0, order: str = "f_o, pid", start: str | None = None, tag: str = "") -> dict[str, str]:
    """Two clusters per (road_id, prof_no) of ``src`` (pid, offset_m, speed_kmh): centres by a recursive query, then memberships (u_end).

    ``weight`` counts rows, ``order`` says which rows are the first centres, ``start`` instead gives first memberships; ``tol`` ends a profile's rounds.
    """
    n = f"sum({weight}) OVER w"
    dev = lambda x: f"sqrt(greatest((sum({weight} * {x} * {x}) OVER w - (sum({weight} * {x}) OVER w) * (sum({weight} * {x}) OVER w) / {n}) / nullif({n} - 1, 0), 0))"
    so, sv = (dev("offset_m"), dev("speed_kmh")) if weight != "1e0" else ("stddev_samp(offset_m) OVER w", "stddev_samp(speed_kmh) OVER w")
    v = "0e0" if not speed else f"coalesce(speed_kmh * {so} / nullif({sv}, 0), 0)"
    d = lambda i, c: f"((f_o - {c}o{i}) * (f_o - {c}o{i}) + (f_v - {c}v{i}) * (f_v - {c}v{i}))"

    def belongs(c: str = "") -> str:
        a, b = d(1, c), d(2, c)
        if hard:
            return f"(CASE WHEN {a} <= {b} THEN 1e0 ELSE 0e0 END)"
        if m == 2:
            return f"(CASE WHEN {a} + {b} = 0 THEN 0.5 ELSE {b} / ({a} + {b}) END)"
        return f"(CASE WHEN {a} = 0 AND {b} = 0 THEN 0.5 WHEN {a} = 0 THEN 1e0 WHEN {b} = 0 THEN 0e0 ELSE 1 / (1 + pow({a} / {b}, {1 / (m - 1)!r})) END)"

    power = lambda u: f"({u} * {u} * {weight})" if m == 2 else f"(pow({u}, {m!r}) * {weight})"
    mean = lambda x, w, old: f"coalesce(sum({w} * {x}) / nullif(sum({w}), 0), any_value({old}))"
    rest = "(1 - u)"
    centres = ", ".join(f"{mean(x, power(u), f'{c}{i}')} AS {c}{i}" for i, u in ((1, "u"), (2, rest)) for c, x in (("o", "f_o"), ("v", "f_v")))
    first = ", ".join(f"{f}({x} ORDER BY {order}) AS {c}{i}" for i, f in ((1, "first"), (2, "last")) for c, x in (("o", "f_o"), ("v", "f_v")))
    was = ", ".join(f"any_value({c}{i}) AS p{c}{i}" for i in (1, 2) for c in "ov")
    begin = f"SELECT road_id, prof_no, 0 AS it, {first}, {', '.join(f'0e0 AS p{c}{i}' for i in (1, 2) for c in 'ov')} FROM points{tag} GROUP BY 1, 2"
    if start:
        begin = f"SELECT road_id, prof_no, 1 AS it, {centres}, {', '.join(f'0e0 AS p{c}{i}' for i in (1, 2) for c in 'ov')} FROM (SELECT *, {start} AS u, 0e0 AS o1, 0e0 AS v1, 0e0 AS o2, 0e0 AS v2 FROM points{tag}) GROUP BY 1, 2"
    stop = f" HAVING it = 0 OR max(abs(u - {belongs('p')})) >= {tol!r}" if tol else ""
    inner = belongs()
    return {
        f"points{tag}": f"SELECT *, offset_m AS f_o, {v} AS f_v FROM {src} WINDOW w AS (PARTITION BY road_id, prof_no)",
        f"fit{tag}": f"""
{begin}
UNION ALL
SELECT road_id, prof_no, it + 1, {centres}, {was}
FROM (SELECT f.*, p.* EXCLUDE (road_id, prof_no), {inner} AS u FROM fit{tag} f JOIN points{tag} p USING (road_id, prof_no) WHERE it < {rounds}) GROUP BY road_id, prof_no, it{stop}""",
        f"last{tag}": f"SELECT * FROM fit{tag} WHERE it = {rounds}" if not tol else f"SELECT * FROM fit{tag} QUALIFY it = max(it) OVER (PARTITION BY road_id, prof_no)",
        f"member{tag}": f"SELECT p.*, f.it, least(o1, o2) AS c_start, greatest(o1, o2) AS c_end, CASE WHEN o1 <= o2 THEN 1 - {inner} ELSE {inner} END AS u_end FROM points{tag} p JOIN last{tag} f USING (road_id, prof_no)",
    }


W_REFINED = W_OWN | W_CLASSES | {"close": "SELECT o.*, c.class_no FROM own o JOIN classes c USING (road_id) WHERE class_no IS NOT NULL"} | fuzzy("close") | {
    "kept": """
SELECT road_id, prof_no, trace_id, seg_no, offset_m FROM own WHERE road_id NOT IN (SELECT road_id FROM classes WHERE class_no IS NOT NULL)
UNION ALL SELECT road_id, prof_no, trace_id, seg_no, offset_m FROM member WHERE CASE WHEN class_no IN (1, 3) THEN u_end ELSE 1 - u_end END > 0.5""",
    "inliers": f"""
SELECT * FROM (SELECT *, avg(offset_m) OVER w AS m, stddev_samp(offset_m) OVER w AS sd FROM kept WINDOW w AS (PARTITION BY road_id, prof_no)) WHERE sd IS NULL OR sd = 0 OR abs(offset_m - m) <= {Z} * sd""",
    "vertices": """
SELECT p.road_id, p.prof_no, px + coalesce(o, 0) * ty AS x, py - coalesce(o, 0) * tx AS y, coalesce(o, 0) AS offset_m, sd AS sigma_m, sd / sqrt(n) AS stderr_m, coalesce(n, 0) AS n, n IS NULL AS from_prior
FROM profiles p LEFT JOIN (SELECT road_id, prof_no, count(*) AS n, avg(offset_m) AS o, stddev_samp(offset_m) AS sd FROM inliers GROUP BY 1, 2) i USING (road_id, prof_no)""",
}
SQL["center_vertices"] = chain(W_REFINED, "SELECT road_id, prof_no, round(x, 4) AS x, round(y, 4) AS y, round(offset_m, 4) AS offset_m, round(sigma_m, 4) AS sigma_m, round(stderr_m, 4) AS stderr_m, n, from_prior FROM vertices")
SQL["center_lines"] = chain(W_REFINED, """
SELECT road_id, count(*) AS n_vertices, round(sum(sqrt((x - lx) * (x - lx) + (y - ly) * (y - ly))), 4) AS length_m
FROM (SELECT *, lag(x) OVER w AS lx, lag(y) OVER w AS ly FROM vertices WINDOW w AS (PARTITION BY road_id ORDER BY prof_no)) GROUP BY 1""")
SQL["displacement"] = chain(W_REFINED, "SELECT count(*) AS n, round(max(abs(offset_m)), 4) AS max_m, round(avg(abs(offset_m)), 4) AS mean_m, round(quantile_cont(abs(offset_m), 0.9), 4) AS p90_m FROM vertices WHERE NOT from_prior")
SQL["sigma_profile"] = chain(W_REFINED, """
SELECT cast(lanes AS bigint) AS lanes, class, count(*) AS n_vertices, round(avg(sigma_m), 4) AS sigma_m, round(avg(stderr_m), 4) AS stderr_m, round(avg(n), 4) AS n_crossings FROM vertices v JOIN roads r USING (road_id) WHERE NOT from_prior GROUP BY 1, 2""")
SQL["lanes_world"] = chain(W_REFINED, """
SELECT road_id, cast(lanes AS bigint) AS lanes_true, cast(n AS bigint) AS n, round(sigma, 4) AS sigma_m, cast(CASE WHEN 2 * sigma < 5.5 THEN 1 ELSE floor(2 * sigma / 3.5 + 0.5) END AS bigint) AS lanes, n_traces, n_traces > 16 AS reliable
FROM (SELECT road_id, sum(k) AS n, sqrt(sum(ss) / (sum(k) - count(*))) AS sigma FROM (SELECT road_id, prof_no, count(*) AS k, sum(offset_m * offset_m) - sum(offset_m) * sum(offset_m) / count(*) AS ss FROM kept GROUP BY 1, 2) GROUP BY 1)
JOIN (SELECT road_id, count(DISTINCT trace_id) AS n_traces FROM kept GROUP BY 1) USING (road_id) JOIN (SELECT road_id, lanes FROM roads) USING (road_id)""")


def buffers(lines: str, tag: str) -> dict[str, str]:
    """Which segments of ``lines`` (road_id, piece, ax, ay, bx, by_) lie wholly within each radius of the true map."""
    inner = lambda g0, g1, lo, hi: (f"CASE WHEN {g1} = 0 THEN CASE WHEN {g0} BETWEEN {lo} AND {hi} THEN 0e0 ELSE 2e0 END ELSE least(({lo} - {g0}) / {g1}, ({hi} - {g0}) / {g1}) END", f"CASE WHEN {g1} = 0 THEN CASE WHEN {g0} BETWEEN {lo} AND {hi} THEN 1e0 ELSE -1e0 END ELSE greatest(({lo} - {g0}) / {g1}, ({hi} - {g0}) / {g1}) END")
    a, b = inner("a0", "a1", "0", "l"), inner("b0", "b1", "(-r)", "r")

    def disc(x: str, y: str) -> tuple[str, str]:
        q, h = f"(dx * dx + dy * dy)", f"({x} * dx + {y} * dy)"
        k = f"({h} * {h} - {q} * ({x} * {x} + {y} * {y} - r * r))"
        return f"CASE WHEN {k} >= 0 THEN (-{h} - sqrt(greatest({k}, 0))) / {q} ELSE 2e0 END", f"CASE WHEN {k} >= 0 THEN (-{h} + sqrt(greatest({k}, 0))) / {q} ELSE -1e0 END"

    u, v = disc("qx", "qy"), disc("wx", "wy")
    real = lambda c, k, other: f"CASE WHEN lo{k} <= hi{k} THEN {c}{k} ELSE {other} END"
    return {
        f"{tag}_met": f"""
SELECT *, (vx - ux) / l AS ex, (vy - uy) / l AS ey FROM (
  SELECT m.road_id, m.piece, r, t.ux, t.uy, t.vx, t.vy, m.bx - m.ax AS dx, m.by_ - m.ay AS dy, m.ax - t.ux AS qx, m.ay - t.uy AS qy, m.ax - t.vx AS wx, m.ay - t.vy AS wy, sqrt((t.vx - t.ux) * (t.vx - t.ux) + (t.vy - t.uy) * (t.vy - t.uy)) AS l
  FROM {lines} m JOIN truth t ON least(m.ax, m.bx) <= greatest(t.ux, t.vx) + 8 AND greatest(m.ax, m.bx) >= least(t.ux, t.vx) - 8 AND least(m.ay, m.by_) <= greatest(t.uy, t.vy) + 8 AND greatest(m.ay, m.by_) >= least(t.uy, t.vy) - 8, (VALUES (2e0), (5e0), (7e0)) z(r))""",
        f"{tag}_dist": f"SELECT *, qx * ex + qy * ey AS a0, dx * ex + dy * ey AS a1, qy * ex - qx * ey AS b0, dy * ex - dx * ey AS b1 FROM {tag}_met",
        f"{tag}_cut": f"SELECT *, greatest({a[0]}, {b[0]}) AS lo1, least({a[1]}, {b[1]}) AS hi1, {u[0]} AS lo2, {u[1]} AS hi2, {v[0]} AS lo3, {v[1]} AS hi3 FROM {tag}_dist",
        f"{tag}_parts": f"SELECT * FROM (SELECT road_id, piece, r, greatest(least({real('lo', 1, '2e0')}, {real('lo', 2, '2e0')}, {real('lo', 3, '2e0')}), 0) AS lo, least(greatest({real('hi', 1, '-1e0')}, {real('hi', 2, '-1e0')}, {real('hi', 3, '-1e0')}), 1) AS hi FROM {tag}_cut) WHERE lo <= hi",
        f"{tag}_whole": f"""
SELECT road_id, piece, r, bool_and(lo <= reach + 1e-9) AND max(hi) >= 1 - 1e-9 AS is_inside
FROM (SELECT *, coalesce(max(hi) OVER (PARTITION BY road_id, piece, r ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS reach FROM {tag}_parts) GROUP BY 1, 2, 3""",
        f"{tag}_score": f"SELECT r AS radius_m, count(*) FILTER (coalesce(is_inside, false)) AS n_inside, count(*) AS n_total FROM (SELECT road_id, piece, r FROM {lines}, (VALUES (2e0), (5e0), (7e0)) z(r)) LEFT JOIN {tag}_whole USING (road_id, piece, r) GROUP BY 1",
    }


TRUTH = {"truth": "SELECT a.road_id, a.x AS ux, a.y AS uy, b.x AS vx, b.y AS vy FROM true_vertices a JOIN true_vertices b ON a.road_id = b.road_id AND b.vertex_no = a.vertex_no + 1"}
W_TABLE = W_REFINED | TRUTH | {"result_lines": "SELECT * FROM (SELECT road_id, prof_no AS piece, x AS ax, y AS ay, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM vertices WINDOW w AS (PARTITION BY road_id ORDER BY prof_no)) WHERE bx IS NOT NULL"} | buffers("result_lines", "r") | buffers("pieces", "p")
TABLE = "SELECT 'result' AS map, radius_m, n_inside, n_total, round(n_inside / n_total, 6) AS share FROM r_score UNION ALL SELECT 'prior', radius_m, n_inside, n_total, round(n_inside / n_total, 6) FROM p_score"
SQL["buffer_table"] = chain(W_TABLE, TABLE)
SQL["buffer_pivot"] = chain(W_TABLE, f"SELECT map, max(share) FILTER (radius_m = 2) AS within_2, max(share) FILTER (radius_m = 5) AS within_5, max(share) FILTER (radius_m = 7) AS within_7 FROM ({TABLE}) GROUP BY map")


def nearest(points: str) -> str:
    """Distance of each point (road_id, prof_no, x, y) to the true line of its road."""
    t = "greatest(0, least(1, ((x - ux) * (vx - ux) + (y - uy) * (vy - uy)) / ((vx - ux) * (vx - ux) + (vy - uy) * (vy - uy))))"
    return f"SELECT road_id, prof_no, min(sqrt((x - ux - t * (vx - ux)) ** 2 + (y - uy - t * (vy - uy)) ** 2)) AS d FROM (SELECT *, {t} AS t FROM {points} JOIN truth USING (road_id)) GROUP BY 1, 2"


PRIOR_POINTS = "(SELECT road_id, prof_no, px AS x, py AS y FROM profiles)"
SQL["worse_than_prior"] = chain(W_REFINED | TRUTH | {"new_d": nearest("(SELECT road_id, prof_no, x, y FROM vertices WHERE NOT from_prior)"), "old_d": nearest(PRIOR_POINTS)}, """
SELECT v.n > 16 AS many, coalesce(c.class_no, 0) AS class_no, count(*) AS n_vertices, count(*) FILTER (a.d > b.d) AS n_worse
FROM new_d a JOIN old_d b USING (road_id, prof_no) JOIN vertices v USING (road_id, prof_no) LEFT JOIN classes c USING (road_id) GROUP BY 1, 2""")


SQL["failure_causes"] = chain(W_REFINED | TRUTH | {"new_d": nearest("(SELECT road_id, prof_no, x, y FROM vertices WHERE NOT from_prior)"), "old_d": nearest(PRIOR_POINTS)}, """
SELECT CASE WHEN class_no IS NOT NULL AND v.n <= 16 THEN 'few traces near a neighbour' WHEN b.d > 5 THEN 'wrong prior' ELSE 'neither' END AS cause, count(*) AS n_vertices, count(*) FILTER (a.d > 5) AS n_wrong, round(avg(a.d), 4) AS mean_new_m, round(avg(b.d), 4) AS mean_old_m
FROM new_d a JOIN old_d b USING (road_id, prof_no) JOIN vertices v USING (road_id, prof_no) LEFT JOIN classes c USING (road_id) GROUP BY 1""")
SQL["sigma_by_traces"] = chain(W_REFINED, """
SELECT bucket, count(*) AS n_vertices, round(avg(sigma_m), 4) AS sigma_m, round(avg(stderr_m), 4) AS stderr_m
FROM (SELECT *, unnest([cast((n > 4)::int + (n > 8)::int + (n > 16)::int + (n > 32)::int AS bigint), -1]) AS bucket FROM vertices WHERE NOT from_prior) GROUP BY 1""")


def placed(src: str) -> str:
    return f"SELECT p.road_id, p.prof_no, px + coalesce(o, 0) * ty AS x, py - coalesce(o, 0) * tx AS y FROM profiles p LEFT JOIN (SELECT road_id, prof_no, avg(offset_m) AS o FROM {src} GROUP BY 1, 2) USING (road_id, prof_no)"


MIXED = f"SELECT * FROM (SELECT *, avg(offset_m) OVER w AS m, stddev_samp(offset_m) OVER w AS sd FROM own WINDOW w AS (PARTITION BY road_id, prof_no)) WHERE sd IS NULL OR sd = 0 OR abs(offset_m - m) <= {Z} * sd"
SQL["rmse_by_method"] = chain(
    W_REFINED | TRUTH | {"mixed": MIXED, "v_mean": placed("kept"), "v_trim": placed("inliers"), "v_mixed": placed("mixed")},
    " UNION ALL ".join(f"SELECT '{n}' AS method, round(sqrt(avg(d * d)), 4) AS rmse_m FROM ({nearest(p)})" for n, p in (("prior", PRIOR_POINTS), ("mean", "v_mean"), ("trimmed", "v_trim"), ("unseparated", "v_mixed"))),
)

# Junctions.

SQL["junction_exits"] = chain(W, "SELECT node_id, in_road, out_road, movement FROM true_exits")


def paths(number: str) -> dict[str, str]:
    return {
        "driven": f"SELECT * FROM (SELECT *, max(prof_no) OVER w > min(prof_no) OVER w AS far FROM own JOIN (SELECT road_id FROM roads WHERE from_node IS NOT NULL AND to_node IS NOT NULL) USING (road_id) WINDOW w AS (PARTITION BY trace_id, {number}, road_id)) WHERE far",
        "visits": f"SELECT * FROM (SELECT *, lag(road_id) OVER w AS was FROM driven WINDOW w AS (PARTITION BY trace_id, {number} ORDER BY seg_no, part, road_id, prof_no)) WHERE was IS NULL OR was <> road_id",
        "moves": f"SELECT road_id AS in_road, cosa < 0 AS in_rev, lead(road_id) OVER (PARTITION BY trace_id, {number} ORDER BY seg_no, part, road_id, prof_no) AS out_road FROM visits",
        "taken": "SELECT in_road, in_rev, out_road, count(*) AS n FROM moves WHERE out_road IS NOT NULL GROUP BY 1, 2, 3",
        "turned": """
SELECT node_id, in_road, cast(coalesce(sum(n) FILTER (movement = 'straight'), 0) AS bigint) AS n_straight, cast(coalesce(sum(n) FILTER (movement = 'left'), 0) AS bigint) AS n_left, cast(coalesce(sum(n) FILTER (movement = 'right'), 0) AS bigint) AS n_right,
       bool_or(movement = 'straight') AS has_straight, bool_or(movement = 'left') AS has_left, bool_or(movement = 'right') AS has_right, count(*) AS n_exits
FROM true_exits LEFT JOIN taken USING (in_road, in_rev, out_road) GROUP BY 1, 2""",
    }


SQL["turn_counts"] = chain(W_OWN | paths("gap_no"), "SELECT node_id, in_road, n_straight, n_left, n_right FROM turned")
SQL["turn_counts_as_cut"] = chain(W_OWN | paths("trip_no"), "SELECT cast(sum(n_straight) AS bigint) AS n_straight, cast(sum(n_left) AS bigint) AS n_left, cast(sum(n_right) AS bigint) AS n_right FROM turned")
SQL["turn_verdicts"] = chain(W_OWN | paths("gap_no") | {"t": "SELECT *, n_straight + n_left + n_right AS n, greatest(n_straight, n_left, n_right) = n_straight + n_left + n_right AS one FROM turned"}, """
SELECT node_id, in_road, concat_ws(',', CASE WHEN n > 0 AND n_straight = n THEN 'ONLY_STRAIGHT' END, CASE WHEN n > 0 AND n_left = n THEN 'ONLY_LEFT' END, CASE WHEN n > 0 AND n_right = n THEN 'ONLY_RIGHT' END,
       CASE WHEN n > 0 AND NOT one AND has_straight AND n_straight = 0 AND n_left > 0 AND n_right > 0 THEN 'BAN_STRAIGHT' END, CASE WHEN n > 0 AND NOT one AND has_left AND n_left = 0 THEN 'BAN_LEFT' END, CASE WHEN n > 0 AND NOT one AND has_right AND n_right = 0 THEN 'BAN_RIGHT' END) AS verdicts,
       n_exits = 1 AND n > 0 AS trivial FROM t""")
PLANTED = """
SELECT node_id, in_road, CASE WHEN count(*) FILTER (used) = 1 THEN 'ONLY_' || upper(max(movement) FILTER (used))
       ELSE concat_ws(',', CASE WHEN bool_or(movement = 'straight' AND NOT used) AND bool_or(movement = 'left' AND used) AND bool_or(movement = 'right' AND used) THEN 'BAN_STRAIGHT' END, CASE WHEN bool_or(movement = 'left' AND NOT used) THEN 'BAN_LEFT' END, CASE WHEN bool_or(movement = 'right' AND NOT used) THEN 'BAN_RIGHT' END) END AS expected
FROM (SELECT p.node_id, p.in_road, p.movement, a.out_road IS NOT NULL AS used FROM true_exits p LEFT JOIN allowed a ON a.in_road = p.in_road AND a.in_rev = p.in_rev AND a.out_road = p.out_road) GROUP BY 1, 2"""
SQL["turn_recovery"] = f"SELECT count(*) AS n_approaches, count(*) FILTER (verdicts = expected) AS n_right, count(*) FILTER (verdicts <> '') AS n_verdicts FROM ({SQL['turn_verdicts']}) JOIN ({chain(W, PLANTED)}) USING (node_id, in_road)"
SQL["oneway_inferred"] = chain(W_FOUND, f"""
SELECT *, least(n_forward, n_backward) <= 0 AND n_forward + n_backward >= 3 AS oneway
FROM (SELECT road_id, count(DISTINCT CASE WHEN cosa > 0 THEN (trace_id, trip_no) END) AS n_forward, count(DISTINCT CASE WHEN cosa < 0 THEN (trace_id, trip_no) END) AS n_backward
      FROM (SELECT *, max(prof_no) OVER w > min(prof_no) OVER w AS far FROM found WHERE {ok(20, False)} WINDOW w AS (PARTITION BY trace_id, trip_no, road_id)) WHERE far GROUP BY 1)""")

# Direct crossings.

TRIMS = {
    "normal": f"SELECT * FROM (SELECT *, avg(o) OVER w AS m, stddev_samp(o) OVER w AS s FROM d WINDOW w AS (PARTITION BY road_id, prof_no)) WHERE s IS NULL OR s = 0 OR abs(o - m) <= {Z} * s",
    "none": "SELECT * FROM d",
    "mad": f"SELECT * FROM (SELECT d.*, m, 1.4826 * quantile_cont(abs(o - m), 0.5) OVER (PARTITION BY road_id, prof_no) AS s FROM d JOIN (SELECT road_id, prof_no, quantile_cont(o, 0.5) AS m FROM d GROUP BY 1, 2) USING (road_id, prof_no)) WHERE s = 0 OR abs(o - m) <= {Z} * s",
    "quantile": "SELECT d.* FROM d JOIN (SELECT road_id, prof_no, quantile_cont(o, 0.025) AS lo, quantile_cont(o, 0.975) AS hi FROM d GROUP BY 1, 2) USING (road_id, prof_no) WHERE o BETWEEN lo - 1e-9 AND hi + 1e-9",
}
MOMENTS = "SELECT road_id, prof_no, count(*) AS n, round(avg(o), 6) AS offset_m, round(stddev_samp(o), 6) AS sigma_m, round(stddev_samp(o) / sqrt(count(*)), 6) AS stderr_m FROM i GROUP BY 1, 2"
DO = {"d": f"SELECT *, offset_out_m AS o FROM ({D})"}
for name, text in TRIMS.items():
    SQL[f"trim_{name}"] = chain(DO | {"i": text}, MOMENTS)
STEPS = {"b0": "SELECT *, -1e300 AS lo, 1e300 AS hi FROM d"}
for k in range(5):
    STEPS[f"m{k}"] = f"SELECT *, avg(CASE WHEN o BETWEEN lo AND hi THEN o END) OVER w AS m, stddev_samp(CASE WHEN o BETWEEN lo AND hi THEN o END) OVER w AS s FROM b{k} WINDOW w AS (PARTITION BY road_id, prof_no)"
    STEPS[f"b{k + 1}"] = f"SELECT * EXCLUDE (lo, hi, m, s), CASE WHEN s > 0 THEN m - {Z} * s ELSE lo END AS lo, CASE WHEN s > 0 THEN m + {Z} * s ELSE hi END AS hi FROM m{k}"
SQL["trim_iterated"] = chain(DO | STEPS | {"i": "SELECT * FROM b5 WHERE o BETWEEN lo AND hi"}, MOMENTS)

LANES = "cast(CASE WHEN 2 * sigma < 5.5 THEN 1 ELSE {f}(2 * sigma / 3.5{h}) END AS bigint)".format
ROUND = LANES(f="floor", h=" + 0.5")
RESIDUAL = "SELECT road_id, lanes_true, sum(k) AS n, sum(s) / sum(k) AS mean, sqrt(greatest(sum(q - s * s / k) / (sum(k) - count(*)), 0)) AS sigma FROM (SELECT road_id, lanes_true, prof_no, count(*) AS k, sum(offset_m) AS s, sum(offset_m * offset_m) AS q FROM {src} GROUP BY 1, 2, 3) GROUP BY 1, 2".format
SQL["lane_counts"] = chain({"d": D, "g": RESIDUAL(src="d"), "t": "SELECT road_id, count(DISTINCT trip_id) AS n_traces FROM d GROUP BY 1"}, f"""
SELECT road_id, lanes_true, cast(n AS bigint) AS n, round(mean, 6) AS mean_m, round(sigma, 6) AS sigma_m, round(2 * sigma, 6) AS width_m, {ROUND} AS lanes, n_traces, n_traces > 16 AS reliable FROM g JOIN t USING (road_id)""")
YEARLY = {"d": D, "y": "SELECT road_id, prof_no, batch_year, lanes_true, count(*) AS n, stddev_samp(offset_m) AS sigma FROM d GROUP BY 1, 2, 3, 4 HAVING count(*) > 1"}
SQL["lane_accuracy"] = chain(YEARLY | {"l": f"SELECT *, {ROUND} AS lanes, n > 16 AS reliable FROM y"}, "SELECT reliable, count(*) AS n_roads, count(*) FILTER (lanes = lanes_true) AS n_right, round(count(*) FILTER (lanes = lanes_true) / count(*), 6) AS share FROM l GROUP BY ROLLUP (reliable)")
SQL["lane_rounding"] = chain(YEARLY, " UNION ALL ".join(f"SELECT count(*) FILTER ({e} = lanes_true) AS n_right, count(*) AS n, '{n}' AS rounding FROM y" for n, e in (("round", ROUND), ("floor", LANES(f="floor", h="")), ("ceil", LANES(f="ceil", h="")))))
SQL["lane_error"] = chain(YEARLY | {"l": f"SELECT *, {ROUND} AS lanes, cast((n > 4)::int + (n > 8)::int + (n > 16)::int + (n > 32)::int AS bigint) AS bucket FROM y"}, "SELECT bucket, count(*) AS n, round(avg(abs(lanes - lanes_true)), 6) AS mean_error, count(*) FILTER (lanes = lanes_true) AS n_right FROM l GROUP BY 1")
SQL["lane_pooling"] = chain({"d": D, "g": RESIDUAL(src="d")}, """
SELECT road_id, 'residual' AS pool, round(sigma, 6) AS sigma_m FROM g UNION ALL SELECT road_id, 'raw', round(stddev_samp(offset_m), 6) FROM d GROUP BY 1
UNION ALL SELECT road_id, 'mean_sigma', round(avg(sd), 6) FROM (SELECT road_id, prof_no, stddev_samp(offset_m) AS sd FROM d GROUP BY 1, 2) GROUP BY 1""")
TRIMMED = f"SELECT * FROM (SELECT *, avg(offset_m) OVER w AS m, stddev_samp(offset_m) OVER w AS s FROM d WINDOW w AS (PARTITION BY road_id, prof_no)) WHERE s IS NULL OR s = 0 OR abs(offset_m - m) <= {Z} * s"
SQL["lane_sigma_source"] = chain({"d": D, "t": TRIMMED, "g": RESIDUAL(src="d"), "h": RESIDUAL(src="t"), "h2": "SELECT * EXCLUDE (sigma), sigma / 0.8711 AS sigma FROM h"}, " UNION ALL ".join(f"SELECT count(*) FILTER ({ROUND} = lanes_true) AS n_right, count(*) AS n, round(avg(sigma), 6) AS sigma_m, '{n}' AS source FROM {t}" for n, t in (("raw", "g"), ("trimmed", "h"), ("corrected", "h2"))))
SQL["lane_histogram"] = chain({"d": D}, "SELECT road_id, cast(floor(offset_m / 0.5) AS bigint) AS bin, count(*) AS n FROM d GROUP BY 1, 2")


def close(speed: str = "speed_kmh") -> dict[str, str]:
    return {"d": D, "close": f"SELECT road_id, prof_no, nid AS pid, own, offset2_m AS offset_m, {speed} AS speed_kmh FROM d"}


SCORE = "SELECT {more}count(*) FILTER (hit) AS n_kept, count(*) FILTER (own) AS n_own, count(*) FILTER (hit AND own) AS n_good, round(count(*) FILTER (hit AND own) / nullif(count(*) FILTER (hit), 0), 6) AS precision, round(count(*) FILTER (hit AND own) / nullif(count(*) FILTER (own), 0), 6) AS recall{last} FROM {src}".format
FUZZY = close() | fuzzy("close")
SQL["fcm_profiles"] = chain(FUZZY, "SELECT road_id, prof_no, pid, round(u_end, 6) AS u_end FROM member")
SQL["fcm_expression"] = chain(FUZZY, "SELECT road_id, prof_no, count(*) AS n, round(sum(u_end), 4) AS weight_end FROM member GROUP BY 1, 2")
SQL["fcm_selected"] = chain(FUZZY, "SELECT road_id, prof_no, count(*) AS n, round(avg(offset_m), 6) AS offset_m, round(avg(speed_kmh), 6) AS speed_kmh FROM member WHERE u_end > 0.5 GROUP BY 1, 2")
SQL["fcm_quality"] = chain(FUZZY, SCORE(more="", last="", src="(SELECT own, u_end > 0.5 AS hit FROM member)"))
SQL["membership_sweep"] = chain(FUZZY, SCORE(more="cut, ", last="", src="(SELECT own, round(u_end, 6) > cut AS hit, cut FROM member, (VALUES (0.5e0), (0.6e0), (0.7e0), (0.8e0), (0.9e0)) t(cut)) GROUP BY cut"))
SQL["fcm_velocity_ablation"] = " UNION ALL ".join("SELECT * FROM (" + chain(close(s) | fuzzy("close", speed=f), SCORE(more="", last=f", '{n}' AS features", src="(SELECT own, round(u_end, 6) > 0.5 AS hit FROM member)")) + ")" for n, s, f in (("location", "speed_kmh", False), ("speeds differ", "speed_kmh", True), ("speeds equal", "speed_same_kmh", True)))
SQL["kmeans_profiles"] = chain(close() | fuzzy("close", hard=True), SCORE(more="", last="", src="(SELECT own, u_end > 0.5 AS hit FROM member)"))
SQL["incremental_merge"] = chain({"d": D}, "SELECT road_id, prof_no, count(*) AS n, round(sum(offset_m), 4) AS s_o, round(sum(offset_m * offset_m), 4) AS ss_o, round(sum(speed_kmh), 4) AS s_v, round(sum(speed_kmh * speed_kmh), 4) AS ss_v, count(DISTINCT floor(offset_m / 0.25)) AS n_bins FROM d GROUP BY 1, 2")
SQL["incremental_vertices"] = chain({"d": D, "e": "SELECT road_id, prof_no, avg(offset_m) OVER w AS m, stddev_samp(offset_m) OVER w AS s, (floor(offset_m / 0.25) + 0.5) * 0.25 AS mid FROM d WINDOW w AS (PARTITION BY road_id, prof_no)"}, f"SELECT road_id, prof_no, count(*) AS n, round(avg(mid), 6) AS offset_m, round(stddev_samp(mid), 6) AS sigma_m FROM e WHERE s IS NULL OR s = 0 OR abs(mid - m) <= {Z} * s GROUP BY 1, 2")

CHANCE = f"cast((((pid % {fcm.PRIME}) + {fcm.PRIME}) % {fcm.PRIME} * {fcm.SPREAD} + {{seed}} * 104729) % {fcm.PRIME} AS bigint)"
HIT = "(SELECT own, round(u_end, 6) > 0.5 AS hit FROM member)"
SQL["fcm_init_ablation"] = " UNION ALL ".join(
    "SELECT * FROM (" + chain(close() | fuzzy("close", rounds=rounds, order=f"{CHANCE.format(seed=seed)}, pid" if how == "random" else "f_o, pid", start=f"{CHANCE.format(seed=seed)} / {fcm.PRIME}e0" if how == "coefficients" else None), SCORE(more="", last=f", '{name}' AS init, {rounds} AS rounds", src=HIT)) + ")"
    for name, how, seed in (("ends", "ends", 0), ("random 1", "random", 1), ("random 2", "random", 2), ("coefficients 1", "coefficients", 1)) for rounds in (1, 3, 25)
)
SQL["fcm_fuzzifier"] = " UNION ALL ".join("SELECT * FROM (" + chain(close() | fuzzy("close", m=m), f"SELECT {m!r} AS m, road_id, prof_no, count(*) AS n, round(sum(u_end), 3) AS weight_end FROM member GROUP BY 2, 3") + ")" for m in (1.5, 3.0))
SQL["fcm_stopped"] = chain(close() | fuzzy("close", tol=1e-3, rounds=100), "SELECT road_id, prof_no, count(*) AS n, round(sum(u_end), 4) AS weight_end, round(max(c_start), 4) AS c_start, round(max(c_end), 4) AS c_end FROM member GROUP BY 1, 2")


def cells(src: str, more: str = "", keep: str = "") -> str:
    """Quarter metres and whole km/h of ``src`` with their counts, at their middles."""
    return f"SELECT road_id, prof_no{keep}, bin_v AS pid, (bin_o + 0.5e0) * 0.25e0 AS offset_m, bin_v + 0.5e0 AS speed_kmh, count(*) AS n FROM (SELECT *, cast(floor(offset_m / 0.25) AS bigint) AS bin_o, cast(floor(speed_kmh) AS bigint) AS bin_v FROM {src}) {more} GROUP BY road_id, prof_no{keep}, bin_o, bin_v"


BINNED = "SELECT road_id, prof_no, cast(sum(n) AS bigint) AS n, round(sum(n * u_end), 4) AS weight_end, round(max(c_start), 4) AS c_start, round(max(c_end), 4) AS c_end FROM member GROUP BY 1, 2"
SQL["fcm_binned"] = SQL["incremental_cells"] = chain(close() | {"cells": cells("close")} | fuzzy("cells", weight="n"), BINNED)


def after(batch: int) -> dict[str, str]:
    """The map that all batches up to this one give: cells merged, close roads told apart, trimmed, scored."""
    t = f"_{batch}"
    return {
        f"cells{t}": cells("own LEFT JOIN classes USING (road_id)", f"WHERE trace_id % 3 <= {batch}", ", class_no"),
        **fuzzy(f"(SELECT * FROM cells{t} WHERE class_no IS NOT NULL)", weight="n", tag=t),
        f"kept{t}": f"SELECT road_id, prof_no, offset_m, n FROM cells{t} WHERE class_no IS NULL UNION ALL SELECT road_id, prof_no, offset_m, n FROM member{t} WHERE CASE WHEN class_no IN (1, 3) THEN u_end ELSE 1 - u_end END > 0.5",
        f"inliers{t}": f"""
SELECT * FROM (SELECT *, sum(n * offset_m) OVER w / sum(n) OVER w AS m, sqrt(greatest((sum(n * offset_m * offset_m) OVER w - (sum(n * offset_m) OVER w) * (sum(n * offset_m) OVER w) / sum(n) OVER w) / nullif(sum(n) OVER w - 1, 0), 0)) AS sd
               FROM kept{t} WINDOW w AS (PARTITION BY road_id, prof_no)) WHERE sd IS NULL OR sd = 0 OR abs(offset_m - m) <= {Z} * sd""",
        f"vertices{t}": f"""
SELECT p.road_id, p.prof_no, px + coalesce(o, 0) * ty AS x, py - coalesce(o, 0) * tx AS y, sd, k FROM profiles p LEFT JOIN (
  SELECT road_id, prof_no, sum(n) AS k, sum(n * offset_m) / sum(n) AS o, CASE WHEN sum(n) > 1 THEN sqrt(greatest((sum(n * offset_m * offset_m) - sum(n * offset_m) * sum(n * offset_m) / sum(n)) / nullif(sum(n) - 1, 0), 0)) END AS sd FROM inliers{t} GROUP BY 1, 2) USING (road_id, prof_no)""",
        f"lines{t}": f"SELECT * FROM (SELECT road_id, prof_no AS piece, x AS ax, y AS ay, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM vertices{t} WINDOW w AS (PARTITION BY road_id ORDER BY prof_no)) WHERE bx IS NOT NULL",
        **buffers(f"lines{t}", f"b{batch}"),
    }


SQL["incremental_map"] = chain(
    W_OWN | W_CLASSES | TRUTH | after(0) | after(1) | after(2),
    " UNION ALL ".join(f"SELECT {b + 1} AS batch, radius_m, n_inside, n_total, round(n_inside / n_total, 6) AS share, n_crossings, sigma_m FROM b{b}_score, (SELECT cast(sum(k) AS bigint) AS n_crossings, round(avg(sd), 3) AS sigma_m FROM vertices_{b})" for b in range(3)),
)

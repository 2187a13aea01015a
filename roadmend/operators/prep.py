"""From raw fixes to clean trip links with speeds. One window per trace serves all steps, so fixes are shuffled once."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmend.config import Cleaning
from roadmend.functions import geo


def order_fixes(fixes: DataFrame, trace: str = "trace_id", ts: str = "ts", tie: str = "seq") -> DataFrame:
    """Adds ``ord``. A fix without a stamp takes the last one before it in logger order, so it stays in its place."""
    logged = Window.partitionBy(trace).orderBy(tie).rowsBetween(Window.unboundedPreceding, 0)
    filled = F.last(ts, ignorenulls=True).over(logged)
    return fixes.withColumn("_ts", filled).withColumn("ord", F.row_number().over(Window.partitionBy(trace).orderBy("_ts", tie)).cast("long")).drop("_ts")


def link_fixes(fixes: DataFrame, trace: str = "trace_id", order: str = "ord") -> DataFrame:
    """Links each fix with the one before it: ends, length and heading. Links without length are left out."""
    w = Window.partitionBy(trace).orderBy(order)
    out = fixes.withColumns({"ax": F.lag("x").over(w), "ay": F.lag("y").over(w)}).withColumnsRenamed({"x": "bx", "y": "by"})
    dx, dy = F.col("bx") - F.col("ax"), F.col("by") - F.col("ay")
    return out.withColumns({"len_m": geo.distance(dx, dy), "heading_deg": geo.heading(dx, dy)}).where("len_m > 0")


def cut_flags(links: DataFrame, cfg: Cleaning = Cleaning(), trace: str = "trace_id", order: str = "ord") -> DataFrame:
    """``is_gap`` where a link is too long to be one, ``is_turn`` where it turns too far from the link before."""
    before = F.lag("heading_deg").over(Window.partitionBy(trace).orderBy(order))
    gap = F.col("len_m") > cfg.max_gap_m if "gap" in cfg.rules else F.lit(False)
    links = links.withColumn("is_gap", gap)
    if cfg.reset_heading:
        cut = F.lag("is_gap", 1, False).over(Window.partitionBy(trace).orderBy(order))
        before = F.when(~cut, before)
    turn = F.coalesce(F.abs(geo.wrapped(F.col("heading_deg") - before)) > cfg.max_turn_deg, F.lit(False)) if "turn" in cfg.rules else F.lit(False)
    return links.withColumn("is_turn", turn)


def split_trips(links: DataFrame, cfg: Cleaning = Cleaning(), trace: str = "trace_id", order: str = "ord") -> DataFrame:
    """Adds gap_no, trip_no and seg_no and drops the links that jump. A turn cuts at its vertex, which both trips keep."""
    flagged = cut_flags(links, cfg, trace, order)
    running = Window.partitionBy(trace).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    out = flagged.withColumns({
        "gap_no": F.sum(F.col("is_gap").cast("long")).over(running),
        "trip_no": F.sum((F.col("is_gap") | F.col("is_turn")).cast("long")).over(running),
        "seg_no": F.row_number().over(Window.partitionBy(trace).orderBy(order)).cast("long"),
    })
    return out.where(~F.col("is_gap"))


def drop_short(links: DataFrame, min_links: int = 1, trace: str = "trace_id") -> DataFrame:
    """Leaves out trips of fewer links."""
    n = F.count("*").over(Window.partitionBy(trace, "trip_no"))
    return links.withColumn("_n", n).where(F.col("_n") >= min_links).drop("_n")


def derive_speed(links: DataFrame, cap_kmh: float | Column = 250.0, base_s: float | Column = 1.0) -> DataFrame:
    """Adds interval_s and speed_kmh: where the usual interval gives more than the cap, the least whole number of seconds more that gives less."""
    cap, base = (x if isinstance(x, Column) else F.lit(float(x)) for x in (cap_kmh, base_s))
    metres = F.col("len_m") * 3.6
    longer = base + F.greatest(F.lit(1.0), F.floor(metres / cap - base) + 1.0)
    out = links.withColumn("interval_s", F.when(metres / base <= cap, base).otherwise(longer))
    return out.withColumn("speed_kmh", metres / F.col("interval_s"))


def derive_speed_iterative(links: DataFrame, cap_kmh: float = 250.0, base_s: float = 1.0, most: int = 200) -> DataFrame:
    """The same by trying one second more after another; for tests."""
    metres = F.col("len_m") * 3.6
    tries = F.filter(F.sequence(F.lit(1), F.lit(most)), lambda k: metres / (k + base_s) < cap_kmh)
    interval = F.when(metres / base_s <= cap_kmh, F.lit(base_s)).otherwise(F.element_at(tries, 1) + base_s)
    return links.withColumn("interval_s", interval).withColumn("speed_kmh", metres / F.col("interval_s"))


def recorded_interval(fixes: DataFrame, trace: str = "trace_id", order: str = "ord", ts: str = "ts") -> DataFrame:
    """Adds ``base_s``: the seconds since the fix before, or 1 where a stamp is missing."""
    before = F.lag(ts).over(Window.partitionBy(trace).orderBy(order))
    seconds = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(before.cast("timestamp"))
    return fixes.withColumn("base_s", F.when(seconds > 0, seconds / 1e6).otherwise(1.0))


def trip_speed(links: DataFrame, how: str = "segment", trace: str = "trace_id") -> DataFrame:
    """``trip_kmh``: the link's own speed, or the mean of its trip."""
    mean = F.avg("speed_kmh").over(Window.partitionBy(trace, "trip_no"))
    return links.withColumn("trip_kmh", mean if how == "trip_mean" else F.col("speed_kmh"))


def speed_bins(links: DataFrame, edges: list[float]) -> DataFrame:
    """Links per shade: 0 is the slowest class, darkest on a map."""
    shade = sum((F.when(F.col("speed_kmh") >= e, 1).otherwise(0) for e in edges), F.lit(0))
    return links.groupBy("zone", shade.cast("long").alias("shade")).agg(F.count("*").alias("n"), F.round(F.avg("speed_kmh"), 6).alias("mean_kmh"))


def clean(fixes: DataFrame, cfg: Cleaning = Cleaning(), cap: float | Column | None = None, base_s: float | Column | None = None) -> DataFrame:
    """All steps: ordered, linked, cut, with speeds."""
    links = split_trips(link_fixes(order_fixes(fixes)), cfg)
    return derive_speed(links, cfg.cap_kmh if cap is None else cap, cfg.base_s if base_s is None else base_s)


def zone_cap(cfg: Cleaning = Cleaning(), zone: str = "zone") -> Column:
    return F.when(F.col(zone) == "urban", cfg.urban_cap_kmh).otherwise(cfg.cap_kmh)


def cleaning_report(fixes: DataFrame, cfg: Cleaning = Cleaning()) -> DataFrame:
    """Counts before and after cleaning."""
    links = cut_flags(link_fixes(order_fixes(fixes)), cfg)
    kept = split_trips(link_fixes(order_fixes(fixes)), cfg)
    raw = links.agg(F.count("*").alias("n_links"), F.count_distinct("trace_id").alias("n_trips"), F.round(F.sum("len_m"), 3).alias("metres"), F.count_if("is_gap").alias("n_gaps"), F.count_if("is_turn").alias("n_turns"))
    after = kept.agg(F.count("*").alias("n_links"), F.count_distinct("trace_id", "trip_no").alias("n_trips"), F.round(F.sum("len_m"), 3).alias("metres"), F.lit(0).cast("long").alias("n_gaps"), F.count_if("is_turn").alias("n_turns"))
    return raw.withColumn("stage", F.lit("raw")).unionByName(after.withColumn("stage", F.lit("clean")))

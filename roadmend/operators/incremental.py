"""Running statistics of profiles that merge: new traces cost their own crossings, never the history.

Two tables carry the state: moments (road_id, prof_no, n, s_o, ss_o, s_v, ss_v, bins), where bins maps quarter metres to counts, and cells (road_id, prof_no, bin_o, bin_v, n)
for profiles whose traces have to be told apart again with each batch. Offsets are kept in the frame of the profile that they were measured on.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadmend.config import Clustering
from roadmend.operators import fcm

KEYS = ["road_id", "prof_no"]
BIN_M = 0.25
SUMS = ["n", "s_o", "ss_o", "s_v", "ss_v"]


def to_state(crossings: DataFrame, offset: str = "offset_m", speed: str = "speed_kmh", bin_m: float = BIN_M, keys: list[str] = KEYS) -> DataFrame:
    """The state of one batch; a profile has as many bins as fit its width."""
    o, v = F.col(offset), F.col(speed)
    binned = crossings.groupBy(*keys, F.floor(o / bin_m).cast("int").alias("bin")).agg(F.count("*").alias("n"), F.sum(o).alias("s_o"), F.sum(o * o).alias("ss_o"), F.sum(v).alias("s_v"), F.sum(v * v).alias("ss_v"))
    return _packed(binned, keys)


def _packed(binned: DataFrame, keys: list[str]) -> DataFrame:
    bins = F.map_from_entries(F.array_sort(F.collect_list(F.struct("bin", "n"))))
    return binned.groupBy(*keys).agg(*(F.sum(c).alias(c) for c in SUMS), bins.alias("bins"))


def merge(state: DataFrame, batch: DataFrame, keys: list[str] = KEYS) -> DataFrame:
    """The sum of two states; the order of batches can't matter."""
    add = lambda a, b: F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))
    bins = F.collect_list("bins")
    all_bins = F.aggregate(F.slice(bins, 2, F.size(bins)), bins[0], add)
    return state.unionByName(batch).groupBy(*keys).agg(*(F.sum(c).alias(c) for c in SUMS), all_bins.alias("bins"))


def to_vertices(state: DataFrame, z: float | None = 1.959964, bin_m: float = BIN_M) -> DataFrame:
    """(keys, n, offset_m, sigma_m): exact moments, or those of the bins within ``z`` deviations, which is right to half a bin."""
    mean = F.col("s_o") / F.col("n")
    sd = F.sqrt(F.greatest(F.try_divide(F.col("ss_o") - F.col("s_o") * F.col("s_o") / F.col("n"), F.col("n") - 1), F.lit(0.0)))
    base = state.select(*KEYS, "n", mean.alias("offset_m"), sd.alias("sigma_m"), "bins")
    if z is None:
        return base.drop("bins")
    mid = (F.col("bin") + 0.5) * bin_m
    cells = base.select(*KEYS, F.col("offset_m").alias("m"), F.col("sigma_m").alias("s"), F.explode("bins").alias("bin", "k"))
    kept = cells.where(F.col("s").isNull() | (F.col("s") == 0) | (F.abs(mid - F.col("m")) <= z * F.col("s")))
    sums = kept.groupBy(*KEYS).agg(F.sum("k").alias("n"), F.sum(F.col("k") * mid).alias("so"), F.sum(F.col("k") * mid * mid).alias("q"))
    sd = F.sqrt(F.greatest(F.try_divide(F.col("q") - F.col("so") * F.col("so") / F.col("n"), F.col("n") - 1), F.lit(0.0)))
    return sums.select(*KEYS, "n", (F.col("so") / F.col("n")).alias("offset_m"), sd.alias("sigma_m"))


def to_cells(crossings: DataFrame, offset: str = "offset_m", speed: str = "speed_kmh", bin_m: float = BIN_M, bin_kmh: float = 1.0, keys: list[str] = KEYS) -> DataFrame:
    return crossings.groupBy(*keys, F.floor(F.col(offset) / bin_m).cast("long").alias("bin_o"), F.floor(F.col(speed) / bin_kmh).cast("long").alias("bin_v")).agg(F.count("*").alias("n"))


def merge_cells(state: DataFrame, batch: DataFrame) -> DataFrame:
    return state.unionByName(batch).groupBy(*[c for c in state.columns if c != "n"]).agg(F.sum("n").alias("n"))


def refined(cells: DataFrame, laid: DataFrame, classes: DataFrame, cfg: Clustering = Clustering(), z: float = 1.959964, bin_m: float = BIN_M) -> DataFrame:
    """New vertices from merged cells of all batches: close roads are told apart by clustering the cells, then trimming and means take each cell at its
    middle. The same as from all traces at once, to a cell."""
    state = cells.select(*KEYS, "bin_o", "bin_v", "n").join(fcm.classed(classes), "road_id", "left")
    how = {"rounds": cfg.max_iter, "tol": cfg.tol, "m": cfg.m, "weight": cfg.speed_weight, "init": cfg.init}
    own = fcm.keep_own(fcm.select_cluster(fcm.fit_cells(state, bin_m=bin_m, only="class_no", **how)), cfg.min_membership)
    w = Window.partitionBy(*KEYS)

    def moments(over) -> tuple[Column, Column, Column]:
        n, s, q = (over(F.sum(x)) for x in (F.col("n"), F.col("n") * F.col("offset_m"), F.col("n") * F.col("offset_m") * F.col("offset_m")))
        return n, s / n, F.sqrt(F.greatest(F.try_divide(q - s * s / n, n - 1), F.lit(0.0)))

    _, mean, sd = moments(lambda c: c.over(w))
    kept = own.withColumns({"_m": mean, "_s": F.when(F.sum("n").over(w) > 1, sd)}).where(F.col("_s").isNull() | (F.col("_s") == 0) | (F.abs(F.col("offset_m") - F.col("_m")) <= z * F.col("_s")))
    n, mean, sd = moments(lambda c: c)
    got = laid.join(kept.groupBy(*KEYS).agg(n.alias("n"), mean.alias("o"), F.when(n > 1, sd).alias("sigma_m")), KEYS, "left")
    o = F.coalesce("o", F.lit(0.0))
    return got.select(*KEYS, (F.col("px") + o * F.col("ty")).alias("x"), (F.col("py") - o * F.col("tx")).alias("y"), o.alias("offset_m"), "sigma_m", F.coalesce("n", F.lit(0)).cast("long").alias("n"), F.col("n").isNull().alias("from_prior"))


def advance(roads: DataFrame, vertices: DataFrame) -> DataFrame:
    """The refined map as the next prior map, with the roads' attributes; roads without vertices stay as they were."""
    ordered = F.array_sort(F.collect_list(F.struct("prof_no", "x", "y")))
    new = vertices.groupBy("road_id").agg(F.transform(ordered, lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"))).alias("new"))
    return roads.join(new, "road_id", "left").withColumn("vertices", F.coalesce("new", "vertices")).drop("new")


def tile_of(laid: DataFrame, tile_m: float = 10_000.0) -> DataFrame:
    """Adds the tile by which state tables are partitioned on disk."""
    return laid.withColumn("tile", F.concat_ws("_", F.floor(F.col("px") / tile_m), F.floor(F.col("py") / tile_m)))


def _manifests(spark: SparkSession, path: str) -> list[int]:
    """The batches whose manifest was written to the end, in order."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    at = hadoop(f"{path}/manifest")
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return []
    names = [s.getPath() for s in fs.listStatus(at)]
    return sorted(int(p.getName()[1:]) for p in names if p.getName().startswith("v") and fs.exists(hadoop(p, "_SUCCESS")))


def state_at(spark: SparkSession, path: str, batch: int | None = None) -> DataFrame | None:
    """The state after a batch, by default the last; None before the first. Only the files that its manifest names are read."""
    done = _manifests(spark, path)
    if not done:
        return None
    names = spark.read.parquet(f"{path}/manifest/v{batch or done[-1]}")
    return spark.read.parquet(f"{path}/data").join(names, ["tile", "batch"], "left_semi").drop("batch")


def merge_into(path: str, batch: DataFrame, number: int) -> None:
    """Adds a batch's state, moments or cells, to the table at ``path``.

    The table is kept by tile (one tile where rows have none). A batch reads and writes the tiles that it touches and no others: their merged rows go to a folder of the batch, and a
    manifest then says for each tile which batch wrote it last. A manifest counts when it was written to the end, so a batch that breaks off changes nothing, and a
    batch that is merged already is not merged again.
    """
    spark, done = batch.sparkSession, _manifests(batch.sparkSession, path)
    if done and done[-1] >= number:
        return
    batch = batch if "tile" in batch.columns else batch.withColumn("tile", F.lit("all"))
    touched = batch.select("tile").distinct()
    new = batch
    if done:
        old = state_at(spark, path).join(touched, "tile", "left_semi").select(*batch.columns)
        new = merge(old, batch, ["tile", *KEYS]) if "bins" in batch.columns else merge_cells(old, batch)
    new.repartition("tile", "road_id").sortWithinPartitions("tile", *KEYS).write.mode("overwrite").partitionBy("tile").parquet(f"{path}/data/batch={number}")
    names = spark.read.parquet(f"{path}/data/batch={number}").select("tile").distinct().withColumn("batch", F.lit(number))
    if done:
        before = spark.read.parquet(f"{path}/manifest/v{done[-1]}")
        names = before.join(names, "tile", "left_anti").unionByName(names)
    names.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest/v{number}")

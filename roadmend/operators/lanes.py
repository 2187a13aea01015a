"""Lane counts from the spread of crossings."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadmend.config import Lanes

#: What trimming a normal distribution to its middle 95 % leaves of its deviation.
TRIMMED = 0.8711


def histogram(df: DataFrame, bin_m: float = 0.5, offset: str = "offset_m", by: str = "road_id") -> DataFrame:
    return df.groupBy(by, F.floor(F.col(offset) / bin_m).cast("long").alias("bin")).agg(F.count("*").alias("n"))


def gaussian(df: DataFrame, by: list[str], pool: str = "residual", offset: str = "offset_m", profile: str = "prof_no", sigma_source: str = "raw") -> DataFrame:
    """(by, n, mean_m, sigma_m, skewness, kurtosis) from sums that merge.

    ``residual`` measures about each profile's mean, so a road's bends don't widen it; ``raw`` about the road's; ``mean_sigma`` averages the
    profiles' deviations. ``sigma_source="corrected"`` undoes what trimming took.
    """
    o = F.col(offset)
    factor = 1 / TRIMMED if sigma_source == "corrected" else 1.0
    shape = [F.skewness(o).alias("skewness"), F.kurtosis(o).alias("kurtosis")]
    if pool == "raw":
        out = df.groupBy(*by).agg(F.count("*").alias("n"), F.avg(o).alias("mean_m"), F.stddev_samp(o).alias("sigma_m"), *shape)
    else:
        each = df.groupBy(*by, profile).agg(F.count("*").alias("k"), F.sum(o).alias("s"), F.sum(o * o).alias("q"), F.stddev_samp(o).alias("sd"))
        ss = F.sum(F.col("q") - F.col("s") * F.col("s") / F.col("k"))
        sigma = F.avg("sd") if pool == "mean_sigma" else F.sqrt(F.greatest(F.try_divide(ss, F.sum("k") - F.count("*")), F.lit(0.0)))
        out = each.groupBy(*by).agg(F.sum("k").alias("n"), (F.sum("s") / F.sum("k")).alias("mean_m"), sigma.alias("sigma_m"))
    return out.withColumn("sigma_m", F.col("sigma_m") * factor)


def width(sigma: Column, cfg: Lanes = Lanes()) -> Column:
    return sigma * cfg.sigmas


def count(w: Column, cfg: Lanes = Lanes()) -> Column:
    """One lane below the limit, else the width over a lane's; rounded half up, down, up or not at all."""
    n = w / cfg.lane_w
    n = {"round": lambda: F.floor(n + 0.5), "floor": lambda: F.floor(n), "ceil": lambda: F.ceil(n), "none": lambda: n}[cfg.rounding]()
    return F.when(w < cfg.one_lane_max, F.lit(1)).otherwise(n).cast("double" if cfg.rounding == "none" else "long")


def reliable(n: Column, cfg: Lanes = Lanes()) -> Column:
    return n > cfg.min_traces


def estimate(df: DataFrame, by: list[str], cfg: Lanes = Lanes(), traces: Column | None = None, **pooling: str) -> DataFrame:
    """(by, n, sigma_m, width_m, lanes, n_traces, reliable)."""
    out = gaussian(df, by, **pooling)
    if traces is not None:
        out = out.join(df.groupBy(*by).agg(traces.alias("n_traces")), by)
    else:
        out = out.withColumn("n_traces", F.col("n"))
    out = out.withColumn("width_m", width(F.col("sigma_m"), cfg))
    return out.withColumns({"lanes": count(F.col("width_m"), cfg), "reliable": reliable(F.col("n_traces"), cfg)})


def mixture(df: DataFrame, k_max: int = 4, by: str = "road_id", offset: str = "offset_m", lane_w: float = 3.5, rounds: int = 50, cell_m: float = 0.25) -> DataFrame:
    """A baseline: evenly spaced Gaussians, one per lane, fitted by expectation and maximisation; the number with the least BIC is the lane count.
    Offsets are binned first, so a road's group is bounded."""
    bins = df.groupBy(by, F.floor(F.col(offset) / cell_m).cast("long").alias("bin")).agg(F.count("*").alias("n"))

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        x, n = (pdf["bin"].to_numpy(float) + 0.5) * cell_m, pdf["n"].to_numpy(float)
        best = (np.inf, 1)
        for k in range(1, k_max + 1):
            at = (np.arange(k) - (k - 1) / 2) * lane_w
            mean, sd, share = float(np.average(x, weights=n)), max(1.0, float(np.sqrt(np.cov(x, fweights=n.astype(int)))) / k if n.sum() > 1 else 1.0), np.full(k, 1 / k)
            for _ in range(rounds):
                p = share * np.exp(-0.5 * ((x[:, None] - mean - at) / sd) ** 2) / sd + 1e-300
                r = p / p.sum(axis=1, keepdims=True)
                w = r * n[:, None]
                share, mean = w.sum(axis=0) / n.sum(), float((w * (x[:, None] - at)).sum() / n.sum())
                sd = max(0.2, float(np.sqrt((w * (x[:, None] - mean - at) ** 2).sum() / n.sum())))
            p = share * np.exp(-0.5 * ((x[:, None] - mean - at) / sd) ** 2) / sd + 1e-300
            bic = -2 * float((n * np.log(p.sum(axis=1))).sum()) + (k + 1) * np.log(n.sum())
            best = min(best, (bic, k))
        return pd.DataFrame({by: [pdf[by].iloc[0]], "lanes": [best[1]], "bic": [best[0]]})

    return bins.groupBy(by).applyInPandas(one, f"`{by}` {df.schema[by].dataType.simpleString()}, lanes long, bic double")


def positions(found: DataFrame) -> DataFrame:
    """How the deviation of vertices goes with lanes and with traces: correlation, and means by lane count."""
    return found.groupBy("lanes").agg(F.count("*").alias("n"), F.avg("sigma_m").alias("sigma_m"), F.corr("sigma_m", "n_traces").alias("corr_n"))


def error_by_traces(est: DataFrame, truth: str = "lanes_true", edges: tuple[int, ...] = (4, 8, 16, 32)) -> DataFrame:
    """Mean absolute lane error per class of trace counts."""
    bucket = sum((F.when(F.col("n_traces") > e, 1).otherwise(0) for e in edges), F.lit(0)).cast("long")
    return est.groupBy(bucket.alias("bucket")).agg(F.count("*").alias("n"), F.avg(F.abs(F.col("lanes") - F.col(truth))).alias("mean_error"), F.count_if(F.col("lanes") == F.col(truth)).alias("n_right"))



"""The kernels as SQL functions, aggregates and table functions, for users who write SQL."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from roadmend.config import Lanes

#: SQL bodies; Catalyst inlines them, so they cost what the expressions cost.
SCALARS = {
    "turn_deg(a DOUBLE, b DOUBLE) RETURNS DOUBLE": "pmod(b - a + 180D, 360D) - 180D",
    "heading_deg(dx DOUBLE, dy DOUBLE) RETURNS DOUBLE": "degrees(atan2(dy, dx))",
    "speed_capped(len_m DOUBLE, cap DOUBLE) RETURNS DOUBLE": "CASE WHEN len_m * 3.6D <= cap THEN len_m * 3.6D ELSE len_m * 3.6D / (floor(len_m * 3.6D / cap) + 1D) END",
    "lane_count(width DOUBLE) RETURNS BIGINT": f"CASE WHEN width < {Lanes().one_lane_max}D THEN 1L ELSE cast(floor(width / {Lanes().lane_w}D + 0.5D) AS BIGINT) END",
    "angle_ok(cosa DOUBLE, oneway BOOLEAN, max_deg DOUBLE) RETURNS BOOLEAN": "abs(cosa) >= cos(radians(max_deg)) AND (NOT oneway OR cosa > 0)",
}


def register(spark: SparkSession) -> None:
    """Makes all functions known to the session."""
    for head, body in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udf.register("turn_deg_arrow", turn_deg_arrow)
    spark.udf.register("trimmed_mean", trimmed_mean)
    spark.udf.register("fuzzy_center", fuzzy_center)
    spark.udtf.register("lay_profiles", F.udtf(LayProfiles, returnType="prof_no int, px double, py double, tx double, ty double"))
    spark.udtf.register("cells_of", F.udtf(CellsOf, returnType="cx bigint, cy bigint"))


@F.pandas_udf(DoubleType())
def turn_deg_arrow(a: pd.Series, b: pd.Series) -> pd.Series:
    """The turn between two headings by pandas; a check of the SQL form."""
    return (b - a + 180.0) % 360.0 - 180.0


@F.pandas_udf(DoubleType())
def trimmed_mean(o: pd.Series) -> float:
    """The mean of what lies within the middle 95 % of a normal distribution."""
    o = o.dropna()
    sd = o.std(ddof=1)
    return float(o.mean() if not sd > 0 else o[(o - o.mean()).abs() <= 1.959964 * sd].mean())


@F.pandas_udf(DoubleType())
def fuzzy_center(o: pd.Series) -> float:
    """The offset of the cluster nearer the profile's end, of two by fuzzy c-means on offsets."""
    x = o.dropna().to_numpy(float)
    if not len(x):
        return float("nan")
    c = np.array([x.min(), x.max()])
    for _ in range(25):
        d = (x[:, None] - c) ** 2
        both = d.sum(axis=1)
        u = np.where(both > 0, d[:, 1] / np.where(both > 0, both, 1), 0.5)
        w = np.column_stack([u**2, (1 - u) ** 2])
        c = np.where(w.sum(axis=0) > 0, (w * x[:, None]).sum(axis=0) / np.maximum(w.sum(axis=0), 1e-300), c)
    return float(c.max())


class LayProfiles:
    """Table function: profiles along a polyline (array of x, y)."""

    def eval(self, vertices: list, spacing: float, width: float) -> Iterator[tuple]:
        before, k = 0.0, 0
        pieces = [(a, b, math.hypot(b["x"] - a["x"], b["y"] - a["y"])) for a, b in zip(vertices[:-1], vertices[1:], strict=True)]
        pieces = [p for p in pieces if p[2] > 0]
        for i, (a, b, length) in enumerate(pieces):
            tx, ty = (b["x"] - a["x"]) / length, (b["y"] - a["y"]) / length
            while k * spacing < before + length - 1e-9 or i == len(pieces) - 1 and k * spacing <= before + length + 1e-9:
                d = k * spacing - before
                yield k, a["x"] + d * tx, a["y"] + d * ty, tx, ty
                k += 1
            before += length


class CellsOf:
    """Table function: the square cells that a link's box touches."""

    def eval(self, ax: float, ay: float, bx: float, by: float, cell: float) -> Iterator[tuple]:
        for cx in range(math.floor(min(ax, bx) / cell), math.floor(max(ax, bx) / cell) + 1):
            for cy in range(math.floor(min(ay, by) / cell), math.floor(max(ay, by) / cell) + 1):
                yield cx, cy

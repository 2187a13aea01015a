
from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Cleaning:
    max_gap_m: float = 300.0
    max_turn_deg: float = 45.0
    #: Which cuts apply: "gap", "turn" or both.
    rules: frozenset[str] = frozenset({"gap", "turn"})
    #: Whether the link after a cut is compared with the one before the cut.
    reset_heading: bool = False
    cap_kmh: float = 250.0
    urban_cap_kmh: float = 100.0
    base_s: float = 1.0


@dataclass(frozen=True)
class Matching:
    spacing_m: float = 20.0
    width_m: float = 30.0
    #: "total" reads the width as the whole profile, "half" as its half.
    width_is: str = "total"
    max_deg: float = 20.0
    #: "dist" always applies; "angle" and "dir" can be left out.
    rules: frozenset[str] = frozenset({"dist", "angle", "dir"})
    cell_m: float = 60.0

    @property
    def half_m(self) -> float:
        return self.width_m / 2 if self.width_is == "total" else self.width_m


@dataclass(frozen=True)
class Clustering:
    m: float = 2.0
    tol: float = 1e-4
    max_iter: int = 100
    init: str = "ends"
    speed_weight: float = 1.0
    min_membership: float = 0.5


@dataclass(frozen=True)
class Trimming:
    method: str = "normal"
    level: float = 0.95
    #: The normal quantile that belongs to the level.
    z: float = 1.959964


@dataclass(frozen=True)
class Lanes:
    sigmas: float = 2.0
    one_lane_max: float = 5.5
    lane_w: float = 3.5
    rounding: str = "round"
    min_traces: int = 16


RADII = (2, 5, 7)
STRAIGHT_DEG = 45.0

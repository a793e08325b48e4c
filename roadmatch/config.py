"""Parameters of a matching run."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class MatchConfig:
    """Lengths in metres. Defaults are the published ones, but for ``k_m``, which fits the fixtures' short blocks."""

    k_m: float = 600.0
    d_max_m: float = 200.0
    lam: float = 10.0
    mu: float = 0.5
    delta: float = 1e-4
    y_tol: float = 1e-4
    max_iter: int = 20
    boundary: str = "maximal"  # or "cover": the last edge crosses k
    stop: str = "every"  # or "some": a prefix is also reported when one extension overflows
    allow_uturn: bool = False
    turn_limit: float = 2 * math.pi
    turn_on_shape: bool = False
    distance: str = "curve"  # or "point", "frechet"
    on_empty: str = "skip_point"  # or "nearest", "split_trip"
    unit_m: float = 1.0  # metres of one unit of distance in the cost
    graph: str = "selected"  # or "all": where gaps are searched first
    heuristic: str = "zero"  # or "euclid_lb": the bound by which the search of gaps is led
    broadcast_rows: int = 2_000_000  # above this, weights are joined instead of broadcast

    def with_(self, **changes) -> MatchConfig:
        return replace(self, **changes)


#: Costs are compared as whole millionths, so every engine breaks ties alike.
MICRO = 1_000_000

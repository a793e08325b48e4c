"""Matchers that look at one trip at a time, and two references for tests."""

from __future__ import annotations

import math
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch.config import MatchConfig
from roadmatch.operators import paths
from roadmatch.operators.candidates import measured, trip_lines
from roadmatch.operators.stitching import Roads, snap
from roadmatch.plans.lineage import settled


def near_edges(fixes: DataFrame, edges: DataFrame, radius: float) -> DataFrame:
    """trip_id, seq, x, y, edge_id, d: edges within radius of each fix, by an equi-join on cells."""
    cell = lambda c: F.floor(c / radius).cast("int")
    xs, ys = F.transform("shape", lambda p: p["x"]), F.transform("shape", lambda p: p["y"])
    e = edges.select("edge_id", "shape", F.explode(F.sequence(cell(F.array_min(xs)) - 1, cell(F.array_max(xs)) + 1)).alias("cx"), ys.alias("ys"))
    e = e.select("edge_id", "shape", "cx", F.explode(F.sequence(cell(F.array_min("ys")) - 1, cell(F.array_max("ys")) + 1)).alias("cy"))
    f = fixes.select("trip_id", "seq", "x", "y", cell(F.col("x")).alias("cx"), cell(F.col("y")).alias("cy"))
    return measured(f.join(e, ["cx", "cy"]).select("trip_id", "seq", "x", "y", "edge_id", "shape"), "shape", "d", radius)


def nearest_edges(fixes: DataFrame, edges: DataFrame, radius: float = 200.0) -> DataFrame:
    """The nearest edge of each fix; ties to the smaller id."""
    near = near_edges(fixes, edges, radius)
    best = near.groupBy("trip_id", "seq").agg(F.min(F.struct(F.round("d", 6).alias("near"), "edge_id", "d")).alias("b"), F.first("x").alias("x"), F.first("y").alias("y"))
    return best.select("trip_id", "seq", "x", "y", "b.edge_id", "b.d")


def nearest_match(fixes: DataFrame, edges: DataFrame, radius: float = 200.0) -> DataFrame:
    """Snap each fix to the nearest road and join the snaps by shortest paths."""
    return paths.nearest_paths(fixes, edges, radius)


def emission_cost(d, sigma: float):
    return d * d / (2 * sigma * sigma) + math.log(sigma * math.sqrt(2 * math.pi))


def transition_cost(gap, beta: float):
    """gap: how much the route differs from the straight line."""
    return gap / beta + math.log(beta)


def hmm_scales(lines: DataFrame, edges: DataFrame, radius: float = 200.0) -> tuple[float, float]:
    """sigma: 1.4826 times the median snap distance; beta: the median difference between route and straight line
    from each nearest snap to the next, over ln 2. One metre at least, each."""
    snaps = paths.snap_gaps(lines, edges, radius)
    row = snaps.agg(F.percentile_approx("d", 0.5, 10_000).alias("m")).first()
    return max(1.0, 1.4826 * (row.m or 0.0)), max(1.0, (paths.median(snaps, "gap") or 0.0) / math.log(2))


def hmm_match(fixes: DataFrame, edges: DataFrame, sigma_m: float | None = None, beta: float | None = None, radius_m: float = 200.0) -> DataFrame:
    """Hidden-Markov matcher: states are projections on near edges, Gaussian emission, exponential transition
    on the difference of route and straight length. A fix that no state of the one before reaches begins anew."""
    lines = settled(trip_lines(fixes), "lines")
    scales = (sigma_m, beta) if sigma_m and beta else hmm_scales(lines, edges, radius_m)
    return paths.hmm_paths(lines, edges, sigma_m or scales[0], beta or scales[1], radius_m)


def hmm_chain(pts: list[dict], roads: Roads, shapes: dict, sigma: float, beta: float) -> list[tuple[int, float]]:
    @lru_cache(maxsize=None)
    def reach(v: int, most: float) -> dict[int, float]:
        return roads.within(v, most)

    layers = []
    for p in pts:
        states = []
        for e in p["edge_ids"]:
            _, off = snap(p["x"], p["y"], [e], shapes)
            x, y = along(shapes[e], off)
            states.append((e, off, emission_cost(((p["x"] - x) ** 2 + (p["y"] - y) ** 2) ** 0.5, sigma)))
        layers.append(states)
    chains, cost, back = [], [s[2] for s in layers[0]] if layers else [], []
    for k in range(1, len(layers)):
        g = ((pts[k]["x"] - pts[k - 1]["x"]) ** 2 + (pts[k]["y"] - pts[k - 1]["y"]) ** 2) ** 0.5
        most = max(4 * g, g + 2000)
        new, prev = [], []
        for e, off, emit in layers[k]:
            best = (math.inf, -1)
            for i, (e1, off1, _) in enumerate(layers[k - 1]):
                if e1 == e and off >= off1:
                    r = off - off1
                else:
                    mid = reach(roads.of[e1][1], most).get(roads.of[e][0])
                    if mid is None:
                        continue
                    r = roads.of[e1][2] - off1 + mid + off
                if r <= most:
                    best = min(best, (round(cost[i] + transition_cost(abs(r - g), beta), 9), i))
            new.append(best[0] + emit)
            prev.append(best[1])
        if all(math.isinf(c) for c in new):  # begin anew
            chains.append((cost, back, k))
            cost, back = [s[2] for s in layers[k]], []
        else:
            cost, back = new, [*back, prev]
    chains.append((cost, back, len(layers)))
    out: list[tuple[int, float]] = []
    for cost, back, end in chains:
        if not cost:
            continue
        i, picks = min(range(len(cost)), key=lambda j: round(cost[j], 9)), []  # noqa: B023
        for k in range(end - 1, end - 2 - len(back), -1):
            picks.append(layers[k][i][:2])
            if end - 1 - k < len(back):
                i = back[len(back) - 1 - (end - 1 - k)][i]
        out += picks[::-1]
    return out


def along(pts: list[tuple[float, float]], off: float) -> tuple[float, float]:
    """The point at an offset along a polyline."""
    for (ax, ay), (bx, by) in zip(pts[:-1], pts[1:], strict=True):
        size = ((bx - ax) ** 2 + (by - ay) ** 2) ** 0.5
        if off <= size + 1e-9 and size:
            t = min(1.0, off / size)
            return ax + t * (bx - ax), ay + t * (by - ay)
        off -= size
    return pts[-1]


def od_groups(fixes: DataFrame, cell_m: float = 400.0) -> DataFrame:
    """trip_id, group_id: trips that begin in one cell and end in one cell."""
    ends = fixes.groupBy("trip_id").agg(F.min_by(F.struct("x", "y"), "seq").alias("o"), F.max_by(F.struct("x", "y"), "seq").alias("d"))
    cell = lambda c: F.floor(F.col(c) / cell_m).cast("string")
    return ends.select("trip_id", F.concat(cell("o.x"), F.lit(":"), cell("o.y"), F.lit(">"), cell("d.x"), F.lit(":"), cell("d.y")).alias("group_id"))


def pooled(fixes: DataFrame, groups: DataFrame) -> DataFrame:
    """Fixes of trips of one group as one trip: the idea that all share one path. groups: trip_id, group_id.

    trip_id is the group's smallest one. Fixes are ordered by how far along their
    own trip they are, then by trip.
    """
    from pyspark.sql import Window

    last = fixes.groupBy("trip_id").agg(F.max("seq").alias("last"))
    lead = groups.groupBy("group_id").agg(F.min("trip_id").alias("lead"))
    own = fixes.join(last, "trip_id").join(groups, "trip_id").join(lead, "group_id")
    seq = F.row_number().over(Window.partitionBy("lead").orderBy(F.col("seq") / F.greatest("last", F.lit(1)), "trip_id", "seq")) - 1
    return own.select(F.col("lead").alias("trip_id"), seq.cast("int").alias("seq"), "ts", "x", "y")


def pooled_match(fixes: DataFrame, vertices: DataFrame, edges: DataFrame, segments: DataFrame, cfg: MatchConfig, cell_m: float = 400.0) -> DataFrame:
    """Each group's fixes are solved as one chain; all its trips get that path."""
    from roadmatch.operators import select, stitching
    from roadmatch.operators.candidates import build

    groups = settled(od_groups(fixes, cell_m), "groups")
    track = settled(pooled(fixes, groups), "pooled")
    fit = select.fit(build(track, segments, vertices, cfg, detail=True), segments.count(), cfg.with_(max_iter=1))
    whole = stitching.stitch(fit.assignment, track, segments, edges, cfg)
    lead = groups.groupBy("group_id").agg(F.min("trip_id").alias("lead"))
    members = groups.join(lead, "group_id").select("lead", F.col("trip_id").alias("member"))
    return whole.withColumnRenamed("trip_id", "lead").join(members, "lead").select(F.col("member").alias("trip_id"), "pos", "edge_id", "from_m", "to_m", "bridge")

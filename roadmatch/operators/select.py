"""Joint selection: solve every trip, count how often each piece is used, re-weight, repeat."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch.config import MatchConfig
from roadmatch.operators import shared, viterbi
from roadmatch.plans.lineage import settled


@dataclass
class Fit:
    """What a fit has learned. trace: a row for each round, as tuples under TRACE."""

    assignment: DataFrame
    weights: DataFrame
    trace: list[tuple]
    n_segments: int
    first: DataFrame  # the assignment of round 1: each trip alone
    chosen: DataFrame | None = None  # the assignment with d_curve, where the fit knows it


TRACE = "round int, used long, solved_cost long, mean_delta double"


def update_weights(assignment: DataFrame, cfg: MatchConfig) -> DataFrame:
    """seg_id, n, y = 1 / (n + delta), for used pieces; the others have y = 1 / delta."""
    return assignment.groupBy("seg_id").agg(F.count("*").alias("n")).select("seg_id", "n", (1 / (F.col("n") + cfg.delta)).alias("y"))


def delta_terms(old: DataFrame, new: DataFrame, cfg: MatchConfig) -> DataFrame:
    idle = 1 / cfg.delta
    both = old.select("seg_id", F.col("y").alias("a")).join(new.select("seg_id", F.col("y").alias("b")), "seg_id", "full")
    return both.select("seg_id", F.abs(F.coalesce("a", F.lit(idle)) - F.coalesce("b", F.lit(idle))).alias("change"))


def mean_delta(old: DataFrame, new: DataFrame, n_segments: int, cfg: MatchConfig) -> DataFrame:
    """Mean change of y over all pieces; pieces unused before and after change by 0."""
    return delta_terms(old, new, cfg).agg((F.coalesce(F.sum("change"), F.lit(0.0)) / n_segments).alias("mean_delta"))


def can_prune(cfg: MatchConfig) -> bool:
    """Whether no unused piece can come back after round 1.

    Swapping one in for the trip's former choice costs at most d_max + 2 lambda
    and would lose more than that in weight.
    """
    return cfg.mu * (1 / cfg.delta - 1 / (1 + cfg.delta)) > cfg.d_max_m / cfg.unit_m + 2 * cfg.lam


def pruned(rows: DataFrame, used: dict[str, int]) -> DataFrame:
    """Lattice rows without candidates that are not used; pairs are renumbered."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as compute

    shared = rows.sparkSession.sparkContext.broadcast(used)

    def cut(batches):
        wanted = pa.array(shared.value, pa.string())
        for batch in batches:
            for part in viterbi.of_size(batch, "seqs"):
                col = dict(zip(part.schema.names, part.columns, strict=True))
                off, seqs = viterbi.flat(col["seqs"])
                segs = viterbi.flat_lists(col["segs"])
                keep = compute.is_in(segs, wanted).to_numpy(zero_copy_only=False)
                new = np.r_[0, np.cumsum(keep)]
                p_off, a = viterbi.flat(col["pa"])
                base = np.repeat(off[:-1], np.diff(p_off))
                a, b, c = a + base, viterbi.flat(col["pb"])[1] + base, viterbi.flat(col["pc"])[1]
                both = keep[a] & keep[b]
                at, to = np.flatnonzero(keep), new[off]
                named = pa.ListArray.from_arrays(pa.array(to, pa.int32()), segs.take(pa.array(at)))
                kept = [viterbi.listed(to, seqs[at], pa.int32()), named, viterbi.listed(to, viterbi.flat(col["ds"])[1][at], pa.int64())]
                yield pa.RecordBatch.from_arrays([col["trip_id"], *kept, *viterbi.link_columns(to, new[a[both]], new[b[both]], c[both])], names=viterbi.LATTICE_NAMES)

    return rows.mapInArrow(cut, viterbi.LATTICE)


def fit(candidates: DataFrame, n_segments: int, cfg: MatchConfig, *, prune: bool = True) -> Fit:
    """Alternate per-trip solutions and re-weighting until the weights are still.

    candidates carry edge_ids and edge_lens. Each round is one pass over the
    stored lattice; the assignment is written, and its counts give the weights.
    """
    rows = settled(viterbi.lattice(candidates, cfg), "lattice")
    weights, first, trace = None, None, []
    cost_of = None
    for number in range(1, cfg.max_iter + 1):
        if weights is None:
            solved = viterbi.assign_arrow(rows, None, cfg)
        elif cost_of is not None:
            solved = viterbi.assign_arrow(rows, cost_of, cfg)
        else:
            solved = viterbi.assign_arrow(viterbi.with_weights(rows, weights, cfg), None, cfg)
        solved = settled(solved, "assignment")
        new = settled(update_weights(solved, cfg), "weights")
        got = new.agg(F.count("*").alias("used")).first()
        cost = solved.groupBy("trip_id").agg(F.first("cost").alias("c")).agg(F.sum("c")).first()[0]
        change = None if weights is None else mean_delta(weights, new, n_segments, cfg).first()[0]
        trace.append((number, got.used, cost, change))
        first = solved if first is None else first
        weights = new
        # The used pieces are broadcast only up to a checked number of rows.
        if number == cfg.max_iter:
            break  # no round follows that would read them
        cost_of = {r.seg_id: r.w for r in viterbi.weight_cost(weights, cfg).collect()} if got.used <= cfg.broadcast_rows else None
        if number == 1 and prune and can_prune(cfg) and cost_of is not None:
            rows = settled(pruned(rows, cost_of), "lattice")
        if change is not None and change <= cfg.y_tol:
            break
    return Fit(solved.select("trip_id", "seq", "seg_id"), weights, trace, n_segments, first.select("trip_id", "seq", "seg_id"))


def fit_shared(fixes: DataFrame, own: shared.Shared, n_segments: int, cfg: MatchConfig, *, prune: bool = True) -> Fit:
    """What fit gives, for pieces few enough to broadcast: each round matches and solves the trips again, and writes its choices only."""
    weights, first, trace, cost_of, only = None, None, [], None, False
    for number in range(1, cfg.max_iter + 1):
        solved = settled(shared.assign(fixes, own, cost_of, cfg, only), "assignment")
        new = settled(update_weights(solved, cfg), "weights")
        cost = solved.groupBy("trip_id").agg(F.first("cost").alias("c")).agg(F.sum("c")).first()[0]
        change = None if weights is None else mean_delta(weights, new, n_segments, cfg).first()[0]
        cost_of = {r.seg_id: r.w for r in viterbi.weight_cost(new, cfg).collect()}  # no more rows than shared pieces
        trace.append((number, len(cost_of), cost, change))
        first, weights = solved if first is None else first, new
        only = only or (number == 1 and prune and can_prune(cfg))
        if change is not None and change <= cfg.y_tol:
            break
    return Fit(solved.select("trip_id", "seq", "seg_id"), weights, trace, n_segments, first.select("trip_id", "seq", "seg_id"), solved.select("trip_id", "seq", "seg_id", "d_curve"))


def greedy(candidates: DataFrame) -> DataFrame:
    """The nearest piece of each fix by itself."""
    best = candidates.groupBy("trip_id", "seq").agg(F.min(F.struct(F.round("d_curve", 6).alias("d"), "seg_id")).alias("b"))
    return best.select("trip_id", "seq", "b.seg_id")


def surrogate(n: float, y: float, delta: float = 1e-4) -> float:
    """y * (n + delta) - log y - 1: at least log(n + delta), equal at y = 1 / (n + delta)."""
    import math

    return y * (n + delta) - math.log(y) - 1

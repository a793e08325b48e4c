"""Trips that the fit has not seen: one solution each, with the learned pieces and frozen weights."""

from __future__ import annotations

from pyspark.sql import DataFrame

from roadmatch.config import MatchConfig
from roadmatch.operators import candidates, stitching, viterbi


def assign(fixes: DataFrame, vertices: DataFrame, segments: DataFrame, weights: DataFrame, cfg: MatchConfig) -> DataFrame:
    """segments and weights: those of the model (only used pieces are candidates)."""
    learned = segments.join(weights.select("seg_id"), "seg_id", "left_semi")
    rows = viterbi.lattice(candidates.build(fixes, learned, vertices, cfg, detail=True), cfg)
    if weights.limit(cfg.broadcast_rows + 1).count() > cfg.broadcast_rows:
        return viterbi.assign_arrow(viterbi.with_weights(rows, weights, cfg), None, cfg).select("trip_id", "seq", "seg_id")
    cost_of = {r.seg_id: r.w for r in viterbi.weight_cost(weights, cfg).collect()}
    return viterbi.assign_arrow(rows, cost_of, cfg).select("trip_id", "seq", "seg_id")


def match(fixes: DataFrame, vertices: DataFrame, edges: DataFrame, segments: DataFrame, weights: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Paths of the unseen trips: gaps are searched among the learned pieces, then among all of segments."""
    learned = segments.join(weights.select("seg_id"), "seg_id", "left_semi")
    return stitching.stitch(assign(fixes, vertices, segments, weights, cfg), fixes, segments, edges, cfg, selected=learned)

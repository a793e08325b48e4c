"""The whole run: pieces, candidates, joint selection, stitching."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from roadmatch.config import MatchConfig
from roadmatch.operators import candidates, network, segments, select, stitching
from roadmatch.plans.lineage import settled


@dataclass
class Matched:
    paths: DataFrame
    fit: select.Fit
    segments: DataFrame
    fixes: DataFrame  # those that took part


def match_collection(vertices: DataFrame, edges: DataFrame, fixes: DataFrame, cfg: MatchConfig, *, prune: bool = True, only: DataFrame | None = None) -> Matched:
    """Match all trips together. only: the trips (trip_id) whose paths are asked for (none: all); all take part in the selection."""
    edges = network.build(vertices, edges)
    pieces = settled(segments.generate(vertices, edges, cfg), "segments")
    fixes = settled(fixes, "fixes")
    cand = candidates.build(fixes, pieces, vertices, cfg, detail=True)
    if cfg.on_empty != "skip_point":
        fixes, plain = candidates.on_empty(fixes, settled(cand, "candidates"), pieces, cfg.on_empty, cfg.d_max_m)
        cand = plain.select("trip_id", "seq", "seg_id", "d_curve").join(pieces.select("seg_id", "edge_ids", "edge_lens"), "seg_id")
    fitted = select.fit(cand, pieces.count(), cfg, prune=prune)
    chosen, selected = fitted.assignment, None
    if only is not None:
        selected = settled(pieces.join(chosen.select("seg_id").distinct(), "seg_id", "left_semi"), "selected")
        chosen = settled(chosen.join(only.select("trip_id"), "trip_id", "left_semi"), "asked")
    return Matched(stitching.stitch(chosen, fixes, pieces, edges, cfg, selected), fitted, pieces, fixes)

"""The terms that the selection minimises."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roadmatch.config import MatchConfig


def match_term(assignment: DataFrame, candidates: DataFrame) -> DataFrame:
    """Sum of the distances of the chosen pieces."""
    return assignment.join(candidates.select("trip_id", "seq", "seg_id", "d_curve"), ["trip_id", "seq", "seg_id"]).agg(F.coalesce(F.sum("d_curve"), F.lit(0.0)).alias("match_term"))


def neighbours(assignment: DataFrame) -> DataFrame:
    """trip_id, seq, seg_a, seg_b of choices that follow each other."""
    nxt = F.lead("seg_id").over(Window.partitionBy("trip_id").orderBy("seq"))
    return assignment.select("trip_id", "seq", F.col("seg_id").alias("seg_a"), nxt.alias("seg_b")).where("seg_b IS NOT NULL")


def stitch_term(assignment: DataFrame, pairs: DataFrame) -> DataFrame:
    """Sum of the scores of choices that follow each other; pairs not listed score 1."""
    return neighbours(assignment).join(pairs.select("seg_a", "seg_b", "score"), ["seg_a", "seg_b"], "left").agg(F.coalesce(F.sum(F.coalesce("score", F.lit(1.0))), F.lit(0.0)).alias("stitch_term"))


def regularity_term(assignment: DataFrame, n_segments: int, cfg: MatchConfig) -> DataFrame:
    """Sum over all pieces of log(uses + delta); the unused ones in closed form."""
    n = assignment.groupBy("seg_id").agg(F.count("*").alias("n"))
    return n.agg((F.coalesce(F.sum(F.log(F.col("n") + cfg.delta)), F.lit(0.0)) + (n_segments - F.count("*")) * math.log(cfg.delta)).alias("regularity_term"))


def used_segments(assignment: DataFrame) -> DataFrame:
    return assignment.agg(F.count_distinct("seg_id").alias("used_segments"))


def mass_check(assignment: DataFrame) -> DataFrame:
    """Uses over all pieces, and choices over all trips: always equal."""
    uses = assignment.groupBy("seg_id").agg(F.count("*").alias("n")).agg(F.sum("n").alias("uses"))
    return uses.crossJoin(assignment.agg(F.count("*").alias("choices")))  # one row each


def joint(assignment: DataFrame, candidates: DataFrame, pairs: DataFrame, n_segments: int, cfg: MatchConfig) -> DataFrame:
    """The whole objective, with its terms."""
    terms = match_term(assignment, candidates).crossJoin(stitch_term(assignment, pairs)).crossJoin(regularity_term(assignment, n_segments, cfg))
    total = F.col("match_term") / cfg.unit_m + cfg.lam * F.col("stitch_term") + cfg.mu * F.col("regularity_term")
    return terms.withColumn("total", total)


def split(assignment: DataFrame, candidates: DataFrame, pairs: DataFrame, weights: DataFrame, n_segments: int, cfg: MatchConfig) -> DataFrame:
    """The objective with explicit weights; at y = 1 / (n + delta) it is the joint one plus mu for each piece."""
    used = assignment.join(weights.select("seg_id", "y"), "seg_id", "left").agg(F.sum(F.coalesce("y", F.lit(1 / cfg.delta))).alias("weighted"))
    own = weights.agg((F.sum(cfg.delta * F.col("y") - F.log("y")) + (n_segments - F.count("*")) * (1 + math.log(cfg.delta))).alias("free"))
    terms = match_term(assignment, candidates).crossJoin(stitch_term(assignment, pairs)).crossJoin(used).crossJoin(own)
    return terms.select((F.col("match_term") / cfg.unit_m + cfg.lam * F.col("stitch_term") + cfg.mu * (F.col("weighted") + F.col("free"))).alias("split_total"))

"""Measures of accuracy, sparsity and convergence."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roadmatch.functions.geometry import point_polyline
from roadmatch.operators.stitching import path_lines

TOLERANCE = 1e-6


def truth_lines(truth: DataFrame, vertices: DataFrame) -> DataFrame:
    """trip_id, line: the true route as a polyline."""
    own = truth.join(vertices.select("vertex_id", "x", "y"), "vertex_id")
    return own.groupBy("trip_id").agg(F.array_sort(F.collect_list(F.struct("step", "x", "y"))).alias("line"))


def vertex_gaps(paths: DataFrame, edges: DataFrame, truth: DataFrame, vertices: DataFrame) -> DataFrame:
    """trip_id, d: distance of each vertex of the produced path to the true route."""
    pts = path_lines(paths, edges).join(truth_lines(truth, vertices), "trip_id")
    return pts.select("trip_id", "line", F.explode("pts").alias("p")).select("trip_id", F.round(point_polyline(F.col("p.x"), F.col("p.y"), F.col("line")), 6).alias("d"))


def curve(gaps: DataFrame, method: str, eps: list[float] | None = None) -> DataFrame:
    """method, eps_m, p: share of vertices not farther than eps, pooled over trips, and the mean of the trips' shares."""
    marks = F.explode(F.array(*(F.lit(float(e)) for e in (eps or range(21))))).alias("eps_m")
    each = gaps.select("trip_id", "d", marks).groupBy("eps_m", "trip_id").agg(F.sum(F.when(F.col("d") <= F.col("eps_m") + TOLERANCE, 1).otherwise(0)).alias("ok"), F.count("*").alias("n"))
    return each.groupBy("eps_m").agg(F.round(F.sum("ok") / F.sum("n"), 4).alias("p"), F.round(F.avg(F.col("ok") / F.col("n")), 4).alias("trip_mean")).select(F.lit(method).alias("method"), "eps_m", "p", "trip_mean")


def accuracy(gaps: DataFrame, method: str) -> DataFrame:
    return curve(gaps, method, [0.0])


def falloff(weights: DataFrame, most: int = 300) -> DataFrame:
    """rank, n of the most used pieces."""
    top = weights.orderBy(F.desc("n"), "seg_id").limit(most)
    return top.select(F.row_number().over(Window.orderBy(F.desc("n"), "seg_id")).alias("rank"), "seg_id", "n")


def edge_overlap(paths: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision and recall of edges over all trips."""
    mine = paths.select("trip_id", "edge_id").distinct()
    real = truth.where("edge_id IS NOT NULL").select("trip_id", "edge_id").distinct().join(mine.select("trip_id").distinct(), "trip_id", "left_semi")
    both = mine.join(real, ["trip_id", "edge_id"], "left_semi")
    count = lambda df, n: df.agg(F.count("*").alias(n))
    row = count(mine, "matched").crossJoin(count(real, "true_edges")).crossJoin(count(both, "common"))
    return row.select("matched", "true_edges", "common", F.round(F.col("common") / F.col("matched"), 4).alias("precision"), F.round(F.col("common") / F.col("true_edges"), 4).alias("recall"))


def breaks(paths: DataFrame, edges: DataFrame) -> DataFrame:
    """Places where a path's edge does not begin where the one before ends."""
    own = paths.join(edges.select("edge_id", "src", "dst"), "edge_id")
    before = F.lag("dst").over(Window.partitionBy("trip_id").orderBy("pos"))
    return own.withColumn("before", before).agg(F.count("*").alias("edges"), F.count(F.when(F.col("before") != F.col("src"), 1)).alias("breaks"), F.count(F.when(F.col("bridge"), 1)).alias("bridges"))


def road_share(paths: DataFrame, edges: DataFrame, method: str) -> DataFrame:
    """Share of path length on each class of road."""
    own = paths.join(edges.select("edge_id", "road_class"), "edge_id").groupBy("road_class").agg(F.sum(F.col("to_m") - F.col("from_m")).alias("m"))
    return own.select(F.lit(method).alias("method"), "road_class", F.round(F.col("m") / F.sum("m").over(Window.partitionBy()), 4).alias("share"))


def sampling_profile(fixes: DataFrame) -> DataFrame:
    """Trips, fixes, bounding box, and quantiles of the time between fixes."""
    gap = F.unix_seconds("ts") - F.lag(F.unix_seconds("ts")).over(Window.partitionBy("trip_id").orderBy("seq"))
    return fixes.withColumn("gap", gap).agg(
        F.count_distinct("trip_id").alias("trips"), F.count("*").alias("fixes"), F.percentile("gap", 0.5).alias("gap_median"), F.percentile("gap", 0.9).alias("gap_p90"),
        F.round(F.min("x"), 4).alias("x_min"), F.round(F.max("x"), 4).alias("x_max"), F.round(F.min("y"), 4).alias("y_min"), F.round(F.max("y"), 4).alias("y_max"),
    )

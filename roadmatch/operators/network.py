"""The road network: checks, degrees, components, and the out-edges of each vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch import schema
from roadmatch.functions.geometry import length_of, shape_turn
from roadmatch.plans.lineage import settled


def build(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges with both ends known, positive length, length agreeing with the shape and distinct ids; raises otherwise."""
    edges = schema.validate_schema(edges, schema.EDGES)
    v = vertices.select("vertex_id")
    bad = edges.agg(
        F.count(F.when(~(F.col("length_m") > 0), 1)).alias("no_length"),
        F.count(F.when(F.abs(length_of(F.col("shape")) - F.col("length_m")) > 1e-6, 1)).alias("other_length"),
        (F.count("*") - F.count_distinct("edge_id")).alias("repeated"),
    ).crossJoin(edges.select(F.explode(F.array("src", "dst")).alias("vertex_id")).join(v, "vertex_id", "left_anti").agg(F.count("*").alias("unknown_ends")))
    row = bad.first()
    if any(row):
        raise ValueError(f"road network: {row.asDict()}")
    return edges


def degrees(edges: DataFrame) -> DataFrame:
    out = edges.groupBy(F.col("src").alias("vertex_id")).agg(F.count("*").alias("out_degree"))
    into = edges.groupBy(F.col("dst").alias("vertex_id")).agg(F.count("*").alias("in_degree"))
    return out.join(into, "vertex_id", "full").select("vertex_id", F.coalesce("out_degree", F.lit(0)).alias("out_degree"), F.coalesce("in_degree", F.lit(0)).alias("in_degree"))


def weak_components(vertices: DataFrame, edges: DataFrame, most_rounds: int = 200) -> DataFrame:
    """vertex_id, component (its smallest vertex). Labels spread along edges and jump to the label's label."""
    both = edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    label = vertices.select("vertex_id", F.col("vertex_id").alias("component"))
    before = None
    for _ in range(most_rounds):
        near = both.join(label, F.col("src") == F.col("vertex_id")).groupBy(F.col("dst").alias("vertex_id")).agg(F.min("component").alias("near"))
        spread = label.join(near, "vertex_id", "left").select("vertex_id", F.least("component", "near").alias("component"))
        up = spread.select(F.col("vertex_id").alias("component"), F.col("component").alias("upper"))
        label = settled(spread.join(up, "component").select("vertex_id", F.least("component", "upper").alias("component")), "labels")
        now = label.agg(F.sum("component")).first()[0]
        if now == before:
            return label
        before = now
    raise RuntimeError(f"components still change after {most_rounds} rounds")


def adjacency(edges: DataFrame, turn_on_shape: bool = False) -> DataFrame:
    """src with its out-edges as an array, ordered by edge."""
    s = F.col("shape")
    end, last = F.size(s), F.element_at(s, -1)
    first_step = (F.element_at(s, 2)["x"] - F.element_at(s, 1)["x"], F.element_at(s, 2)["y"] - F.element_at(s, 1)["y"])
    last_step = (last["x"] - F.element_at(s, end - 1)["x"], last["y"] - F.element_at(s, end - 1)["y"])
    out = F.struct(
        "edge_id", "dst", "length_m", F.least("edge_id", "twin_id").alias("und"), first_step[0].alias("ax"), first_step[1].alias("ay"),
        last_step[0].alias("bx"), last_step[1].alias("by"), (shape_turn(s) if turn_on_shape else F.lit(0.0)).alias("bend"), s.alias("shape"),
    )
    return edges.groupBy("src").agg(F.array_sort(F.collect_list(out)).alias("out"))

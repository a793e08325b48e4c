"""Road pieces of about length k: breadth-first growth from every vertex, inside tiles of the map."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch import schema
from roadmatch.config import MatchConfig
from roadmatch.operators import tiles

def generate(vertices: DataFrame, edges: DataFrame, cfg: MatchConfig) -> DataFrame:
    """All pieces, by the boundary, stop, turning and u-turn rules of cfg."""
    grid = tiles.grid_of(edges, cfg)
    if grid is None:
        return vertices.sparkSession.createDataFrame([], schema.SEGMENTS)

    def grown(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own in tiles.streets(batches):
            for group in own.pieces(cfg):
                yield own.listed(group)

    return tiles.by_tile(tiles.map_rows(vertices, edges, cfg, grid), grid).mapInArrow(grown, schema.SEGMENTS)


def points(segments: DataFrame) -> DataFrame:
    """seg_id, pos, vertex_id: the ends of a piece's edges."""
    return segments.select("seg_id", F.posexplode("vertex_ids").alias("pos", "vertex_id"))


def coverage(edges: DataFrame, segments: DataFrame) -> DataFrame:
    """Edges that no piece holds."""
    return edges.join(segments.select(F.explode("edge_ids").alias("edge_id")).distinct(), "edge_id", "left_anti")


def counts(vertices: DataFrame, edges: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Number, mean edges and greatest length of the pieces of cfg, counted where they grow: no piece is moved."""
    kinds = "n long, edges long, longest double"
    grid = tiles.grid_of(edges, cfg)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own in tiles.streets(batches):
            n, total, longest = 0, 0, None
            for _, path, length, _, _ in own.pieces(cfg):
                n, total, longest = n + len(path), total + path.size, max(longest or 0.0, float(length.max()))
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([total], pa.int64()), pa.array([longest], pa.float64())], names=["n", "edges", "longest"])

    each = vertices.sparkSession.createDataFrame([], kinds) if grid is None else tiles.by_tile(tiles.map_rows(vertices, edges, cfg, grid), grid).mapInArrow(count, kinds)
    n = F.coalesce(F.sum("n"), F.lit(0))
    return each.agg(n.alias("segments"), F.round(F.try_divide(F.sum("edges"), n), 4).alias("mean_edges"), F.round(F.max("longest"), 4).alias("longest_m"))


def path_counts(vertices: DataFrame, edges: DataFrame, hops: int) -> DataFrame:
    """Walks of each number of hops without an immediate return: an upper bound on growth without building pieces."""
    state = edges.select("edge_id", "twin_id", "dst", F.lit(1).cast("decimal(38,0)").alias("n"))
    out = state.agg(F.lit(1).alias("hops"), F.sum("n").alias("walks"))
    nxt = edges.select(F.col("src").alias("dst"), F.col("edge_id").alias("e2"), F.col("twin_id").alias("t2"), F.col("dst").alias("d2"))
    for h in range(2, hops + 1):
        step = state.join(nxt, "dst").where("e2 <> twin_id").groupBy(F.col("e2").alias("edge_id"), F.col("t2").alias("twin_id"), F.col("d2").alias("dst"))
        state = step.agg(F.sum("n").cast("decimal(38,0)").alias("n"))
        out = out.union(state.agg(F.lit(h).alias("hops"), F.sum("n").alias("walks")))
    return out

"""Candidate pieces of each fix: an equi-join on cells, then on start vertices; never all pairs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadmatch.config import MatchConfig
from roadmatch.functions.geometry import frechet, point_polyline
from roadmatch.operators.tiles import matched_by_tile


def lists_of(column: pa.ListArray, *names: str) -> tuple[np.ndarray, ...]:
    """Offsets of the rows, then the flat values of the named fields."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = column.flatten()
    return np.r_[0, np.cumsum(column.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64), *(flat.field(n).to_numpy(zero_copy_only=False) for n in names)


def line_distances(row: np.ndarray, px: np.ndarray, py: np.ndarray, off: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Distance of each point to the polyline of its row; lines lie flat in x, y between offsets."""
    n = off[row + 1] - off[row]
    pieces = np.maximum(n - 1, 1)
    starts = np.cumsum(pieces) - pieces
    at = np.repeat(off[row], pieces) + np.arange(int(pieces.sum())) - np.repeat(starts, pieces)
    to = np.minimum(at + 1, np.repeat(off[row + 1], pieces) - 1)
    qx, qy = np.repeat(px, pieces), np.repeat(py, pieces)
    dx, dy = x[to] - x[at], y[to] - y[at]
    size = dx * dx + dy * dy
    t = np.clip(((qx - x[at]) * dx + (qy - y[at]) * dy) / np.where(size > 0, size, 1.0), 0.0, 1.0)
    ex, ey = qx - (x[at] + t * dx), qy - (y[at] + t * dy)
    return np.minimum.reduceat(np.sqrt(ex * ex + ey * ey), starts) if len(starts) else np.zeros(0)


def measured(rows: DataFrame, line: str, name: str, limit: float, keep_line: bool = False) -> DataFrame:
    """rows (with x, y and a polyline column) with the distance of the point to the line, below limit."""
    fields = [f for f in rows.schema.fields if keep_line or f.name != line]

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = dict(zip(b.schema.names, b.columns, strict=True))
            off, x, y = lists_of(col[line], "x", "y")
            d = line_distances(np.arange(b.num_rows), col["x"].to_numpy(), col["y"].to_numpy(), off, x, y)
            out = pa.RecordBatch.from_arrays([*(col[f.name] for f in fields), pa.array(d)], names=[*(f.name for f in fields), name])
            yield out.filter(pa.array(np.round(d, 6) < limit))

    return rows.mapInArrow(measure, T.StructType([*fields, T.StructField(name, T.DoubleType())]))


def coupled(a_off: np.ndarray, ax: np.ndarray, ay: np.ndarray, b_off: np.ndarray, bx: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Discrete Fréchet distance of each row's two polylines (at least one point each), all rows a cell at a time."""
    na, nb = np.diff(a_off), np.diff(b_off)
    if not len(na):
        return np.zeros(0)
    most = int(nb.max())
    before = np.full((most, len(na)), np.inf)
    for i in range(int(na.max())):
        row = np.full((most, len(na)), np.inf)
        p = np.minimum(a_off[:-1] + i, a_off[1:] - 1)
        for j in range(most):
            q = np.minimum(b_off[:-1] + j, b_off[1:] - 1)
            d = np.hypot(ax[p] - bx[q], ay[p] - by[q])
            if i or j:
                reach = before[j].copy()
                if j:
                    reach = np.minimum(np.minimum(reach, row[j - 1]), before[j - 1])
                d = np.maximum(d, reach)
            row[j] = d
        before = np.where(i < na, row, before)  # rows whose first line has ended keep their last cells
    return before[nb - 1, np.arange(len(nb))]


def with_frechet(rows: DataFrame, line: str, other: str, name: str) -> DataFrame:
    """rows without the two polylines, with their discrete Fréchet distance."""
    fields = [f for f in rows.schema.fields if f.name not in (line, other)]

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = dict(zip(b.schema.names, b.columns, strict=True))
            d = coupled(*lists_of(col[line], "x", "y"), *lists_of(col[other], "x", "y"))
            yield pa.RecordBatch.from_arrays([*(col[f.name] for f in fields), pa.array(d)], names=[*(f.name for f in fields), name])

    return rows.mapInArrow(measure, T.StructType([*fields, T.StructField(name, T.DoubleType())]))


def trip_lines(fixes: DataFrame) -> DataFrame:
    """One row a trip: pts, array of (seq, x, y) in order."""
    return fixes.groupBy("trip_id").agg(F.array_sort(F.collect_list(F.struct("seq", "x", "y"))).alias("pts"))


def near_vertices(trips: DataFrame, vertices: DataFrame, d_max: float) -> DataFrame:
    """trip_id, pts, vertex_id, d: vertices nearer than d_max to the trip's line.

    Cells of side d_max. A vertex that near to a piece lies in the piece's
    bounding cells grown by one, so the join on cells loses none.
    """
    cell = lambda c: F.floor(c / d_max).cast("int")
    n = F.size("pts")
    at = lambda i: F.element_at("pts", i)
    pieces = F.transform(
        F.sequence(F.lit(1), F.greatest(n - 1, F.lit(1))),
        lambda i: F.struct(F.least(at(i)["x"], at(F.least(i + 1, n))["x"]).alias("x0"), F.greatest(at(i)["x"], at(F.least(i + 1, n))["x"]).alias("x1"), F.least(at(i)["y"], at(F.least(i + 1, n))["y"]).alias("y0"), F.greatest(at(i)["y"], at(F.least(i + 1, n))["y"]).alias("y1")),
    )
    grid = lambda p: F.flatten(
        F.transform(F.sequence(cell(p["x0"]) - 1, cell(p["x1"]) + 1), lambda cx: F.transform(F.sequence(cell(p["y0"]) - 1, cell(p["y1"]) + 1), lambda cy: F.struct(cx.alias("cx"), cy.alias("cy"))))
    )
    cells = trips.select("trip_id", "pts", F.explode(F.array_distinct(F.flatten(F.transform(pieces, grid)))).alias("c")).select("trip_id", "pts", "c.*")
    v = vertices.select("vertex_id", "x", "y", cell(F.col("x")).alias("cx"), cell(F.col("y")).alias("cy"))
    joined = cells.join(v, ["cx", "cy"]).select("trip_id", "vertex_id", "x", "y", "pts")
    return measured(joined, "pts", "d", d_max, keep_line=True)


def trip_segments(near: DataFrame, segments: DataFrame) -> DataFrame:
    """Pieces whose points all are near the trip: trip_id, pts, the piece, d_back."""
    maps = near.groupBy("trip_id").agg(F.first("pts").alias("pts"), F.map_from_entries(F.collect_list(F.struct("vertex_id", "d"))).alias("m"))
    starts = maps.select("trip_id", "pts", "m", F.explode(F.map_keys("m")).alias("start_vertex"))
    joined = starts.join(segments, "start_vertex").where(F.forall("vertex_ids", lambda v: F.map_contains_key("m", v)))
    return joined.select("trip_id", "pts", "seg_id", "edge_ids", "edge_lens", "vertex_ids", "poly", F.array_max(F.transform("vertex_ids", lambda v: F.element_at("m", v))).alias("d_back"))


def build(fixes: DataFrame, segments: DataFrame, vertices: DataFrame, cfg: MatchConfig, detail: bool = False, by_trip: bool = False) -> DataFrame:
    """Candidates: trip_id, seq, seg_id, d_point, d_back, d_curve (under d_max); with detail also the piece's arrays.

    by_trip: where the pieces are few enough to be broadcast, one row a trip as lattice takes it (see shared.by_trip).
    """
    if by_trip:
        from roadmatch.operators import shared

        if (few := shared.of(segments, vertices, cfg)) is not None:
            return shared.by_trip(fixes, few, cfg)
    own = trip_segments(near_vertices(trip_lines(fixes), vertices, cfg.d_max_m), segments)
    more = ["edge_ids", "edge_lens", "poly"] if detail else []
    if cfg.distance == "frechet":  # the piece against the part of the trip around it
        each = own.select("*", F.explode("pts").alias("p")).withColumn("d_point", point_polyline(F.col("p.x"), F.col("p.y"), F.col("poly")))
        d = F.greatest("d_point", frechet(F.col("poly"), F.filter("pts", lambda q: (q["seq"] >= F.col("p.seq") - 1) & (q["seq"] <= F.col("p.seq") + 1))))
        return each.select("trip_id", F.col("p.seq").alias("seq"), "seg_id", "d_point", "d_back", d.alias("d_curve"), *more).where(F.round("d_curve", 6) < cfg.d_max_m)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = dict(zip(b.schema.names, b.columns, strict=True))
            p_off, seq, px, py = lists_of(col["pts"], "seq", "x", "y")
            off, x, y = lists_of(col["poly"], "x", "y")
            row = np.repeat(np.arange(b.num_rows), np.diff(p_off))
            d_point = line_distances(row, px, py, off, x, y)
            back = col["d_back"].to_numpy()[row]
            d = d_point if cfg.distance == "point" else np.maximum(d_point, back)
            keep = np.flatnonzero(np.round(d, 6) < cfg.d_max_m)
            at = pa.array(row[keep])
            yield pa.RecordBatch.from_arrays(
                [col["trip_id"].take(at), pa.array(seq[keep], pa.int32()), col["seg_id"].take(at), pa.array(d_point[keep]), pa.array(back[keep]), pa.array(d[keep]), *(col[n].take(at) for n in more)],
                names=["trip_id", "seq", "seg_id", "d_point", "d_back", "d_curve", *more],
            )

    kinds = {f.name: f for f in own.schema}
    numbers = [T.StructField(n, T.DoubleType()) for n in ("d_point", "d_back", "d_curve")]
    schema = T.StructType([kinds["trip_id"], T.StructField("seq", T.IntegerType()), kinds["seg_id"], *numbers, *(kinds[n] for n in more)])
    return own.select("trip_id", "pts", "seg_id", "poly", "d_back", *(n for n in more if n != "poly")).mapInArrow(measure, schema)


def per_fix(fixes: DataFrame, vertices: DataFrame, edges: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Of all candidates of each fix: n, total (whole millimetres of d_curve), least_id, and the nearest (d in rounded metres, then seg_id).

    The same candidates as those of build over all pieces, told per fix and tile where they are found.
    """
    if cfg.distance == "frechet":
        raise ValueError("per_fix knows point and curve distances; use build")
    names = ["trip_id", "seq", "n", "total", "least_id", "d", "seg_id"]

    def told(trip: np.ndarray, seq: np.ndarray, ids: pa.Array, got: tuple[np.ndarray, ...]) -> Iterator[pa.RecordBatch]:
        fix, piece, _, _, d = got
        near = np.round(d, 6)
        order = np.lexsort((piece, near, fix))
        fix, piece, near, d = fix[order], piece[order], near[order], d[order]
        starts = np.flatnonzero(np.r_[True, fix[1:] != fix[:-1]]) if len(fix) else np.zeros(0, np.int64)
        if not len(starts):
            return
        whole = np.floor(d * 1000)
        total = np.add.reduceat((whole + (d * 1000 - whole >= 0.5)).astype(np.int64), starts)
        least = np.minimum.reduceat(piece, starts)  # pieces are numbered by name
        at = fix[starts]
        n = np.diff(np.r_[starts, len(fix)])
        yield pa.RecordBatch.from_arrays(
            [pa.array(trip[at]), pa.array(seq[at], pa.int32()), pa.array(n), pa.array(total), ids.take(pa.array(least)), pa.array(near[starts]), ids.take(pa.array(piece[starts]))], names=names
        )

    part = matched_by_tile(trip_lines(fixes), vertices, edges, cfg, told, "trip_id long, seq int, n long, total long, least_id string, d double, seg_id string")
    return part.groupBy("trip_id", "seq").agg(F.sum("n").alias("n"), F.sum("total").alias("total"), F.min("least_id").alias("least_id"), F.min(F.struct("d", "seg_id")).alias("nearest"))


def by_point_only(fixes: DataFrame, segments: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Candidates by the sample-to-piece distance alone: also pieces that reach far from the trip."""
    d = cfg.d_max_m
    cell = lambda c: F.floor(c / d).cast("int")
    xs, ys = F.transform("poly", lambda p: p["x"]), F.transform("poly", lambda p: p["y"])
    reach = segments.select("seg_id", "poly", F.explode(F.sequence(cell(F.array_min(xs)) - 1, cell(F.array_max(xs)) + 1)).alias("cx"), ys.alias("ys"))
    reach = reach.select("seg_id", "poly", "cx", F.explode(F.sequence(cell(F.array_min("ys")) - 1, cell(F.array_max("ys")) + 1)).alias("cy"))
    f = fixes.select("trip_id", "seq", "x", "y", cell(F.col("x")).alias("cx"), cell(F.col("y")).alias("cy"))
    joined = f.join(reach, ["cx", "cy"]).select("trip_id", "seq", "x", "y", "seg_id", "poly")
    return measured(joined, "poly", "d_point", d).select("trip_id", "seq", "seg_id", "d_point")


def empty_fixes(fixes: DataFrame, candidates: DataFrame) -> DataFrame:
    """Fixes without a candidate."""
    return fixes.join(candidates.select("trip_id", "seq"), ["trip_id", "seq"], "left_anti")


def on_empty(fixes: DataFrame, candidates: DataFrame, segments: DataFrame, policy: str, radius: float) -> tuple[DataFrame, DataFrame]:
    """Fixes and candidates after the policy for fixes without candidates.

    skip_point drops such fixes; nearest gives them the pieces whose line is
    nearest within 2 * radius; split_trip starts a new trip after each.
    """
    if policy == "skip_point":
        return fixes.join(candidates.select("trip_id", "seq").distinct(), ["trip_id", "seq"], "left_semi"), candidates
    gone = empty_fixes(fixes, candidates)
    if policy == "nearest":
        wide = by_point_only(gone, segments, MatchConfig(d_max_m=2 * radius))
        best = wide.groupBy("trip_id", "seq").agg(F.min(F.struct(F.round("d_point", 6).alias("d"), "seg_id", "d_point")).alias("b"))
        more = best.select("trip_id", "seq", "b.seg_id", "b.d_point", F.lit(None).cast("double").alias("d_back"), F.col("b.d_point").alias("d_curve"))
        return fixes, candidates.select("trip_id", "seq", "seg_id", "d_point", "d_back", "d_curve").unionByName(more)
    if policy == "split_trip":
        from pyspark.sql import Window

        flag = fixes.join(gone.select("trip_id", "seq", F.lit(1).alias("gone")), ["trip_id", "seq"], "left")
        part = F.sum(F.coalesce("gone", F.lit(0))).over(Window.partitionBy("trip_id").orderBy("seq"))
        split = flag.withColumn("part", part).where("gone IS NULL").drop("gone")
        named = split.select("trip_id", "seq", (F.col("trip_id") * 1000 + F.col("part")).alias("new_id"), "ts", "x", "y")
        told = candidates.join(named.select("trip_id", "seq", "new_id"), ["trip_id", "seq"]).drop("trip_id").withColumnRenamed("new_id", "trip_id")
        return named.drop("trip_id").withColumnRenamed("new_id", "trip_id").select("trip_id", "seq", "ts", "x", "y"), told
    raise ValueError(f"unknown policy: {policy}")


def stats(fixes: DataFrame, counts: DataFrame) -> DataFrame:
    """Candidates a fix: mean, median, most, and fixes without. counts: trip_id, seq, n of the fixes that have any."""
    n = counts.select("trip_id", "seq", "n")
    each = fixes.select("trip_id", "seq").join(n, ["trip_id", "seq"], "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return each.agg(
        F.count("*").alias("fixes"), F.round(F.avg("n"), 4).alias("mean_candidates"), F.percentile("n", 0.5).alias("median_candidates"),
        F.max("n").alias("most_candidates"), F.count(F.when(F.col("n") == 0, 1)).alias("empty_fixes"),
    )

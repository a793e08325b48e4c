"""The map in square tiles: pieces grow inside a kernel that holds a tile and all roads within a piece's reach of it.

A piece belongs to the tile of its start vertex. It goes no farther from there than
its length (times the largest ratio of a road's straight line to its length), so a
tile with its surroundings of that width gives the same pieces as the whole map.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadmatch.config import MatchConfig
from roadmatch.functions.geometry import shape_turn

FITS = 1e-9
#: Roads of a tile on average, and start vertices that grow at once.
TILE_EDGES = 4000
STARTS = 512
REASONS = pa.array(["length", "turn", "dead_end"])
SHAPE = "array<struct<x:double,y:double>>"
VERTEX = {"own": "boolean", "vertex_id": "long", "x": "double", "y": "double"}
EDGE = {"edge_id": "long", "src": "long", "dst": "long", "und": "long", "length_m": "double", "bend": "double", "shape": SHAPE}


@dataclass(frozen=True)
class Grid:
    """Square tiles of a side (infinite: one tile) and the width of a tile's surroundings."""

    side: float
    reach: float
    tiles: int

    def of(self, c):
        return F.lit(0) if math.isinf(self.side) else F.floor(c / self.side).cast("int")

    def around(self, low, high, by: float | None = None):
        """Numbers of the tiles that an interval, grown by ``by`` (none: the reach), touches."""
        by = self.reach if by is None else by
        return F.array(F.lit(0)) if math.isinf(self.side) else F.sequence(self.of(low - by), self.of(high + by))


def grid_of(edges: DataFrame, cfg: MatchConfig) -> Grid | None:
    """Tiles for the pieces of cfg; none without edges."""
    a, b = F.element_at("shape", 1), F.element_at("shape", -1)
    straight = F.hypot(b["x"] - a["x"], b["y"] - a["y"])
    box = [f(a[c]).alias(f"{n}{c}") for n, f in (("l", F.min), ("h", F.max)) for c in "xy"]
    r = edges.agg(F.count("*").alias("n"), F.max(straight).alias("longest"), F.max(F.when(straight > 0, F.when(F.col("length_m") > 0, straight / F.col("length_m")).otherwise(F.lit(math.inf)))).alias("ratio"), *box).first()
    if not r.n:
        return None
    reach = cfg.k_m * max(1.0, r.ratio or 1.0) + (r.longest if cfg.boundary == "cover" else 0.0) + 1
    side = max(4 * cfg.k_m, math.sqrt(max((r.hx - r.lx) * (r.hy - r.ly), 1.0) * TILE_EDGES / r.n))
    if math.isinf(reach):
        return Grid(math.inf, reach, 1)
    return Grid(side, reach, (int((r.hx - r.lx) // side) + 2) * (int((r.hy - r.ly) // side) + 2))


def nulls(kinds: dict[str, str]) -> list[Column]:
    return [F.lit(None).cast(kind).alias(name) for name, kind in kinds.items()]


def map_rows(vertices: DataFrame, edges: DataFrame, cfg: MatchConfig, grid: Grid) -> DataFrame:
    """Vertices and edges (columns of VERTEX, then of EDGE), once for each tile that needs them."""
    v = vertices.select("vertex_id", "x", "y", F.explode(grid.around(F.col("x"), F.col("x"))).alias("tx")).select("*", F.explode(grid.around(F.col("y"), F.col("y"))).alias("ty"))
    own = (F.col("tx") == grid.of(F.col("x"))) & (F.col("ty") == grid.of(F.col("y")))
    v = v.select("tx", "ty", F.lit(0).alias("kind"), own.alias("own"), "vertex_id", "x", "y", *nulls(EDGE))
    s = F.element_at("shape", 1)
    bend = shape_turn(F.col("shape")) if cfg.turn_on_shape else F.lit(0.0)
    e = edges.select("edge_id", "src", "dst", F.least("edge_id", "twin_id").alias("und"), "length_m", bend.alias("bend"), "shape", F.explode(grid.around(s["x"], s["x"])).alias("tx"))
    e = e.select("*", F.explode(grid.around(s["y"], s["y"])).alias("ty"))
    return v.unionByName(e.select("tx", "ty", F.lit(0).alias("kind"), *nulls(VERTEX), *EDGE))


def by_tile(rows: DataFrame, grid: Grid) -> DataFrame:
    """Rows of one tile in one partition, one after another by kind."""
    most = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(min(grid.tiles, most), "tx", "ty").sortWithinPartitions("tx", "ty", "kind")


def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple[int, int, int], pa.RecordBatch]]:
    """Slices of the batches that hold one tile and kind."""
    for b in batches:
        tx, ty, kind = (b.column(b.schema.get_field_index(n)).to_numpy(zero_copy_only=False) for n in ("tx", "ty", "kind"))
        cuts = np.flatnonzero(np.r_[True, (tx[1:] != tx[:-1]) | (ty[1:] != ty[:-1]) | (kind[1:] != kind[:-1])]) if b.num_rows else np.zeros(0, np.int64)
        for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), b.num_rows], strict=True):
            yield (int(tx[lo]), int(ty[lo]), int(kind[lo])), b.slice(lo, hi - lo)


def spans(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row of each, and each, of the numbers start, start + 1, ... of every row."""
    row = np.repeat(np.arange(len(sizes)), sizes)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(sizes) - sizes - starts, sizes)


class Streets:
    """Roads of a tile and its surroundings, as arrays; roads lie sorted by source."""

    def __init__(self, rows: pa.Table):
        edge = rows.filter(compute.is_valid(rows.column("edge_id")))
        point = rows.filter(compute.is_valid(rows.column("vertex_id")))
        get = lambda t, n: t.column(n).to_numpy()
        vid = get(point, "vertex_id")
        self.names = np.unique(np.concatenate([vid, get(edge, "src"), get(edge, "dst")]))
        self.x, self.y = np.full(len(self.names), np.nan), np.full(len(self.names), np.nan)
        at = np.searchsorted(self.names, vid)
        self.x[at], self.y[at] = get(point, "x"), get(point, "y")
        self.starts = np.sort(at[np.asarray(point.column("own").to_pylist(), bool)])
        order = np.lexsort((get(edge, "edge_id"), get(edge, "src")))
        edge = edge.take(pa.array(order)).combine_chunks()
        self.edge_id, self.length, self.bend = (get(edge, n) for n in ("edge_id", "length_m", "bend"))
        self.src, self.dst = np.searchsorted(self.names, get(edge, "src")), np.searchsorted(self.names, get(edge, "dst"))
        self.und = np.unique(get(edge, "und"), return_inverse=True)[1]
        self.first = np.searchsorted(self.src, np.arange(len(self.names) + 1))
        shape = edge.column("shape").combine_chunks() if edge.num_rows else pa.array([], pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())])))
        points = shape.flatten()
        self.p_off = np.r_[0, np.cumsum(shape.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)
        self.px, self.py = (points.field(n).to_numpy(zero_copy_only=False) for n in "xy")
        a, z = self.p_off[:-1], self.p_off[1:] - 1
        self.ax, self.ay = self.px[np.minimum(a + 1, z)] - self.px[a], self.py[np.minimum(a + 1, z)] - self.py[a]
        self.bx, self.by = self.px[z] - self.px[np.maximum(z - 1, a)], self.py[z] - self.py[np.maximum(z - 1, a)]

    def grow(self, start: np.ndarray, cfg: MatchConfig) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """All pieces from the start vertices, those of each number of roads at once: start, roads, length, turn, reason."""
        path = np.zeros((len(start), 0), np.int64)
        length, turn = np.zeros(len(start)), np.zeros(len(start))
        while len(start):
            hops = path.shape[1]
            at = self.dst[path[:, -1]] if hops else start
            row, e = spans(self.first[at], self.first[at + 1] - self.first[at])
            mark = np.arange(len(self.und)) if cfg.allow_uturn else self.und
            free = np.ones(len(row), bool)
            for j in range(hops):
                free &= mark[path[row, j]] != mark[e]
            n_free = np.bincount(row[free], minlength=len(start))
            turned = turn > cfg.turn_limit
            if cfg.boundary == "cover":
                fits, full = free, length >= cfg.k_m
                ends = full | turned | (n_free == 0)
                reason = np.where(turned, 1, np.where(full, 0, 2))
                told = ends
            else:
                fits = free & (length[row] + self.length[e] <= cfg.k_m + FITS)
                n_fits = np.bincount(row[fits], minlength=len(start))
                ends = turned | (n_fits == 0)
                reason = np.where(turned, 1, np.where((n_free == 0), 2, 0))
                told = ends | (n_fits < n_free) if cfg.stop == "some" else ends
                reason = np.where(ends, reason, 0)
            if hops and told.any():
                yield start[told], path[told], length[told], turn[told], reason[told]
            go = fits & ~ends[row]
            row, e = row[go], e[go]
            angle = np.zeros(len(row))
            if hops:
                hx, hy = self.bx[path[row, -1]], self.by[path[row, -1]]
                angle = np.abs(np.arctan2(hx * self.ay[e] - hy * self.ax[e], hx * self.ax[e] + hy * self.ay[e]))
            start, length, turn = start[row], length[row] + self.length[e], turn[row] + angle + self.bend[e]
            path = np.concatenate([path[row], e[:, None]], axis=1)

    def pieces(self, cfg: MatchConfig) -> Iterator[tuple]:
        """Groups of pieces, STARTS start vertices at a time."""
        for lo in range(0, len(self.starts), STARTS):
            yield from self.grow(self.starts[lo : lo + STARTS], cfg)

    def ids(self, path: np.ndarray) -> pa.Array:
        """Names of pieces: their roads' ids."""
        text = pa.array(self.edge_id).cast(pa.string())
        return compute.binary_join_element_wise(*(text.take(pa.array(path[:, j])) for j in range(path.shape[1])), "-")

    def listed(self, group: tuple) -> pa.RecordBatch:
        """Pieces of one group under schema.SEGMENTS."""
        start, path, length, turn, reason = group
        n, hops = path.shape
        lists = lambda values, size: pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * size, pa.int32()), pa.array(values.ravel()))
        skip = np.where(np.arange(hops) > 0, 1, 0)[None, :]
        sizes = self.p_off[path + 1] - self.p_off[path] - skip
        _, at = spans((self.p_off[path] + skip).ravel(), sizes.ravel())
        off = np.r_[0, np.cumsum(sizes.sum(axis=1))]
        points = pa.StructArray.from_arrays([pa.array(self.px[at]), pa.array(self.py[at])], ["x", "y"])
        vertices = np.concatenate([self.names[start][:, None], self.names[self.dst[path]]], axis=1)
        columns = [
            self.ids(path), pa.array(vertices[:, 0]), pa.array(vertices[:, -1]), lists(self.edge_id[path], hops), lists(self.length[path], hops), lists(vertices, hops + 1),
            pa.ListArray.from_arrays(pa.array(off, pa.int32()), points), pa.array(length), pa.array(turn), REASONS.take(pa.array(reason)),
        ]
        return pa.RecordBatch.from_arrays(columns, names=["seg_id", "start_vertex", "end_vertex", "edge_ids", "edge_lens", "vertex_ids", "poly", "length_m", "turn_rad", "stop_reason"])


def streets(batches: Iterator[pa.RecordBatch]) -> Iterator[Streets]:
    """The tiles of a partition that hold map rows only."""
    key, held = None, []
    for k, part in runs(batches):
        if k != key and held:
            yield Streets(pa.Table.from_batches(held))
            held = []
        key = k
        held.append(part)
    if held:
        yield Streets(pa.Table.from_batches(held))


#: Cells (trips by vertices or roads) and fixes that a kernel holds at once, unless one trip has more.
CELLS = 4_000_000
FIXES = 10_000


class Pieces:
    """Pieces as a tree of their roads: a trip follows a road only while all crossings so far are near its line.

    x, y: crossings; src, dst and the polylines p_off, px, py: roads; paths: the
    roads of each piece, short ones filled with -1. Pieces are numbered as given.
    """

    def __init__(self, x: np.ndarray, y: np.ndarray, src: np.ndarray, dst: np.ndarray, p_off: np.ndarray, px: np.ndarray, py: np.ndarray, paths: np.ndarray):
        self.x, self.y, self.src, self.dst, self.p_off, self.px, self.py = x, y, src, dst, p_off, px, py
        self.levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # children of the nodes above, their road, the piece that ends there
        size = (paths >= 0).sum(axis=1)
        node = src[paths[:, 0]] if len(paths) else np.zeros(0, np.int64)
        above = len(x)
        for j in range(paths.shape[1]):
            on = np.flatnonzero(size > j)
            names, where = np.unique(node[on] * len(src) + paths[on, j], return_inverse=True)
            piece = np.full(len(names), -1)
            ends = size[on] == j + 1
            piece[where[ends]] = on[ends]
            self.levels.append((np.searchsorted(names // len(src), np.arange(above + 1)), names % len(src), piece))
            node[on] = where
            above = len(names)
        self.by_src = np.argsort(src, kind="stable")
        self.first = np.searchsorted(src[self.by_src], np.arange(len(x) + 1))

    def columns(self, d_max: float):
        """Crossings in columns of width d_max, by y inside: order, first column, number, key by column and y."""
        there = np.flatnonzero(~np.isnan(self.x))
        col = np.floor(self.x[there] / d_max).astype(np.int64)
        order = np.lexsort((self.y[there], col))
        return there[order], col[order], self.y[there[order]]

    def near(self, off: np.ndarray, fx: np.ndarray, fy: np.ndarray, d_max: float, columns) -> np.ndarray:
        """Distance of each crossing (column) to the line of each trip (row); infinite from d_max on."""
        at, col, y = columns
        out = np.full((len(off) - 1) * len(self.x), np.inf)
        if not len(at):
            return out
        n = np.maximum(np.diff(off) - 1, 1)
        trip, a = spans(off[:-1], n)
        b = np.minimum(a + 1, off[trip + 1] - 1)
        wide = d_max + 1
        low, high = (np.floor(f(fx[a], fx[b]) / d_max + s * wide / d_max).astype(np.int64) for f, s in ((np.minimum, -1), (np.maximum, 1)))
        low, high = np.maximum(low, col[0]), np.minimum(high, col[-1])
        part, c = spans(low, np.maximum(high - low + 1, 0))
        base = y.min() - 1
        width = y.max() - base + 1
        key = (col - col[0]) * width + (y - base)
        lo = np.searchsorted(key, (c - col[0]) * width + np.clip(np.minimum(fy[a], fy[b])[part] - wide - base, 0, width))
        hi = np.searchsorted(key, (c - col[0]) * width + np.clip(np.maximum(fy[a], fy[b])[part] + wide - base, 0, width), side="right")
        line, i = spans(lo, np.maximum(hi - lo, 0))
        part, v = part[line], at[i]
        p, q = a[part], b[part]
        d = to_line(self.x[v], self.y[v], fx[p], fy[p], fx[q], fy[q])
        np.minimum.at(out, trip[part] * len(self.x) + v, d)
        out[~(np.round(out, 6) < d_max)] = np.inf
        return out

    def matches(self, off: np.ndarray, fx: np.ndarray, fy: np.ndarray, cfg: MatchConfig) -> Iterator[tuple[np.ndarray, ...]]:
        """fix, piece, d_point, d_back, d of all candidates; off: where each trip's fixes begin."""
        columns = self.columns(cfg.d_max_m)
        at, most = 0, max(1, CELLS // max(len(self.x), len(self.src), 1))
        while at < len(off) - 1:
            to = min(at + most, max(at + 1, int(np.searchsorted(off, off[at] + FIXES, side="right")) - 1))
            for fix, *rest in self.matched(off[at : to + 1] - off[at], fx[off[at] : off[to]], fy[off[at] : off[to]], cfg, columns):
                yield fix + off[at], *rest
            at = to

    def matched(self, off: np.ndarray, fx: np.ndarray, fy: np.ndarray, cfg: MatchConfig, columns) -> Iterator[tuple[np.ndarray, ...]]:
        from roadmatch.operators.candidates import line_distances

        n_v, n_e = len(self.x), len(self.src)
        back = self.near(off, fx, fy, cfg.d_max_m, columns)
        near = np.flatnonzero(np.isfinite(back))
        if not len(near):
            return
        trip, v = near // n_v, near % n_v
        # distances of all fixes of a trip to each road with both ends near, once
        row, i = spans(self.first[v], self.first[v + 1] - self.first[v])
        e = self.by_src[i]
        keep = np.isfinite(back[trip[row] * n_v + self.dst[e]])
        road_trip, e = trip[row[keep]], e[keep]
        place = np.full((len(off) - 1) * n_e, -1, np.int32)
        place[road_trip * n_e + e] = np.arange(len(e))
        fixes = np.diff(off)
        one, fix = spans(off[road_trip], fixes[road_trip])
        d_road = line_distances(e[one], fx[fix], fy[fix], self.p_off, self.px, self.py)
        begin = np.cumsum(fixes[road_trip]) - fixes[road_trip]
        node, worst, roads = v, back[near], np.zeros((len(near), 0), np.int32)
        for first, edge, piece in self.levels:
            row, child = spans(first[node], first[node + 1] - first[node])
            own = place[trip[row] * n_e + edge[child]]
            go = own >= 0
            row, child, own = row[go], child[go], own[go]
            trip, node = trip[row], child
            worst = np.maximum(worst[row], back[trip * n_v + self.dst[edge[child]]])
            roads = np.concatenate([roads[row], own[:, None]], axis=1)
            ends = np.flatnonzero(piece[node] >= 0)
            if not len(ends):
                continue
            who, fix = spans(off[trip[ends]], fixes[trip[ends]])
            step = fix - off[trip[ends]][who]
            d_point = np.full(len(who), np.inf)
            for j in range(roads.shape[1]):
                np.minimum(d_point, d_road[begin[roads[ends, j]][who] + step], out=d_point)
            d_back = worst[ends][who]
            d = d_point if cfg.distance == "point" else np.maximum(d_point, d_back)
            kept = np.flatnonzero(np.round(d, 6) < cfg.d_max_m)
            yield fix[kept], piece[node[ends]][who[kept]], d_point[kept], d_back[kept], d[kept]


def to_line(px, py, ax, ay, bx, by):
    """Distance of points to the lines from a to b."""
    dx, dy = bx - ax, by - ay
    size = dx * dx + dy * dy
    t = np.clip(((px - ax) * dx + (py - ay) * dy) / np.where(size > 0, size, 1.0), 0.0, 1.0)
    ex, ey = px - (ax + t * dx), py - (ay + t * dy)
    return np.sqrt(ex * ex + ey * ey)


def grown_pieces(own: Streets, cfg: MatchConfig) -> tuple[pa.Array, Pieces]:
    """The pieces of a tile in the order of their names."""
    paths = [g[1] for g in own.pieces(cfg)]
    most = max((p.shape[1] for p in paths), default=0)
    if not most:
        return pa.array([], pa.string()), Pieces(own.x, own.y, own.src, own.dst, own.p_off, own.px, own.py, np.zeros((0, 0), np.int64))
    ids = pa.concat_arrays([own.ids(p) for p in paths])
    every = np.concatenate([np.pad(p, ((0, 0), (0, most - p.shape[1])), constant_values=-1) for p in paths])
    order = compute.sort_indices(ids)
    return ids.take(order), Pieces(own.x, own.y, own.src, own.dst, own.p_off, own.px, own.py, every[order.to_numpy()])


TRIP = {"trip_id": "long", "pts": "array<struct<seq:int,x:double,y:double>>"}


def trip_rows(lines: DataFrame, grid: Grid, d_max: float) -> DataFrame:
    """Trips (trip_id, pts), once for each tile where a piece near them may start."""
    n = F.size("pts")
    at = lambda i: F.element_at("pts", i)
    low = lambda i, c: F.least(at(i)[c], at(F.least(i + 1, n))[c])
    high = lambda i, c: F.greatest(at(i)[c], at(F.least(i + 1, n))[c])
    cross = lambda i: F.flatten(
        F.transform(grid.around(low(i, "x"), high(i, "x"), d_max), lambda tx: F.transform(grid.around(low(i, "y"), high(i, "y"), d_max), lambda ty: F.struct(tx.alias("tx"), ty.alias("ty"))))
    )
    own = F.array_distinct(F.flatten(F.transform(F.sequence(F.lit(1), F.greatest(n - 1, F.lit(1))), cross)))
    return lines.select(F.explode(own).alias("t"), *TRIP).select("t.tx", "t.ty", F.lit(1).alias("kind"), *nulls(VERTEX), *nulls(EDGE), *TRIP)


def matched_by_tile(lines: DataFrame, vertices: DataFrame, edges: DataFrame, cfg: MatchConfig, told, kinds: str) -> DataFrame:
    """told(trip_id of each fix, seq of each fix, names of the pieces, matches) over all trips, with the pieces grown where they are needed.

    A piece is met in the tile of its start only. All the matches of a trip in a
    tile come in one call or several; trips that cross tiles are told in each.
    """
    from roadmatch.operators.candidates import lists_of

    grid = grid_of(edges, cfg)
    if grid is None:
        return vertices.sparkSession.createDataFrame([], kinds)

    def match(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, ids, pieces = None, [], None, None
        for (tx, ty, kind), part in runs(batches):
            if (tx, ty) != key:
                key, held, pieces = (tx, ty), [], None
            if kind == 0:
                held.append(part.select([*VERTEX, *EDGE]))
                continue
            if pieces is None:
                ids, pieces = grown_pieces(Streets(pa.Table.from_batches(held)), cfg) if held else (None, None)
                held = []
            if pieces is None or not len(ids):
                continue
            off, seq, x, y = lists_of(part.column(part.schema.get_field_index("pts")), "seq", "x", "y")
            trip = np.repeat(part.column(part.schema.get_field_index("trip_id")).to_numpy(), np.diff(off))
            for got in pieces.matches(off, x, y, cfg):
                yield from told(trip, seq, ids, got)

    rows = map_rows(vertices, edges, cfg, grid).select("*", *nulls(TRIP)).unionByName(trip_rows(lines, grid, cfg.d_max_m))
    return by_tile(rows, grid).mapInArrow(match, kinds)

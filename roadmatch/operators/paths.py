"""Matchers by roads alone, inside tiles: no task holds more of the map than its tile and what surrounds it.

A trip goes to the tile of its middle. A search that meets a crossing whose roads
may not all be there proves nothing: such a trip is left and goes to larger tiles,
at last to the whole map, so the paths are those of a search over all roads.
Roads are taken to begin and end where their crossings lie.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch.operators.candidates import lists_of, trip_lines
from roadmatch.operators.stitching import trace_trip
from roadmatch.operators.tiles import TILE_EDGES, Grid, runs, spans
from roadmatch.operators.viterbi import pick
from roadmatch.plans.lineage import settled

EDGE = {"edge_id": "long", "src": "long", "dst": "long", "length_m": "double", "shape": "array<struct<x:double,y:double>>"}
TRIP = {"trip_id": "long", "pts": "array<struct<seq:int,x:double,y:double>>"}
#: Trips that a kernel solves at once, and pairs of states of two neighbouring fixes.
AT_ONCE = 128
PAIRS = 4_000_000
#: Crossings in the table of lengths of ways before it begins anew.
SLOTS = 3000


class Beyond(Exception):
    """A search has left the roads that are known here."""


class _Ends:
    """(source, target, length) of a road, from arrays."""

    def __init__(self, roads: TileRoads):
        self.roads, self.known = roads, {}

    def __getitem__(self, e: int) -> tuple[int, int, float]:
        got = self.known.get(e)
        if got is None:
            r = self.roads
            got = self.known[e] = (int(r.src[e]), int(r.dst[e]), float(r.length[e]))
        return got


class TileRoads:
    """Roads of a tile and its surroundings; roads and crossings are numbered in the order of their ids."""

    def __init__(self, rows: pa.Table, inside: Callable[[np.ndarray, np.ndarray], np.ndarray], radius: float):
        edge = rows.sort_by("edge_id").combine_chunks()
        self.edge_id, self.length = edge.column("edge_id").to_numpy(), edge.column("length_m").to_numpy()
        src, dst = edge.column("src").to_numpy(), edge.column("dst").to_numpy()
        names = np.unique(np.r_[src, dst])
        self.src, self.dst = np.searchsorted(names, src), np.searchsorted(names, dst)
        self.p_off, self.px, self.py = lists_of(edge.column("shape"), "x", "y")
        x, y = np.empty(len(names)), np.empty(len(names))
        x[self.dst], y[self.dst] = self.px[self.p_off[1:] - 1], self.py[self.p_off[1:] - 1]
        x[self.src], y[self.src] = self.px[self.p_off[:-1]], self.py[self.p_off[:-1]]
        self.whole = inside(x, y)  # crossings whose roads are all here
        self.by_src = np.argsort(self.src, kind="stable")
        self.first = np.searchsorted(self.src[self.by_src], np.arange(len(names) + 1))
        self.lists: dict[int, list[tuple[float, int, int]]] = {}
        self.of = _Ends(self)
        self.ways: dict[tuple[int, int], tuple[float, list[int]] | None] = {}
        self.empty()
        # cells of side radius with the roads that come near them
        self.radius = radius
        n = np.diff(self.p_off)
        low, high = ([f.reduceat(c, self.p_off[:-1]) if len(n) else np.zeros(0) for c in (self.px, self.py)] for f in (np.minimum, np.maximum))
        (x0, y0), (x1, y1) = ([np.floor(c / radius).astype(np.int64) for c in p] for p in (low, high))
        row, cx = spans(x0 - 1, x1 - x0 + 3)
        at, cy = spans(y0[row] - 1, (y1 - y0 + 3)[row])
        row, cx = row[at], cx[at]
        self.base = (int(cx.min()), int(cy.min()), int(cy.max() - cy.min()) + 1) if len(cx) else (0, 0, 1)
        key = (cx - self.base[0]) * self.base[2] + cy - self.base[1]
        order = np.lexsort((row, key))
        self.cell, self.near_cell = key[order], row[order]

    def out(self, v: int) -> list[tuple[float, int, int]]:
        got = self.lists.get(v)
        if got is None:
            if not self.whole[v]:
                raise Beyond
            e = self.by_src[self.first[v] : self.first[v + 1]]
            got = self.lists[v] = list(zip(self.length[e].tolist(), e.tolist(), self.dst[e].tolist(), strict=True))
        return got

    def path(self, source: int, target: int, allowed=None, most: float = math.inf) -> tuple[float, list[int]] | None:
        """What Roads.path gives over all roads (allowed is not looked at), or Beyond."""
        if (source, target) in self.ways:
            got = self.ways[source, target]
            return got if got is not None and got[0] <= most else None
        best, came, heap = {source: 0.0}, {}, [(0.0, source)]
        while heap:
            d, v = heapq.heappop(heap)
            if v == target:
                way = []
                while v != source:
                    e = came[v]
                    way.append(e)
                    v = self.of[e][0]
                got = self.ways[source, target] = (d, way[::-1])
                return got
            if d > best[v]:
                continue
            for length, e, w in self.out(v):
                if d + length <= most and (w not in best or (d + length, e) < (best[w], came.get(w, e))):
                    best[w], came[w] = d + length, e
                    heapq.heappush(heap, (d + length, w))
        if math.isinf(most):
            self.ways[source, target] = None
        return None

    def reach(self, source: int, wanted: set[int], most: float) -> dict[int, float]:
        """Lengths to crossings, with all those wanted that are not farther than most; goes on where the last search from there ended.

        blind tells from which length on the searches from a crossing know nothing.
        """
        best, heap, done = self.searches.setdefault(source, ({source: 0.0}, [(0.0, source)], {}))
        left = wanted - done.keys()
        while left and heap and heap[0][0] <= most and heap[0][0] < self.blind[source]:
            d, v = heapq.heappop(heap)
            if v in done:
                continue
            done[v] = d
            left.discard(v)
            try:
                out = self.out(v)
            except Beyond:
                self.blind[source] = d
                break
            for length, _, w in out:
                if d + length < best.get(w, math.inf):
                    best[w] = d + length
                    heapq.heappush(heap, (d + length, w))
        return done

    def placed(self, v: np.ndarray) -> None:
        """Give crossings a row and a column in the table of lengths."""
        new = np.unique(v[(v >= 0) & (self.slot[v] == 0)])
        if not len(new):
            return
        size = self.used + len(new)
        if size > len(self.table):
            table = np.full((2 * size, 2 * size), np.nan)
            table[: self.used, : self.used] = self.table[: self.used, : self.used]
            table[0], table[:, 0] = np.inf, np.inf
            self.table = table
        self.slot[new] = np.arange(self.used, size)
        self.used = size

    def between(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        """Length of the way from each crossing in a to each in b of the same row (infinite beyond the row's most, or where -1), and where that is not proven (none: it is everywhere)."""
        if self.used > SLOTS:
            self.empty()
        self.placed(a)
        self.placed(b)
        sa, sb = self.slot[a][:, :, None], self.slot[b][:, None, :]
        mid = self.table[sa, sb]
        unknown = np.isnan(mid)
        blind = None
        if unknown.any():
            row, i, j = np.nonzero(unknown)
            pair, at = np.unique(a[row, i] * len(self.slot) + b[row, j], return_inverse=True)
            far = np.zeros(len(pair))
            np.maximum.at(far, at, most[row])
            source, target = pair // len(self.slot), pair % len(self.slot)
            cuts = np.flatnonzero(np.r_[True, source[1:] != source[:-1]])
            for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), len(pair)], strict=True):
                wanted = target[lo:hi].tolist()
                done = self.reach(int(source[lo]), set(wanted), float(far[lo:hi].max()))
                self.table[self.slot[source[lo]], self.slot[target[lo:hi]]] = [done.get(w, math.nan) for w in wanted]
            mid[unknown] = self.table[self.slot[a[row, i]], self.slot[b[row, j]]]
            unknown = np.isnan(mid)
            blind = unknown & (self.blind[a] <= most[:, None])[:, :, None]
            mid[unknown] = np.inf
        mid[mid > most[:, None, None]] = np.inf
        return mid, blind

    def empty(self) -> None:
        """Forget the table of lengths and the searches."""
        self.slot, self.used = np.zeros(len(self.whole) + 1, np.int64), 1  # the last one: of -1, no crossing
        self.table = np.full((1, 1), np.inf)
        self.searches: dict[int, tuple[dict[int, float], list[tuple[float, int]], dict[int, float]]] = {}
        self.blind = np.full(len(self.whole) + 1, np.inf)

    def states(self, fx: np.ndarray, fy: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """fix, road, d of all roads nearer than the radius to a fix, by fix and road."""
        cx, cy = (np.floor(c / self.radius) - b for c, b in ((fx, self.base[0]), (fy, self.base[1])))
        there = (cx >= 0) & (cy >= 0) & (cy < self.base[2])
        key = np.where(there, np.where(there, cx, 0) * self.base[2] + np.where(there, cy, 0), -1).astype(np.int64)
        lo, hi = np.searchsorted(self.cell, key), np.searchsorted(self.cell, key, side="right")
        fix, at = spans(lo, hi - lo)
        road = self.near_cell[at]
        d = self.along(road, fx[fix], fy[fix])[2]
        keep = np.round(d, 6) < self.radius
        return fix[keep], road[keep], d[keep]

    def along(self, road: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Offset of the nearest point of each road, its distance by that offset, and the least distance (as snap, along and line_distances give them)."""
        n = np.maximum(self.p_off[road + 1] - self.p_off[road] - 1, 1)
        row, a = spans(self.p_off[road], n)
        b = np.minimum(a + 1, self.p_off[road + 1][row] - 1)
        ax, ay = self.px[a], self.py[a]
        dx, dy = self.px[b] - ax, self.py[b] - ay
        qx, qy = x[row], y[row]
        square = dx * dx + dy * dy
        size = np.sqrt(square)
        one = np.where(square > 0, square, 1.0)
        t = np.where(square > 0, np.clip(((qx - ax) * dx + (qy - ay) * dy) / one, 0.0, 1.0), 0.0)
        gx, gy = qx - ax - t * dx, qy - ay - t * dy
        d = np.sqrt(gx * gx + gy * gy)
        begin = np.cumsum(n) - n
        if len(row) == len(road):  # straight roads only
            start, pick = np.zeros(len(road)), np.arange(len(road))
        else:
            near = np.round(d, 9)
            least = np.flatnonzero(near == np.minimum.reduceat(near, begin)[row])
            pick = least[np.unique(row[least], return_index=True)[1]]
            so_far = np.cumsum(size) - size
            start = so_far[pick] - so_far[begin]
        off = start + t[pick] * size[pick]
        u = np.where(size[pick] > 0, np.minimum(1.0, (off - start) / np.where(size[pick] > 0, size[pick], 1.0)), 0.0)
        ex, ey = qx[pick] - (ax[pick] + u * dx[pick]), qy[pick] - (ay[pick] + u * dy[pick])
        return off, np.sqrt(ex * ex + ey * ey), np.minimum.reduceat(d, begin) if len(begin) else d

    def nearest(self, fx: np.ndarray, fy: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """fix, road, offset, d of the nearest road of each fix that has one; ties to the smaller id."""
        fix, road, d = self.states(fx, fy)
        order = np.lexsort((road, np.round(d, 6), fix))
        first = order[np.r_[True, np.diff(fix[order]) != 0]] if len(order) else order
        return fix[first], road[first], self.along(road[first], fx[fix[first]], fy[fix[first]])[0], d[first]


PATHS = "trip_id long, pos int, edge_id long, from_m double, to_m double, bridge boolean"


def traced(roads: TileRoads, trips: list[int], anchors: list[list[tuple[int, float]] | None]) -> pa.RecordBatch:
    """Paths through the anchors of each trip; trips without a proof (or without anchors: None) as a row of pos -1."""
    out: list[tuple] = []
    for t, own in zip(trips, anchors, strict=True):
        try:
            if own is None:
                raise Beyond
            out += [(t, i, *r) for i, r in enumerate(trace_trip(own, None, roads))]
        except Beyond:
            out.append((t, -1, -1, 0.0, 0.0, False))
    c = list(zip(*out, strict=True)) if out else [()] * 6
    e = np.array(c[2], np.int64)
    ids = np.where(e >= 0, roads.edge_id[np.maximum(e, 0)], -1) if len(e) else e
    return pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.int32()), pa.array(ids), pa.array(c[3], pa.float64()), pa.array(c[4], pa.float64()), pa.array(c[5], pa.bool_())], names=["trip_id", "pos", "edge_id", "from_m", "to_m", "bridge"])


def by_tiles(lines: DataFrame, edges: DataFrame, radius: float, told, kinds: str, name: str) -> DataFrame:
    """told(roads, trip_id, off, x, y, known) -> batches under kinds, over all trips; rows of trips that are left have pos -1.

    known: trips all of whose near roads are here. Each trip is told once: in the
    smallest tile where it is proven. kinds begins with trip_id, pos.
    """
    x, y = (F.transform("shape", pick(c)) for c in "xy")
    r = edges.select(*(f(v).alias(f"{n}{c}") for n, f in (("l", F.array_min), ("h", F.array_max)) for c, v in (("x", x), ("y", y)))).agg(
        F.count("*").alias("n"), F.max(F.hypot(F.col("hx") - F.col("lx"), F.col("hy") - F.col("ly"))).alias("longest"), F.min("lx").alias("lx"), F.max("hx").alias("hx"), F.min("ly").alias("ly"), F.max("hy").alias("hy"),
    ).first()
    if not r.n:
        return lines.sparkSession.createDataFrame([], kinds)
    wide = radius + r.longest
    side, out = max(4 * wide, math.sqrt(max((r.hx - r.lx) * (r.hy - r.ly), 1.0) * TILE_EDGES / r.n)), None
    while True:
        count = (int((r.hx - r.lx) // side) + 2) * (int((r.hy - r.ly) // side) + 2)
        grid = Grid(side, side / 2, count) if count > 4 else Grid(math.inf, math.inf, 1)
        got = settled(_tiled(lines, edges, grid, radius, wide, told, kinds), name)
        done = got.where("pos >= 0")
        out = done if out is None else out.unionByName(done)
        if math.isinf(grid.side) or got.where("pos < 0").isEmpty():
            return out
        lines = lines.join(got.where("pos < 0").select("trip_id").distinct(), "trip_id", "left_semi")
        side *= 4


def _tiled(lines: DataFrame, edges: DataFrame, grid: Grid, radius: float, wide: float, told, kinds: str) -> DataFrame:
    most = int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    copies = max(1, -(-2 * most // grid.tiles)) if not math.isinf(grid.side) else most  # of the map, so that few tiles make many tasks
    start = F.element_at("shape", 1)
    e = edges.select(*EDGE, F.explode(grid.around(start["x"], start["x"])).alias("tx")).select("*", F.explode(grid.around(start["y"], start["y"])).alias("ty")).select("*", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("salt"))
    none = lambda kinds: [F.lit(None).cast(k).alias(n) for n, k in kinds.items()]
    middle = lambda c: (F.array_min(F.transform("pts", lambda p: p[c])) + F.array_max(F.transform("pts", lambda p: p[c]))) / 2
    t = lines.select(grid.of(middle("x")).alias("tx"), grid.of(middle("y")).alias("ty"), F.pmod(F.col("trip_id"), F.lit(copies)).cast("int").alias("salt"), F.lit(1).alias("kind"), *none(EDGE), *TRIP)
    rows = e.select("tx", "ty", "salt", F.lit(0).alias("kind"), *EDGE, *none(TRIP)).unionByName(t)
    rows = rows.repartition(min(grid.tiles * copies, most), "tx", "ty", "salt").sortWithinPartitions("tx", "ty", "salt", "kind")
    side, reach = grid.side, grid.reach

    def match(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, roads = None, [], None
        for batch in batches:
            salt = batch.column(batch.schema.get_field_index("salt")).to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero(np.r_[True, salt[1:] != salt[:-1]]) if batch.num_rows else np.zeros(0, np.int64)
            for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), batch.num_rows], strict=True):
                for (tx, ty, kind), part in runs([batch.slice(lo, hi - lo)]):
                    if (tx, ty, int(salt[lo])) != key:
                        key, held, roads = (tx, ty, int(salt[lo])), [], None
                    if kind == 0:
                        held.append(part.select(list(EDGE)))
                        continue

                    def inside(x, y, by=0.0, tx=tx, ty=ty):
                        if math.isinf(side):
                            return np.ones(len(x), bool)
                        ok = np.ones(len(x), bool)
                        for c, tile in ((x, tx), (y, ty)):
                            ok &= (np.floor((c + by - reach) / side) <= tile) & (np.floor((c - by + reach) / side) >= tile)
                        return ok

                    if roads is None:
                        roads = TileRoads(pa.Table.from_batches(held, held[0].schema) if held else pa.table({n: pa.array([], part.schema.field(n).type) for n in EDGE}), inside, radius)
                        held = []
                    off, x, y = lists_of(part.column(part.schema.get_field_index("pts")), "x", "y")
                    trips = part.column(part.schema.get_field_index("trip_id")).to_numpy()
                    known = np.logical_and.reduceat(inside(x, y, wide), off[:-1])
                    for i in range(0, len(trips), AT_ONCE):
                        j = min(i + AT_ONCE, len(trips))
                        yield from told(roads, trips[i:j], off[i : j + 1] - off[i], x[off[i] : off[j]], y[off[i] : off[j]], known[i:j])

    return rows.mapInArrow(match, kinds)


def per_trip(off: np.ndarray, fix: np.ndarray, values: list, known: np.ndarray) -> list[list | None]:
    """values (of fixes in order) as a list for each trip; None for trips not known."""
    cuts = np.searchsorted(fix, off).tolist()
    return [values[a:b] if k else None for a, b, k in zip(cuts[:-1], cuts[1:], known.tolist(), strict=True)]


def nearest_paths(fixes: DataFrame, edges: DataFrame, radius: float) -> DataFrame:
    """Paths through the nearest roads of the fixes."""

    def told(roads: TileRoads, trips, off, x, y, known):
        fix, road, at, _ = roads.nearest(x, y)
        yield traced(roads, trips.tolist(), per_trip(off, fix, list(zip(road.tolist(), at.tolist(), strict=True)), known))

    return by_tiles(trip_lines(fixes), edges, radius, told, PATHS, "paths")


def snap_gaps(lines: DataFrame, edges: DataFrame, radius: float) -> DataFrame:
    """trip_id, pos, d of the nearest road of each fix, gap (route less straight line from the snap before, where there is a route)."""

    def told(roads: TileRoads, trips, off, x, y, known):
        fix, road, at, d = roads.nearest(x, y)
        own = per_trip(off, fix, list(zip(x[fix].tolist(), y[fix].tolist(), road.tolist(), at.tolist(), d.tolist(), strict=True)), known)
        out: list[tuple] = []
        for t, snaps in zip(trips.tolist(), own, strict=True):
            try:
                if snaps is None:
                    raise Beyond
                mine = []
                for i, (px, py, e, o, d) in enumerate(snaps):
                    gap = None
                    if i:
                        qx, qy, e1, o1, _ = snaps[i - 1]
                        g = math.hypot(px - qx, py - qy)
                        if e1 == e and o >= o1:
                            gap = abs(o - o1 - g)
                        elif (way := roads.path(roads.of[e1][1], roads.of[e][0], most=max(4 * g, g + 2000))) is not None:
                            gap = abs(roads.of[e1][2] - o1 + way[0] + o - g)
                    mine.append((t, i, d, gap))
                out += mine
            except Beyond:
                out.append((t, -1, None, None))
        c = list(zip(*out, strict=True)) if out else [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(c, (pa.int64(), pa.int32(), pa.float64(), pa.float64()), strict=True)], names=["trip_id", "pos", "d", "gap"])

    return by_tiles(lines, edges, radius, told, "trip_id long, pos int, d double, gap double", "snaps")


def median(df: DataFrame, name: str) -> float | None:
    """The exact median of a column of numbers from 0 on: whole parts are counted first, then only those of the middle are looked at."""
    rows = df.where(F.col(name).isNotNull()).select(F.col(name).alias("v"), F.floor(name).alias("whole"))
    counts = sorted((r.whole, r.n) for r in rows.groupBy("whole").agg(F.count("*").alias("n")).collect())
    total = sum(n for _, n in counts)
    if not total:
        return None
    wanted, found, before = {(total - 1) // 2, total // 2}, [], 0
    for whole, n in counts:
        for k in sorted(w for w in wanted if before <= w < before + n):
            own = rows.where(F.col("whole") == whole).orderBy("v").select("v")
            found.append(own.offset(k - before).limit(1).first().v)
        before += n
    return sum(found) / len(found)


def hmm_paths(lines: DataFrame, edges: DataFrame, sigma: float, beta: float, radius: float) -> DataFrame:
    """Paths through the states of the cheapest chain of each trip (baselines.hmm_chain says which)."""

    def told(roads: TileRoads, trips, off, x, y, known):
        fix, road, _ = roads.states(x, y)
        at, d, _ = roads.along(road, x[fix], y[fix])
        picks, sure = chains(roads, off, x, y, fix, road, at, d, sigma, beta)
        values = list(zip(road[picks].tolist(), at[picks].tolist(), strict=True))
        yield traced(roads, trips.tolist(), per_trip(off, fix[picks], values, known & sure))

    return by_tiles(lines, edges, radius, told, PATHS, "paths")


def chains(roads: TileRoads, off, x, y, fix, road, at, d, sigma: float, beta: float) -> tuple[np.ndarray, np.ndarray]:
    """Places of the chosen states, by fix, and which trips' choices are proven; all trips a step at a time."""
    sure = np.ones(len(off) - 1, bool)
    if not len(fix):
        return np.zeros(0, np.int64), sure
    emit = d * d / (2 * sigma * sigma) + math.log(sigma * math.sqrt(2 * math.pi))
    used, begin = np.unique(fix, return_index=True)
    size = np.diff(np.r_[begin, len(fix)])
    trip = np.searchsorted(off, used, side="right") - 1
    opens = np.flatnonzero(np.r_[True, trip[1:] != trip[:-1]])
    step = np.arange(len(used)) - np.repeat(opens, np.diff(np.r_[opens, len(used)]))
    cost, back, fresh = emit.copy(), np.full(len(fix), -1), step == 0
    most_of = [(max(4 * g, g + 2000), g) for g in np.sqrt((x[used[1:]] - x[used[:-1]]) ** 2 + (y[used[1:]] - y[used[:-1]]) ** 2).tolist()]
    for k in range(1, int(step.max()) + 1):
        here = np.flatnonzero(step == k)
        at_once = max(1, PAIRS // max(1, int(size[here].max()) * int(size[here - 1].max())))
        for lo in range(0, len(here), at_once):
            own = here[lo : lo + at_once]
            most, g = np.array([most_of[i - 1] for i in own.tolist()]).T
            a, b = padded(begin[own - 1], size[own - 1]), padded(begin[own], size[own])
            e1, e2 = np.where(a >= 0, road[a], -1), np.where(b >= 0, road[b], -2)
            mid, blind = roads.between(np.where(a >= 0, roads.dst[road[a]], -1), np.where(b >= 0, roads.src[road[b]], -1), most)
            o1, o2 = at[a][:, :, None], at[b][:, None, :]
            r = (roads.length[road[a]] - at[a])[:, :, None] + mid + o2
            same = (e1[:, :, None] == e2[:, None, :]) & (o2 >= o1)
            if blind is not None:
                sure[trip[own[(blind & ~same).any(axis=(1, 2))]]] = False
            np.copyto(r, o2 - o1, where=same)
            value = np.round(np.where(a >= 0, cost[a], np.inf)[:, :, None] + (np.abs(r - g[:, None, None]) / beta + math.log(beta)), 9)
            value[~(r <= most[:, None, None])] = np.inf
            best = value.argmin(axis=1)
            least = np.take_along_axis(value, best[:, None, :], axis=1)[:, 0, :]
            on = b >= 0
            lost = ~np.isfinite(np.where(on, least, np.inf)).any(axis=1)
            fresh[own[lost]] = True
            go = on & ~lost[:, None]
            back[b[go]] = np.take_along_axis(a, best, axis=1)[go]
            cost[b[go]] = least[go] + emit[b[go]]
    whole = np.round(cost, 9)
    tie = np.flatnonzero(whole == np.repeat(np.minimum.reduceat(whole, begin), size))
    best = tie[np.searchsorted(tie, begin)]  # the first of the least of each fix
    pick = np.zeros(len(used), np.int64)
    for k in range(int(step.max()), -1, -1):
        here = np.flatnonzero(step == k)
        after = here + 1
        ends = (after >= len(used)) | fresh[np.minimum(after, len(used) - 1)]
        pick[here] = np.where(ends, best[here], back[pick[np.minimum(after, len(used) - 1)]])
    return pick, sure


def padded(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """begin, begin + 1, ... of each row; -1 from its size on."""
    j = np.arange(int(size.max()))[None, :]
    return np.where(j < size[:, None], begin[:, None] + j, -1)

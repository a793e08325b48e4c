"""From chosen pieces to one road path for each trip."""

from __future__ import annotations

import heapq
import itertools
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch import schema
from roadmatch.config import MatchConfig
from roadmatch.operators.objective import neighbours

#: Pieces and edges are shared with the kernels only up to so many rows.
MOST_SHARED = 5_000_000
#: Pieces whose followers a search remembers.
MOST_KNOWN = 200_000


def gap_pairs(assignment: DataFrame, pairs: DataFrame) -> DataFrame:
    """Distinct neighbouring choices that are not consistent: each is searched once, however many trips have it."""
    return neighbours(assignment).where("seg_a <> seg_b").select("seg_a", "seg_b").distinct().join(pairs.select("seg_a", "seg_b"), ["seg_a", "seg_b"], "left_anti")


class Roads:
    """Out-edges by vertex, for shortest paths by length."""

    def __init__(self, edges: list[tuple[int, int, int, float]]):
        self.out: dict[int, list[tuple[float, int, int]]] = {}
        self.of: dict[int, tuple[int, int, float]] = {}
        for e, s, d, length in edges:
            self.out.setdefault(s, []).append((length, e, d))
            self.of[e] = (s, d, length)

    def path(self, source: int, target: int, allowed: set[int] | None = None, most: float = float("inf")) -> tuple[float, list[int]] | None:
        """Length and edges of the shortest path; ties by edge list order of discovery with smaller edge ids first."""
        best, came, heap = {source: 0.0}, {}, [(0.0, source)]
        while heap:
            d, v = heapq.heappop(heap)
            if v == target:
                out = []
                while v != source:
                    e = came[v]
                    out.append(e)
                    v = self.of[e][0]
                return d, out[::-1]
            if d > best[v]:
                continue
            for length, e, w in self.out.get(v, ()):
                if (allowed is None or e in allowed) and d + length <= most and (w not in best or (d + length, e) < (best[w], came.get(w, e))):
                    best[w], came[w] = d + length, e
                    heapq.heappush(heap, (d + length, w))
        return None

    def within(self, source: int, most: float) -> dict[int, float]:
        """Lengths to all vertices not farther than most."""
        best, heap = {source: 0.0}, [(0.0, source)]
        while heap:
            d, v = heapq.heappop(heap)
            if d > best[v]:
                continue
            for length, _, w in self.out.get(v, ()):
                if d + length <= most and d + length < best.get(w, float("inf")):
                    best[w] = d + length
                    heapq.heappush(heap, (d + length, w))
        return best


class SegmentGraph:
    """Consistency between pieces, looked up when it is asked for."""

    def __init__(self, pieces: dict[str, tuple[list[int], list[float]]], place: dict[int, tuple[float, float]] | None = None, k_m: float = 0.0):
        self.pieces = pieces
        self.first: dict[int, list[str]] = {}
        for s, (e, _) in pieces.items():
            self.first.setdefault(e[0], []).append(s)
        self.total = {s: sum(x) for s, (_, x) in pieces.items()}
        self.place, self.k_m = place, k_m
        self.known: dict[str, list[tuple[str, float]]] = {}

    def followers(self, a: str) -> list[tuple[str, float]]:
        """The pieces that a may be followed by, with the cost of each step; those asked for lately are remembered."""
        known = self.known.get(a)
        if known is None:
            if len(self.known) >= MOST_KNOWN:
                self.known.clear()
            known = self.known[a] = list(self.found(a))
        return known

    def found(self, a: str) -> Iterator[tuple[str, float]]:
        ea, la = self.pieces[a]
        size = dict(zip(ea, la, strict=True))
        for j, e in enumerate(ea):
            tail = ea[j:]
            for b in self.first.get(e, ()):
                eb = self.pieces[b][0]
                if b != a and eb[: len(tail)] == tail:
                    shared = sum(size[x] for x in eb if x in size)
                    yield b, 1 - shared / (self.total[a] + self.total[b] - shared)

    def bound(self, a: str, b: str) -> float:
        """At least the cost from a to b: a step of new length x costs x / 2k or more. 0 without places or for pieces over k."""
        if not self.place or not self.k_m:
            return 0.0
        (x1, y1), (x2, y2) = self.place[self.pieces[a][0][-1]], self.place[self.pieces[b][0][-1]]
        return ((x1 - x2) ** 2 + (y1 - y2) ** 2) ** 0.5 / (2 * self.k_m)

    def chain(self, a: str, b: str) -> tuple[float, list[str]] | None:
        """Cheapest chain from a to b: cost, pieces with both ends. Ties: fewer hops, then smaller ids."""
        heap = [(self.bound(a, b), 0, [a], 0.0)]
        closed: dict[str, float] = {}
        while heap:
            _, hops, way, cost = heapq.heappop(heap)
            at = way[-1]
            if at == b:
                return cost, way
            if at in closed and closed[at] <= cost:
                continue
            closed[at] = cost
            for nxt, step in self.followers(at):
                if nxt not in closed or closed[nxt] > cost + step:
                    heapq.heappush(heap, (round(cost + step + self.bound(nxt, b), 9), hops + 1, [*way, nxt], cost + step))
        return None


    def chains(self, a: str, targets: list[str]) -> dict[str, tuple[float, list[str]] | None]:
        """The chain from a to each target, as ``chain`` finds it; where no bound leads the search, one search serves all targets.

        A way to a piece is left out where another one to it comes no later and costs no more.
        """
        out: dict[str, tuple[float, list[str]] | None] = dict.fromkeys(targets)
        if self.place and self.k_m:
            return {b: self.chain(a, b) for b in out}
        open_ = set(out)
        heap = [(0.0, 0, [a], 0.0)]
        closed: dict[str, float] = {}
        best: dict[str, tuple] = {}
        while heap and open_:
            _, hops, way, cost = heapq.heappop(heap)
            at = way[-1]
            if at in open_:
                out[at] = cost, way
                open_.discard(at)
            if at in closed and closed[at] <= cost:
                continue
            closed[at] = cost
            for nxt, step in self.followers(at):
                new = cost + step
                if nxt in closed and closed[nxt] <= new:
                    continue
                entry = round(new, 9), hops + 1, [*way, nxt], new
                had = best.get(nxt)
                if had is not None and had[3] <= new and had[:3] <= entry[:3]:
                    continue
                best[nxt] = entry
                heapq.heappush(heap, entry)
        return out


def _pieces(segments: DataFrame) -> dict[str, tuple[list[int], list[float]]]:
    n = segments.count()
    if n > MOST_SHARED:
        raise ValueError(f"{n} pieces are too many to share with the kernels; partition the map first")
    return {r.seg_id: (list(r.edge_ids), list(r.edge_lens)) for r in segments.select("seg_id", "edge_ids", "edge_lens").toLocalIterator()}


def _roads(edges: DataFrame) -> list[tuple[int, int, int, float]]:
    n = edges.count()
    if n > MOST_SHARED:
        raise ValueError(f"{n} edges are too many to share with the kernels; partition the map first")
    return sorted((r.edge_id, r.src, r.dst, r.length_m) for r in edges.select("edge_id", "src", "dst", "length_m").collect())


def fill_gaps(gaps: DataFrame, segments: DataFrame, edges: DataFrame, cfg: MatchConfig) -> DataFrame:
    """seg_a, seg_b, chain (pieces in between), bridge (edges, where no chain exists), cost (null where no chain exists).

    A search ends only when it has found the chain or there is none.
    """
    spark = gaps.sparkSession
    place = None
    if cfg.heuristic == "euclid_lb" and cfg.boundary == "maximal":
        place = {r.edge_id: (r.p.x, r.p.y) for r in edges.select("edge_id", F.element_at("shape", -1).alias("p")).collect()}
    graph = spark.sparkContext.broadcast((_pieces(segments), place, cfg.k_m, _roads(edges)))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces, place, k, rows = graph.value
        own, roads = SegmentGraph(pieces, place, k), Roads(rows)
        asked = (pair for batch in batches for pair in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
        for a, group in itertools.groupby(asked, lambda pair: pair[0]):
            out = []
            for b, got in own.chains(a, [b for _, b in group]).items():
                if got:
                    out.append({"seg_a": a, "seg_b": b, "chain": got[1][1:-1], "bridge": [], "cost": got[0]})
                else:
                    way = roads.path(roads.of[pieces[a][0][-1]][1], roads.of[pieces[b][0][0]][0])
                    out.append({"seg_a": a, "seg_b": b, "chain": [], "bridge": way[1] if way else [], "cost": None})
            yield pa.RecordBatch.from_pylist(out, GAPS)

    # Gaps are few bytes and much work: they are spread over all cores, those that begin at one piece together.
    gaps = gaps.select("seg_a", "seg_b").repartition(4 * spark.sparkContext.defaultParallelism, "seg_a").sortWithinPartitions("seg_a", "seg_b")
    return gaps.mapInArrow(search, "seg_a string, seg_b string, chain array<string>, bridge array<long>, cost double")


GAPS = pa.schema([("seg_a", pa.string()), ("seg_b", pa.string()), ("chain", pa.list_(pa.string())), ("bridge", pa.list_(pa.int64())), ("cost", pa.float64())])


def snap(x: float, y: float, edge_ids: list[int], shapes: dict[int, list[tuple[float, float]]]) -> tuple[int, float]:
    """Edge and offset of the point of the edges nearest to (x, y)."""
    best = (float("inf"), 0, 0.0)
    for e in edge_ids:
        along = 0.0
        pts = shapes[e]
        for (ax, ay), (bx, by) in zip(pts[:-1], pts[1:], strict=True):
            dx, dy = bx - ax, by - ay
            size = dx * dx + dy * dy
            t = max(0.0, min(1.0, ((x - ax) * dx + (y - ay) * dy) / size)) if size else 0.0
            d = round(((x - ax - t * dx) ** 2 + (y - ay - t * dy) ** 2) ** 0.5, 9)
            if d < best[0]:
                best = (d, e, along + t * size**0.5)
            along += size**0.5
    return best[1], best[2]


def around(pts: list[dict], i: int) -> list[int]:
    """Edges of a fix's own piece, then those of its neighbours' pieces: the own one wins where they are as near.

    The cost of a piece is the larger of two distances, so the piece chosen for a
    fix may stop short of it while the next one's holds the road beneath.
    """
    near = [*pts[i]["edge_ids"], *(e for p in pts[max(i - 1, 0) : i + 2] for e in p["edge_ids"])]
    return list(dict.fromkeys(near))


def trace_trip(anchors: list[tuple[int, float]], union: set[int], roads: Roads) -> list[tuple[int, float, float, bool]]:
    """Edges with offsets from the first anchor to the last, inside the union of pieces where it allows.

    An edge used before and an immediate return over an edge are left out.
    """
    if not anchors:
        return []
    path: list[tuple[int, bool]] = [(anchors[0][0], False)]
    end_off = anchors[0][1]
    for e, off in anchors[1:]:
        last = path[-1][0]
        if e == last:
            end_off = max(end_off, off)
            continue
        s, t = roads.of[last][1], roads.of[e][0]
        way, bridge = roads.path(s, t, union), False
        if way is None:
            way, bridge = roads.path(s, t), True
        if way is None:
            path.append((e, True))
        else:
            path += [(x, bridge) for x in way[1]] + [(e, False)]
        end_off = off
    ends = {e: roads.of[e][:2] for e, _ in path}
    out: list[tuple[int, bool]] = []
    used: set[int] = set()
    for e, bridge in path:
        if out and ends[out[-1][0]] == ends[e][::-1]:
            used.discard(out.pop()[0])
            continue
        if e in used:
            while out and out[-1][0] != e:
                used.discard(out.pop()[0])
            continue
        used.add(e)
        out.append((e, bridge))
    if not out:
        out = [(anchors[-1][0], False)]
    rows = [(e, 0.0, roads.of[e][2], b) for e, b in out]
    if rows[0][0] == anchors[0][0]:
        rows[0] = (rows[0][0], min(anchors[0][1], rows[0][2]), rows[0][2], rows[0][3])
    if rows[-1][0] == anchors[-1][0]:
        rows[-1] = (rows[-1][0], min(rows[-1][1], end_off), end_off, rows[-1][3])
    return rows


def stitch(assignment: DataFrame, fixes: DataFrame, segments: DataFrame, edges: DataFrame, cfg: MatchConfig, selected: DataFrame | None = None) -> DataFrame:
    """Paths: both passes. segments: all pieces; selected: those searched first for gaps (none: the ones of the assignment).

    The distance of a piece knows no direction, so a chosen piece may face against the
    trip: the trace may also take the other direction of its roads, where the map has one.
    """
    spark = assignment.sparkSession
    from roadmatch.operators.stitch import pairs
    from roadmatch.plans.lineage import settled

    used = settled(segments.join(assignment.select("seg_id").distinct(), "seg_id", "left_semi"), "used")
    graph = segments if cfg.graph == "all" else used if selected is None else selected
    found = settled(fill_gaps(gap_pairs(assignment, pairs(used)), graph, edges, cfg), "gaps")
    left = found.where("cost IS NULL").select("seg_a", "seg_b")
    if graph is not segments and not left.isEmpty():  # no chain of selected pieces: all pieces, and a bridge only where these have none
        graph = segments
        found = settled(found.where("cost IS NOT NULL").unionByName(fill_gaps(left, segments, edges, cfg)), "gaps")
    steps = neighbours(assignment).join(found, ["seg_a", "seg_b"]).select("trip_id", F.explode("chain").alias("seg_id"))
    extra = steps.join(graph.select("seg_id", "edge_ids"), "seg_id").select("trip_id", F.explode("edge_ids").alias("edge_id"))
    bridges = neighbours(assignment).join(found, ["seg_a", "seg_b"]).select("trip_id", F.explode("bridge").alias("edge_id"))
    chosen = assignment.join(used.select("seg_id", "edge_ids"), "seg_id")
    own = chosen.select("trip_id", F.explode("edge_ids").alias("edge_id"))
    union = own.unionByName(extra).unionByName(bridges).groupBy("trip_id").agg(F.collect_set("edge_id").alias("union"))
    points = chosen.join(fixes.select("trip_id", "seq", "x", "y"), ["trip_id", "seq"])
    trips = points.groupBy("trip_id").agg(F.array_sort(F.collect_list(F.struct("seq", "x", "y", "edge_ids"))).alias("pts")).join(union, "trip_id")
    n = edges.count()
    if n > MOST_SHARED:
        raise ValueError(f"{n} edges are too many to share with the kernels; partition the map first")
    shared = spark.sparkContext.broadcast([(r.edge_id, r.src, r.dst, r.length_m, [(p.x, p.y) for p in r.shape]) for r in edges.select("edge_id", "src", "dst", "length_m", "shape").orderBy("edge_id").collect()])

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        roads = Roads([r[:4] for r in shared.value])
        shapes = {r[0]: r[4] for r in shared.value}
        between: dict[tuple[int, int], list[int]] = {}
        for e, (s, d, _) in roads.of.items():
            between.setdefault((s, d), []).append(e)
        for batch in batches:
            rows = []
            for t, pts, union in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                anchors = [snap(p["x"], p["y"], around(pts, i), shapes) for i, p in enumerate(pts)]
                back = (x for p in pts for e in p["edge_ids"] for x in between.get(roads.of[e][1::-1], ()))
                rows += [(t, i, *r) for i, r in enumerate(trace_trip(anchors, {*union, *back}, roads))]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), PATHS.types, strict=True)], schema=PATHS) if rows else pa.RecordBatch.from_pylist([], PATHS)

    return trips.select("trip_id", "pts", "union").mapInArrow(trace, schema.PATHS)


PATHS = pa.schema([("trip_id", pa.int64()), ("pos", pa.int32()), ("edge_id", pa.int64()), ("from_m", pa.float64()), ("to_m", pa.float64()), ("bridge", pa.bool_())])


def path_lines(paths: DataFrame, edges: DataFrame) -> DataFrame:
    """trip_id, pts: the path's junctions, shape points and trimmed ends (straight edges: exact; bent ones: by their shape)."""
    from roadmatch.functions.geometry import length_of

    s = F.col("shape")
    joined = paths.join(edges.select("edge_id", "shape"), "edge_id")
    along = F.transform(s, lambda p, i: F.struct(p["x"].alias("x"), p["y"].alias("y"), length_of(F.slice(s, 1, i + 1)).alias("m")))
    joined = joined.withColumn("along", along)

    def at(m):
        piece = F.filter(F.sequence(F.lit(1), F.size("along") - 1), lambda i: (F.element_at("along", i)["m"] <= m) & (m <= F.element_at("along", i + 1)["m"] + 1e-9))
        i = F.coalesce(F.try_element_at(piece, F.lit(1)), F.lit(1))
        a, b = F.element_at("along", i), F.element_at("along", i + 1)
        t = F.when(b["m"] > a["m"], (m - a["m"]) / (b["m"] - a["m"])).otherwise(0.0)
        return F.struct((a["x"] + t * (b["x"] - a["x"])).alias("x"), (a["y"] + t * (b["y"] - a["y"])).alias("y"))

    inner = F.transform(F.filter("along", lambda p: (p["m"] > F.col("from_m")) & (p["m"] < F.col("to_m"))), lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    each = joined.select("trip_id", "pos", F.concat(F.array(at(F.col("from_m"))), inner, F.array(at(F.col("to_m")))).alias("pts"))
    return each.groupBy("trip_id").agg(F.array_distinct(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("pos", "pts"))), lambda z: z["pts"]))).alias("pts"))

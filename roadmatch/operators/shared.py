"""Few pieces, many trips: the pieces and how they follow each other are broadcast, and each trip is matched and solved in one kernel.

Nothing of a trip but its fixes is read, and nothing but what was chosen is written: candidates and
links are found again in every round, which is cheaper than to write and read them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadmatch.config import MICRO, MatchConfig
from roadmatch.operators.candidates import lists_of, trip_lines
from roadmatch.operators.tiles import CELLS, FIXES, Pieces, spans

#: Pieces are broadcast only up to so many.
MOST_PIECES = 50_000
#: Distances of fixes to roads that are taken in one go.
BLOCK = 100_000


class Shared:
    """Pieces in the order of their names, with their tree and the pieces that each may follow."""

    def __init__(self, rows: pa.Table, vertices: pa.Table, lam: float):
        from roadmatch.operators.viterbi import linked

        rows = rows.take(compute.sort_indices(rows.column("seg_id"))).combine_chunks()
        self.names = rows.column("seg_id").combine_chunks() if rows.num_rows else pa.array([], pa.string())
        off, edges, lens, ends, x, y = self.flat(rows)
        self.off, self.edges, self.lens, self.x, self.y = off, edges, lens, x, y
        n = np.diff(off)
        row, i = spans(off[:-1], n)
        j = i - off[row]
        v = ends[off[row] + row + j], ends[off[row] + row + j + 1]
        self.edge_ids, first, code = np.unique(edges, return_index=True, return_inverse=True)
        ids = np.unique(ends)
        src, dst = (np.searchsorted(ids, w[first]) for w in v)
        p = (off[row] + row + j)[first]
        px, py = (np.stack((c[p], c[p + 1]), axis=1).ravel() for c in (x, y))
        vx, vy = np.full(len(ids), np.nan), np.full(len(ids), np.nan)
        have = vertices.column("vertex_id").to_numpy()
        at = np.searchsorted(ids, have)
        here = (at < len(ids)) & (ids[np.minimum(at, len(ids) - 1)] == have) if len(ids) else np.zeros(len(have), bool)
        vx[at[here]], vy[at[here]] = vertices.column("x").to_numpy()[here], vertices.column("y").to_numpy()[here]
        paths = np.full((len(n), int(n.max()) if len(n) else 0), -1)
        paths[row, j] = code
        self.pieces = Pieces(vx, vy, src, dst, np.arange(len(first) + 1) * 2, px, py, paths)
        # which pieces may follow which: the pieces as two fixes of one trip, each with all of them
        twice = np.r_[off[:-1], off + off[-1]]
        a, b, c = linked(np.array([0, 2 * len(n)]), np.repeat([0, 1], len(n)), twice, np.tile(edges, 2), np.tile(lens, 2), lam)
        self.before = np.searchsorted(b - len(n), np.arange(len(n) + 1))
        self.prior, self.step = a, c
        # roads to pieces, for distances of single fixes
        order = np.argsort(code, kind="stable")
        self.of_edge, self.holder = np.searchsorted(code[order], np.arange(len(first) + 1)), row[order]
        self.held = None  # roads by pieces, where that is a small table
        if 0 < len(first) * len(self.names) <= CELLS:
            self.held = np.zeros((len(first), len(self.names)), np.float32)
            self.held[code, row] = 1

    @staticmethod
    def flat(rows: pa.Table) -> tuple[np.ndarray, ...]:
        one = lambda n: rows.column(n).combine_chunks()
        if not rows.num_rows:
            none = np.zeros(0, np.int64)
            return np.zeros(1, np.int64), none, none.astype(float), none, none.astype(float), none.astype(float)
        _, x, y = lists_of(one("poly"), "x", "y")
        off = np.r_[0, np.cumsum(one("edge_ids").value_lengths().to_numpy())].astype(np.int64)
        return off, one("edge_ids").flatten().to_numpy(), one("edge_lens").flatten().to_numpy(), one("vertex_ids").flatten().to_numpy(), x, y

    def candidates(self, off: np.ndarray, fx: np.ndarray, fy: np.ndarray, cfg: MatchConfig, columns) -> tuple[np.ndarray, ...]:
        got = list(self.pieces.matched(off, fx, fy, cfg, columns))
        return tuple(np.concatenate(c) for c in zip(*got, strict=True)) if got else (np.zeros(0, np.int64), np.zeros(0, np.int64), *(np.zeros(0),) * 3)

    def near_edges(self, fx: np.ndarray, fy: np.ndarray, d_max: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """fix, piece, d of all pieces nearer than d_max to a fix, by fix and piece."""
        from roadmatch.operators.tiles import to_line

        p = self.pieces
        d = to_line(fx[:, None], fy[:, None], p.px[None, 0::2], p.py[None, 0::2], p.px[None, 1::2], p.py[None, 1::2])
        fix, e = np.nonzero(np.round(d, 6) < d_max)
        row, at = spans(self.of_edge[e], self.of_edge[e + 1] - self.of_edge[e])
        out = np.full(len(fx) * len(self.names), np.inf)
        np.minimum.at(out, fix[row] * len(self.names) + self.holder[at], d[fix, e][row])
        found = np.flatnonzero(np.isfinite(out))
        return found // len(self.names), found % len(self.names), out[found]

    def counts(self, fx: np.ndarray, fy: np.ndarray, d_max: float) -> np.ndarray:
        """How many pieces are nearer than d_max to each fix: a piece is when one of its roads is."""
        if self.held is None:
            return np.bincount(self.near_edges(fx, fy, d_max)[0], minlength=len(fx))
        from roadmatch.operators.tiles import to_line

        p, n = self.pieces, np.empty(len(fx), np.int64)
        some = max(1, BLOCK // len(self.held))
        for lo in range(0, len(fx), some):
            x, y = fx[lo : lo + some, None], fy[lo : lo + some, None]
            near = np.round(to_line(x, y, p.px[None, 0::2], p.py[None, 0::2], p.px[None, 1::2], p.py[None, 1::2]), 6) < d_max
            n[lo : lo + some] = np.count_nonzero(near.astype(np.float32) @ self.held, axis=1)
        return n

    def solved(self, off: np.ndarray, fix: np.ndarray, piece: np.ndarray, cost: np.ndarray, lam: int) -> tuple[np.ndarray, np.ndarray]:
        """Places (in the input) of the chosen candidates, by fix, and the total of each one's trip.

        Ties go to the smaller piece at the last fix, then at the one before: costs and pieces are compared as one number.
        """
        n = len(self.names)
        if not len(fix):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        used = np.unique(fix)
        trip = np.searchsorted(off, used, side="right") - 1
        opens = np.flatnonzero(np.r_[True, trip[1:] != trip[:-1]])
        many = np.diff(np.r_[opens, len(used)])
        step = np.arange(len(used)) - np.repeat(opens, many)
        by_step = np.argsort(step, kind="stable")  # fixes by step, then trip
        place = np.empty(len(used), np.int64)
        place[by_step] = np.arange(len(used))
        prior = np.where(step > 0, place[np.arange(len(used)) - 1], -1)[by_step]  # the fix before, in that order
        mine = place[np.searchsorted(used, fix)]
        order = np.lexsort((piece, mine))
        mine, piece, cost = mine[order], piece[order], cost[order].astype(np.int64)
        if int(many.max()) * (int(cost.max()) + lam) >= (1 << 62) // n:
            raise OverflowError("costs too large to be compared with pieces in one number")
        table = np.full(len(used) * n, -1, np.int32)
        table[mine * n + piece] = np.arange(len(mine))
        begin = np.searchsorted(mine, np.arange(len(used) + 1))
        cuts = np.searchsorted(step[by_step], np.arange(int(many.max()) + 1))
        total, back = cost.copy(), np.full(len(mine), -1)
        least = np.zeros(len(used), np.int64)
        for k in range(int(many.max())):
            f0, f1 = cuts[k], cuts[k + 1]
            lo, hi = begin[f0], begin[f1]
            if k:
                own = slice(lo, hi)
                best = least[prior[mine[own]]] + lam * n
                row, i = spans(self.before[piece[own]], self.before[piece[own] + 1] - self.before[piece[own]])
                a = table[prior[mine[lo + row]] * n + self.prior[i]]
                there = a >= 0
                row, i, a = row[there], i[there], a[there]
                if len(row):
                    key = (total[a] + self.step[i]) * n + self.prior[i]
                    new = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
                    best[row[new]] = np.minimum(best[row[new]], np.minimum.reduceat(key, new))
                total[own] += best // n
                back[own] = table[prior[mine[own]] * n + best % n]
            least[f0:f1] = np.minimum.reduceat(total[lo:hi] * n + piece[lo:hi], begin[f0:f1] - lo)
        last = place[opens + many - 1]
        at = table[last * n + least[last] % n].astype(np.int64)
        worth = least[last] // n
        chosen, paid = [], []
        while len(at):
            chosen.append(at)
            paid.append(worth)
            at = back[at]
            worth, at = worth[at >= 0], at[at >= 0]
        chosen, paid = order[np.concatenate(chosen)], np.concatenate(paid)
        by_fix = np.argsort(fix[chosen], kind="stable")
        return chosen[by_fix], paid[by_fix]


def of(segments: DataFrame, vertices: DataFrame, cfg: MatchConfig) -> Shared | None:
    """The pieces to broadcast; none where they are too many, bent, or met by another distance."""
    if cfg.distance == "frechet":
        return None
    rows = segments.select("seg_id", "edge_ids", "edge_lens", "vertex_ids", "poly").limit(MOST_PIECES + 1).toArrow()
    if rows.num_rows > MOST_PIECES or not compute.all(compute.equal(compute.list_value_length(rows.column("poly")), compute.list_value_length(rows.column("vertex_ids")))).as_py():
        return None
    ids = segments.select(F.explode("vertex_ids").alias("vertex_id")).distinct()
    return Shared(rows, vertices.select("vertex_id", "x", "y").join(ids, "vertex_id", "left_semi").toArrow(), cfg.lam)


def chunks(batches: Iterator[pa.RecordBatch], shared: Shared) -> Iterator[tuple[np.ndarray, ...]]:
    """off, trip of each fix, seq, x, y of some trips at a time."""
    p = shared.pieces
    trips, fixes = max(1, CELLS // max(len(p.x), len(p.src), 1)), max(1, min(FIXES, CELLS // max(len(shared.names), 1)))
    for b in batches:
        off, seq, x, y = lists_of(b.column(1), "seq", "x", "y")
        ids = b.column(0).to_numpy()
        at = 0
        while at < len(ids):
            to = min(at + trips, max(at + 1, int(np.searchsorted(off, off[at] + fixes, side="right")) - 1))
            own = slice(off[at], off[to])
            yield off[at : to + 1] - off[at], np.repeat(ids[at:to], np.diff(off[at : to + 1])), seq[own], x[own], y[own]
            at = to


def run(fixes: DataFrame, shared: Shared, told, kinds: str) -> DataFrame:
    """told(shared, off, trip, seq, x, y) -> batches, over all trips."""
    sent = fixes.sparkSession.sparkContext.broadcast(shared)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in chunks(batches, sent.value):
            yield from told(sent.value, *chunk)

    return trip_lines(fixes).select("trip_id", "pts").mapInArrow(each, kinds)


def nested(off: np.ndarray, inner: np.ndarray, *values: pa.Array) -> Iterator[pa.Array]:
    """Lists (of rows off) of lists (of sizes inner) of values."""
    ends = pa.array(np.r_[0, np.cumsum(inner)], pa.int32())
    return (pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.ListArray.from_arrays(ends, v)) for v in values)


def by_trip(fixes: DataFrame, shared: Shared, cfg: MatchConfig) -> DataFrame:
    """Candidates of each trip that has any, by (seq, seg_id): seqs, segs, ds (millionths of d_curve), es and ls (edges and their lengths)."""

    def told(own: Shared, off, trip, seq, x, y):
        fix, piece, _, _, d = own.candidates(off, x, y, cfg, own.pieces.columns(cfg.d_max_m))
        order = np.lexsort((piece, fix))
        fix, piece, d = fix[order], piece[order], d[order]
        cuts = np.searchsorted(fix, off)
        some = np.flatnonzero(np.diff(cuts))
        rows = np.r_[cuts[some], len(fix)]
        micro = d / cfg.unit_m * MICRO
        whole = np.floor(micro)
        size = np.diff(own.off)[piece]
        _, at = spans(own.off[piece], size)
        flat = lambda v, kind: pa.ListArray.from_arrays(pa.array(rows, pa.int32()), pa.array(v, kind))
        segs = pa.ListArray.from_arrays(pa.array(rows, pa.int32()), own.names.take(pa.array(piece)))
        es, ls = nested(rows, size, pa.array(own.edges[at]), pa.array(own.lens[at]))
        yield pa.RecordBatch.from_arrays([pa.array(trip[off[some]]), flat(seq[fix], pa.int32()), segs, flat((whole + (micro - whole >= 0.5)).astype(np.int64), pa.int64()), es, ls], names=["trip_id", "seqs", "segs", "ds", "es", "ls"])

    # a given number of parts: fixes are few bytes, which Spark would put into few tasks, but come to many candidates
    spark = fixes.sparkSession
    parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return run(fixes.repartition(parts, "trip_id"), shared, told, "trip_id long, seqs array<int>, segs array<string>, ds array<long>, es array<array<long>>, ls array<array<double>>")


CHOSEN = "trip_id long, seq int, seg_id string, cost long, d_curve double"


def assign(fixes: DataFrame, shared: Shared, cost_of: dict[str, int] | None, cfg: MatchConfig, only: bool = False) -> DataFrame:
    """The cheapest choice of every trip (as viterbi.assign_arrow gives it, and each choice's distance); only: of the pieces in cost_of alone."""
    lam, idle = int(round(cfg.lam * MICRO)), int(round(cfg.mu / cfg.delta * MICRO))
    known = None
    if cost_of is not None:
        names = shared.names.to_pylist()
        known = np.array([cost_of.get(s, -1 if only else idle) for s in names], np.int64)

    def told(own: Shared, off, trip, seq, x, y):
        fix, piece, _, _, d = own.candidates(off, x, y, cfg, own.pieces.columns(cfg.d_max_m))
        if only and known is not None:
            stay = known[piece] >= 0
            fix, piece, d = fix[stay], piece[stay], d[stay]
        micro = d / cfg.unit_m * MICRO
        whole = np.floor(micro)
        cost = (whole + (micro - whole >= 0.5)).astype(np.int64) + (0 if known is None else known[piece])
        at, total = own.solved(off, fix, piece, cost, lam)
        if len(at):
            f = fix[at]
            yield pa.RecordBatch.from_arrays([pa.array(trip[f]), pa.array(seq[f], pa.int32()), own.names.take(pa.array(piece[at])), pa.array(total), pa.array(d[at])], names=["trip_id", "seq", "seg_id", "cost", "d_curve"])

    return run(fixes, shared, told, CHOSEN)


def nearest(fixes: DataFrame, shared: Shared, cfg: MatchConfig, most: int) -> DataFrame:
    """trip_id, seq, seg_id, rank of the nearest pieces of each fix, by rounded distance and name."""

    def told(own: Shared, off, trip, seq, x, y):
        fix, piece, _, _, d = own.candidates(off, x, y, cfg, own.pieces.columns(cfg.d_max_m))
        order = np.lexsort((piece, np.round(d, 6), fix))
        fix, piece = fix[order], piece[order]
        new = np.r_[True, fix[1:] != fix[:-1]] if len(fix) else np.zeros(0, bool)
        rank = np.arange(len(fix)) - np.flatnonzero(new)[np.cumsum(new) - 1] + 1 if len(fix) else np.zeros(0, np.int64)
        on = np.flatnonzero(rank <= most)
        yield pa.RecordBatch.from_arrays([pa.array(trip[fix[on]]), pa.array(seq[fix[on]], pa.int32()), own.names.take(pa.array(piece[on])), pa.array(rank[on], pa.int32())], names=["trip_id", "seq", "seg_id", "rank"])

    return run(fixes, shared, told, "trip_id long, seq int, seg_id string, rank int")


def counts_by_point(fixes: DataFrame, shared: Shared, d_max: float) -> DataFrame:
    """trip_id, seq, n: pieces nearer than d_max to each fix that has any."""

    def told(own: Shared, off, trip, seq, x, y):
        some = max(1, CELLS // max(len(own.names), len(own.pieces.src), 1))
        for lo in range(0, len(x), some):
            n = own.counts(x[lo : lo + some], y[lo : lo + some], d_max)
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(trip[lo + at]), pa.array(seq[lo + at], pa.int32()), pa.array(n[at])], names=["trip_id", "seq", "n"])

    return run(fixes, shared, told, "trip_id long, seq int, n long")

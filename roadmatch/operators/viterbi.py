"""The cheapest choice of pieces along each trip, given the weights of pieces.

Three kernels with one result. Costs are whole millionths; ties go to the smaller
piece id at the last fix, then at the one before. A step between pieces that are
not consistent costs the full lambda, so only consistent pairs are looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as compute
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadmatch import schema
from roadmatch.config import MICRO, MatchConfig
from roadmatch.operators.stitch import pairs as stitch_pairs
from roadmatch.plans.lineage import settled


def micro(c: Column) -> Column:
    return F.round(c * MICRO).cast("long")


def weight_cost(weights: DataFrame, cfg: MatchConfig) -> DataFrame:
    """seg_id, w: mu times y in millionths."""
    return weights.select("seg_id", micro(cfg.mu * F.col("y")).alias("w"))


def node_costs(candidates: DataFrame, weights: DataFrame | None, cfg: MatchConfig) -> DataFrame:
    """trip_id, step (place among the trip's fixes that have candidates), seq, seg_id, cost."""
    own = candidates.select("trip_id", "seq", "seg_id", micro(F.col("d_curve") / cfg.unit_m).alias("d"))
    own = own.withColumn("step", F.dense_rank().over(Window.partitionBy("trip_id").orderBy("seq")))
    if weights is None:  # the first round: every y is 0
        return own.withColumnRenamed("d", "cost")
    unused = int(round(cfg.mu / cfg.delta * MICRO))
    return own.join(weight_cost(weights, cfg), "seg_id", "left").select("trip_id", "step", "seq", "seg_id", (F.col("d") + F.coalesce("w", F.lit(unused))).alias("cost"))


def pair_costs(segments: DataFrame, cfg: MatchConfig) -> DataFrame:
    """seg_a, seg_b, c: lambda times the score in millionths, for consistent pairs."""
    return stitch_pairs(segments).select("seg_a", "seg_b", micro(cfg.lam * F.round("score", 6)).alias("c"))


def assign_relational(candidates: DataFrame, segments: DataFrame, weights: DataFrame | None, cfg: MatchConfig, most_steps: int | None = None) -> DataFrame:
    """Position by position with joins; SQL can check it."""
    nodes = settled(node_costs(candidates, weights, cfg), "nodes")
    used = segments.join(candidates.select("seg_id").distinct(), "seg_id", "left_semi")
    steps = most_steps or candidates.groupBy("trip_id").agg(F.count_distinct("seq").alias("n")).agg(F.max("n")).first()[0] or 0
    pc = settled(pair_costs(used, cfg), "pairs")
    lam = int(round(cfg.lam * MICRO))
    best = nodes.where("step = 1").select("trip_id", "seg_id", "cost", F.array("seg_id").alias("chosen"), F.array("seq").alias("at"))
    done = []
    for step in range(2, steps + 1):
        here = nodes.where(F.col("step") == step)
        free = best.groupBy("trip_id").agg(F.min(F.struct("cost", F.col("seg_id").alias("prev"))).alias("f"))
        linked = best.select("trip_id", F.col("seg_id").alias("seg_a"), F.col("cost").alias("before")).join(pc, "seg_a").join(here.select("trip_id", F.col("seg_id").alias("seg_b")), ["trip_id", "seg_b"])
        link = linked.groupBy("trip_id", F.col("seg_b").alias("seg_id")).agg(F.min(F.struct((F.col("before") + F.col("c")).alias("cost"), F.col("seg_a").alias("prev"))).alias("l"))
        grown = here.join(free, "trip_id").join(link, ["trip_id", "seg_id"], "left")
        step_best = F.least(F.struct((F.col("f.cost") + lam).alias("cost"), F.col("f.prev").alias("prev")), F.coalesce("l", F.struct((F.col("f.cost") + lam).alias("cost"), F.col("f.prev").alias("prev"))))
        grown = grown.select("trip_id", "seg_id", "seq", F.col("cost").alias("own"), step_best.alias("s"))
        back = best.select("trip_id", F.col("seg_id").alias("prev"), "chosen", "at")
        done.append(best.join(here.select("trip_id").distinct(), "trip_id", "left_anti"))
        best = grown.select("trip_id", "seg_id", "seq", (F.col("own") + F.col("s.cost")).alias("cost"), F.col("s.prev").alias("prev")).join(back, ["trip_id", "prev"])
        best = best.select("trip_id", "seg_id", "cost", F.concat("chosen", F.array("seg_id")).alias("chosen"), F.concat("at", F.array("seq")).alias("at"))
        best = settled(best, "step")  # each step reads the one before several times
    for d in done:
        best = best.unionByName(d)
    last = best.groupBy("trip_id").agg(F.min(F.struct("cost", "seg_id", "chosen", "at")).alias("b"))
    return last.select("trip_id", F.col("b.cost").alias("cost"), F.explode(F.arrays_zip(F.col("b.at").alias("seq"), F.col("b.chosen").alias("seg_id"))).alias("z")).select("trip_id", "z.seq", "z.seg_id", "cost")


def lattice(candidates: DataFrame, cfg: MatchConfig) -> DataFrame:
    """One row a trip: seqs, segs, ds (millionths) of its candidates by (seq, seg_id), and its consistent pairs pa, pb, pc.

    candidates need edge_ids and edge_lens, or are gathered by trip. Distances and scores never change
    between rounds, so the result is written once and read in every round. po tells
    where the pairs that lead to a candidate begin.
    """
    rows = candidates
    if "seqs" not in candidates.columns:
        own = candidates.select("trip_id", F.struct("seq", "seg_id", micro(F.col("d_curve") / cfg.unit_m).alias("d"), "edge_ids", "edge_lens").alias("c"))
        rows = own.groupBy("trip_id").agg(F.array_sort(F.collect_list("c")).alias("c"))
        rows = rows.select("trip_id", *(F.transform("c", pick(n)).alias(a) for n, a in (("seq", "seqs"), ("seg_id", "segs"), ("d", "ds"), ("edge_ids", "es"), ("edge_lens", "ls"))))
    lam = cfg.lam

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in of_size(batch, "seqs"):
                col = dict(zip(part.schema.names, part.columns, strict=True))
                off, seqs = flat(col["seqs"])
                edge_lists, len_lists = (flat_lists(col[n]) for n in ("es", "ls"))
                a, b, c = linked(off, seqs, *flat(edge_lists), flat(len_lists)[1], lam)
                yield pa.RecordBatch.from_arrays([*(col[n] for n in ("trip_id", "seqs", "segs", "ds")), *link_columns(off, a, b, c)], names=LATTICE_NAMES)

    return rows.mapInArrow(link, LATTICE)


#: Candidates that a kernel looks at in one go, unless one trip has more.
RUN = 100_000


def of_size(batch: pa.RecordBatch, name: str) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose lists under ``name`` hold about RUN values each."""
    ends = np.cumsum(column_of(batch, name).value_lengths().to_numpy(zero_copy_only=False))
    at = 0
    while at < batch.num_rows:
        before = int(ends[at - 1]) if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + RUN, side="right")))
        yield batch.slice(at, to - at)
        at = to


def column_of(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def flat_lists(column: pa.ListArray) -> pa.Array:
    """The inner lists of all rows, one after another."""
    return column.flatten()


def flat(column: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Offsets of the rows and their values, one after another."""
    off = np.r_[0, np.cumsum(column.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)
    return off, column.flatten().to_numpy(zero_copy_only=False)


def listed(off: np.ndarray, values: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(values, kind))


def link_columns(off: np.ndarray, a: np.ndarray, b: np.ndarray, c: np.ndarray) -> list[pa.ListArray]:
    """Columns pa, pb, pc, po of links between candidates (numbers over all rows), sorted by b."""
    cuts = np.searchsorted(b, off)
    row = np.repeat(np.arange(len(off) - 1), np.diff(cuts))
    size = np.diff(off)
    first = np.searchsorted(b, np.arange(off[-1])) - np.repeat(cuts[:-1], size)
    ints = pa.int32()
    return [listed(cuts, a - off[row], ints), listed(cuts, b - off[row], ints), listed(cuts, c, pa.int64()), listed(off, first, ints)]


def pick(name: str):
    return lambda c: c[name]


#: po: for each candidate, where the links that lead to it begin among those of its trip.
LATTICE = "trip_id long, seqs array<int>, segs array<string>, ds array<long>, pa array<int>, pb array<int>, pc array<long>, po array<int>"
LATTICE_NAMES = ["trip_id", "seqs", "segs", "ds", "pa", "pb", "pc", "po"]


def layers(off: np.ndarray, seqs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The trip of each candidate, and its layer: neighbouring fixes of a trip are one apart, other trips two or more."""
    trip = np.repeat(np.arange(len(off) - 1), np.diff(off))
    new = np.r_[True, (trip[1:] != trip[:-1]) | (seqs[1:] != seqs[:-1])] if len(seqs) else np.zeros(0, bool)
    return trip, np.cumsum(new) + trip


def linked(off: np.ndarray, seqs: np.ndarray, e_off: np.ndarray, edges: np.ndarray, lens: np.ndarray, lam: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Consistent pairs of candidates at neighbouring fixes with their cost, sorted by the second and the first.

    off: where each trip's candidates begin; e_off, edges, lens: the edges of each candidate.
    """
    none = np.zeros(0, np.int64)
    if not len(edges):
        return none, none, none
    _, layer = layers(off, seqs)
    size = np.diff(e_off)
    names, code = np.unique(edges, return_inverse=True)
    cand = np.repeat(np.arange(len(size)), size)
    some = np.flatnonzero(size)
    key = layer[some] * len(names) + code[e_off[some]]
    order = np.argsort(key, kind="stable")
    key, some = key[order], some[order]
    asked = (layer[cand] + 1) * len(names) + code
    lo, hi = np.searchsorted(key, asked), np.searchsorted(key, asked, side="right")
    many = hi - lo
    at = np.repeat(np.arange(len(asked)), many)  # the edge of a where b begins
    b = some[np.repeat(lo - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))]
    a = cand[at]
    tail = e_off[a + 1] - at
    fits = tail <= size[b]
    at, a, b, tail = at[fits], a[fits], b[fits], tail[fits]
    same = np.ones(len(a), bool)
    for t in range(1, int(tail.max()) if len(tail) else 0):
        on = np.flatnonzero(same & (tail > t))
        same[on] = code[at[on] + t] == code[e_off[b[on]] + t]
    a, b = a[same], b[same]
    if not len(a):
        return none, none, none
    total = np.zeros(len(size))
    for t in range(int(size.max())):
        on = np.flatnonzero(size > t)
        total[on] += lens[e_off[on] + t]
    shared = np.zeros(len(a))
    for t in range(int(size[a].max())):
        on = np.flatnonzero(size[a] > t)
        own, to = code[e_off[a[on]] + t], b[on]
        there = np.zeros(len(on), bool)
        for u in range(int(size[to].max())):
            there |= (size[to] > u) & (code[np.minimum(e_off[to] + u, len(code) - 1)] == own)
        shared[on] += np.where(there, lens[e_off[a[on]] + t], 0.0)
    score, back = np.unique(1 - shared / (total[a] + total[b] - shared), return_inverse=True)
    cost = np.array([round(lam * round(x, 6) * MICRO) for x in score.tolist()], np.int64)[back]
    order = np.lexsort((a, b))
    return a[order], b[order], cost[order]


def firsts(total: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """For each range (start, size) of total, the place of the first of its least values."""
    group = np.repeat(np.arange(len(starts)), sizes)
    begin = np.cumsum(sizes) - sizes
    at = np.repeat(starts - begin, sizes) + np.arange(int(sizes.sum()))
    own = total[at]
    least = np.flatnonzero(own == np.minimum.reduceat(own, begin)[group])
    return at[least[np.unique(group[least], return_index=True)[1]]]


def best_chains(off: np.ndarray, seqs: np.ndarray, cost: np.ndarray, pa_: np.ndarray, pb: np.ndarray, pc: np.ndarray, lam: int) -> tuple[np.ndarray, np.ndarray]:
    """What best_chain gives, for all trips at once, a step at a time: chosen candidates in order, and the total of each one's trip."""
    if not len(seqs):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    trip, layer = layers(off, seqs)
    starts = np.flatnonzero(np.r_[True, layer[1:] != layer[:-1]])
    sizes = np.diff(np.r_[starts, len(seqs)])
    own = trip[starts]  # the trip of each layer
    opens = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
    many = np.diff(np.r_[opens, len(own)])
    step = np.arange(len(own)) - np.repeat(opens, many)
    total, prev = cost.copy(), np.full(len(seqs), -1)
    by_step = np.lexsort((pb, np.repeat(step, sizes)[pb])) if len(pb) else np.zeros(0, np.int64)
    pa_, pb, pc = pa_[by_step], pb[by_step], pc[by_step]
    cuts = np.searchsorted(np.repeat(step, sizes)[pb], np.arange(int(many.max()) + 1))
    slot = np.zeros(len(seqs), np.int64)
    for k in range(1, int(many.max())):
        here = np.flatnonzero(step == k)
        free = firsts(total, starts[here - 1], sizes[here - 1])
        at = np.repeat(starts[here] - (np.cumsum(sizes[here]) - sizes[here]), sizes[here]) + np.arange(int(sizes[here].sum()))
        who = np.repeat(free, sizes[here])
        value = total[who] + lam
        x, y = cuts[k], cuts[k + 1]
        if y > x:
            through = total[pa_[x:y]] + pc[x:y]
            order = np.lexsort((pa_[x:y], through, pb[x:y]))
            order = order[np.r_[True, np.diff(pb[x:y][order]) != 0]]
            slot[at] = np.arange(len(at))
            to, new, new_who = slot[pb[x:y][order]], through[order], pa_[x:y][order]
            better = (new < value[to]) | ((new == value[to]) & (new_who < who[to]))
            value[to[better]], who[to[better]] = new[better], new_who[better]
        total[at] += value
        prev[at] = who
    last = opens + many - 1
    at = firsts(total, starts[last], sizes[last])
    totals = np.zeros(len(off) - 1, np.int64)
    totals[trip[at]] = total[at]
    chosen = []
    while len(at):
        chosen.append(at)
        at = prev[at]
        at = at[at >= 0]
    chosen = np.sort(np.concatenate(chosen))
    return chosen, totals[trip[chosen]]


def best_chain(seqs: np.ndarray, cost: np.ndarray, pa_: np.ndarray, pb: np.ndarray, pc: np.ndarray, lam: int) -> tuple[int, list[int]]:
    """Total cost and chosen candidates (places in the row) of one trip."""
    starts = np.flatnonzero(np.r_[True, seqs[1:] != seqs[:-1]])
    ends = np.r_[starts[1:], len(seqs)]
    total = cost.copy()
    prev = np.full(len(seqs), -1)
    by_b = np.argsort(pb, kind="stable")
    pa_, pb, pc = pa_[by_b], pb[by_b], pc[by_b]
    cuts = np.searchsorted(pb, np.r_[starts, len(seqs)])
    for k in range(1, len(starts)):
        lo, hi = starts[k - 1], ends[k - 1]
        free = lo + int(np.argmin(total[lo:hi]))  # the first of the least: candidates are sorted by id
        a, b = starts[k], ends[k]
        step, own = np.full(b - a, total[free] + lam), np.full(b - a, free)
        x, y = cuts[k], cuts[k + 1]
        if y > x:
            through = total[pa_[x:y]] + pc[x:y]
            order = np.lexsort((pa_[x:y], through, pb[x:y]))
            first = order[np.r_[True, np.diff(pb[x:y][order]) != 0]]
            at, value, who = pb[x:y][first] - a, through[first], pa_[x:y][first]
            better = (value < step[at]) | ((value == step[at]) & (who < own[at]))
            step[at[better]], own[at[better]] = value[better], who[better]
        total[a:b] += step
        prev[a:b] = own
    lo, hi = starts[-1], ends[-1]
    at = lo + int(np.argmin(total[lo:hi]))
    least, chain = int(total[at]), []
    while at >= 0:
        chain.append(at)
        at = int(prev[at])
    return least, chain[::-1]


ASSIGNED = schema.ASSIGNMENT + ", cost long"


def assign_arrow(rows: DataFrame, cost_of: dict[str, int] | None, cfg: MatchConfig, unused: int | None = None) -> DataFrame:
    """The kernel over lattice rows; cost_of is mu * y of used pieces (None: the first round).

    Rows may carry a column ``ws`` with the weights instead, where they are too
    many to broadcast.
    """
    lam = int(round(cfg.lam * MICRO))
    idle = int(round(cfg.mu / cfg.delta * MICRO)) if unused is None else unused
    shared = rows.sparkSession.sparkContext.broadcast(cost_of) if cost_of is not None else None
    joined = "ws" in rows.columns

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = None if joined or shared is None else (pa.array(shared.value.keys(), pa.string()), np.array([*shared.value.values(), idle], np.int64))
        for batch in batches:
            for part in of_size(batch, "seqs"):
                col = dict(zip(part.schema.names, part.columns, strict=True))
                off, seqs = flat(col["seqs"])
                segs, cost = flat_lists(col["segs"]), flat(col["ds"])[1].astype(np.int64)
                if joined:
                    cost = cost + flat_lists(col["ws"]).fill_null(idle).to_numpy(zero_copy_only=False)
                elif known is not None:
                    cost = cost + known[1][compute.index_in(segs, known[0]).fill_null(len(known[0])).to_numpy(zero_copy_only=False)]
                p_off, a = flat(col["pa"])
                base = np.repeat(off[:-1], np.diff(p_off))
                chosen, total = best_chains(off, seqs, cost, a + base, flat(col["pb"])[1] + base, flat(col["pc"])[1], lam)
                trip = np.searchsorted(off, chosen, side="right") - 1
                yield pa.RecordBatch.from_arrays([col["trip_id"].take(pa.array(trip)), pa.array(seqs[chosen], pa.int32()), segs.take(pa.array(chosen)), pa.array(total)], names=["trip_id", "seq", "seg_id", "cost"])

    return rows.mapInArrow(solve, ASSIGNED)


def with_weights(rows: DataFrame, weights: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Lattice rows with the weight of each candidate, by a join on the piece: for weights too many to broadcast."""
    each = rows.select("trip_id", F.posexplode("segs").alias("i", "seg_id")).join(weight_cost(weights, cfg), "seg_id", "left")
    ws = each.groupBy("trip_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "w"))), lambda z: z["w"]).alias("ws"))
    return rows.join(ws, "trip_id")


def assign_catalyst(rows: DataFrame, cfg: MatchConfig, weights: DataFrame | None = None) -> DataFrame:
    """The same over lattice rows as one fold of array functions, inside the JVM.

    The state after a fix is, for each of its candidates, (cost, place, chosen
    places); array_min of such structs breaks ties by place, which is id order.
    """
    lam, idle = int(round(cfg.lam * MICRO)), int(round(cfg.mu / cfg.delta * MICRO))
    rows = with_weights(rows, weights, cfg) if weights is not None else rows.withColumn("ws", F.transform("ds", lambda _: F.lit(0).cast("long")))
    state = "array<struct<cost:bigint,i:int,chosen:array<int>>>"

    def once(value: Column, f) -> Column:
        """f of a value that is taken once, also where lambdas inside f read it often."""
        return F.get(F.transform(F.array(value), f), F.lit(0))

    def nodes(cs: Column, link: Column) -> Column:
        """Each candidate with its cost and the pairs that lead to it."""
        links = lambda i: F.slice(link, F.get("po", i) + 1, F.coalesce(F.get("po", i + 1), F.size(link)) - F.get("po", i))
        return F.transform("seqs", lambda q, i: F.struct(i.alias("i"), q.alias("q"), F.get(cs, i).alias("c"), links(i).alias("link")))

    def step(acc: Column, here: Column, free: Column) -> Column:
        def reach(n: Column) -> Column:
            before = lambda z: F.get(acc, z["pa"] - acc[0]["i"])  # noqa: E731  (a layer's candidates follow each other)
            via = F.transform(n["link"], lambda z: F.struct((before(z)["cost"] + z["pc"]).alias("cost"), z["pa"].alias("i"), before(z)["chosen"].alias("chosen")))
            any_ = F.array(F.struct((free["cost"] + lam).alias("cost"), free["i"].alias("i"), free["chosen"].alias("chosen")))
            return once(F.array_min(F.concat(via, any_)), lambda best: F.struct((best["cost"] + n["c"]).alias("cost"), n["i"].alias("i"), F.concat(best["chosen"], F.array(n["i"])).alias("chosen")))

        return F.transform(here, reach)

    def solved(node: Column) -> Column:
        def fold(acc: Column, q: Column) -> Column:
            here = F.filter(node, lambda n: n["q"] == q)
            start = F.transform(here, lambda n: F.struct(n["c"].alias("cost"), n["i"].alias("i"), F.array(n["i"]).alias("chosen")))
            return F.when(F.size(acc) == 0, start).otherwise(once(F.array_min(acc), lambda free: step(acc, here, free)))

        return F.array_min(F.aggregate(F.array_distinct("seqs"), F.expr(f"CAST(array() AS {state})"), fold))

    cost = F.zip_with("ds", "ws", lambda d, w: d + F.coalesce(w, F.lit(idle)))
    last = once(once(cost, lambda cs: once(F.arrays_zip("pa", "pc"), lambda link: nodes(cs, link))), solved)
    picked = once(last, lambda b: F.transform(b["chosen"], lambda i: F.struct(F.get("seqs", i).alias("seq"), F.get("segs", i).alias("seg_id"), b["cost"].alias("cost"))))
    return rows.select("trip_id", F.explode(picked).alias("z")).select("trip_id", "z.*")

"""Single fixes, kernels over whole batches, and the search for pieces by parts of the map."""

import time

import numpy as np

from roadmatch.functions.registry import total_length
from roadmatch.operators import candidates, viterbi


def test_single_points_have_no_length(spark):
    rows = [(1, 0, 0.0, 0.0), (2, 1, 3.0, 4.0), (2, 0, 0.0, 0.0), (3, 0, 0.0, 0.0), (3, 1, None, 1.0), (3, 2, 0.0, 5.0)]
    f = spark.createDataFrame(rows, "trip_id long, seq int, x double, y double")
    assert {tuple(r) for r in total_length(spark, f).select("trip_id", "length_m").collect()} == {(1, None), (2, 5.0), (3, None)}


def many_trips(trips, fixes=5, each=22):
    """Lattices of trips on a ring of roads: offsets, places and the roads of each candidate."""
    rng = np.random.default_rng(1)
    n = trips * fixes * each
    off, seqs = np.arange(trips + 1) * fixes * each, np.tile(np.repeat(np.arange(fixes), each), trips)
    size = rng.integers(1, 4, n)
    e_off = np.r_[0, np.cumsum(size)]
    edges = np.repeat(rng.integers(0, 60, n), size) + np.arange(e_off[-1]) - np.repeat(e_off[:-1], size)
    return off, seqs, e_off, edges, 100.0 + edges % 7


def test_pairs_and_chains_of_whole_batches():
    off, seqs, e_off, edges, lens = many_trips(20)
    a, b, c = viterbi.linked(off, seqs, e_off, edges, lens, 10.0)
    cost = np.random.default_rng(2).integers(0, 5, len(seqs)) * 3_000_000
    chosen, total = viterbi.best_chains(off, seqs, cost, a, b, c, 10_000_000)
    assert len(a)
    for lo, hi in zip(off[:-1], off[1:], strict=True):
        own = {(x, y) for x, y in zip(a.tolist(), b.tolist(), strict=True) if lo <= y < hi}
        roads = [edges[e_off[i] : e_off[i + 1]].tolist() for i in range(lo, hi)]
        want = {(lo + i, lo + j) for i, x in enumerate(roads) for j, y in enumerate(roads) if seqs[j] == seqs[i] + 1 and any(y[: len(x) - k] == x[k:] for k in range(len(x)))}
        assert own == want
        at = (b >= lo) & (b < hi)
        least, chain = viterbi.best_chain(seqs[lo:hi], cost[lo:hi], a[at] - lo, b[at] - lo, c[at], 10_000_000)
        mine = (chosen >= lo) & (chosen < hi)
        assert chosen[mine].tolist() == [lo + i for i in chain] and set(total[mine].tolist()) == {least}


def test_pairs_of_thousands_of_trips_take_seconds():
    began = time.perf_counter()
    off, seqs, *roads = many_trips(3000)
    a, b, c = viterbi.linked(off, seqs, *roads, 10.0)
    viterbi.best_chains(off, seqs, np.zeros(len(seqs), np.int64), a, b, c, 10_000_000)
    assert time.perf_counter() - began < 20


def test_frechet_of_whole_batches():
    a, b = [[(0, 0), (3, 4)], [(1, 1)]], [[(0, 0)], [(1, 1), (1, 2), (1, 1)]]
    flat = lambda rows: (np.r_[0, np.cumsum([len(r) for r in rows])], *np.array([p for r in rows for p in r], float).T)
    assert candidates.coupled(*flat(a), *flat(b)).tolist() == [5.0, 1.0]

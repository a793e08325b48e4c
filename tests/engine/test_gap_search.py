"""One search for all gaps that begin at a piece gives the chains of one search for each gap."""

import random

from roadmatch.operators.stitching import SegmentGraph


def grid_pieces(n, seed):
    rnd, edges = random.Random(seed), {}
    for i in range(n):
        for j in range(n):
            for di, dj in ((0, 1), (1, 0), (0, -1), (-1, 0)):
                if 0 <= i + di < n and 0 <= j + dj < n and rnd.random() < 0.9:
                    edges[len(edges)] = i * n + j, (i + di) * n + j + dj, rnd.choice([100.0, 100.0, 150.0, 99.7])
    out, pieces = {}, {}
    for e, (s, _, _) in edges.items():
        out.setdefault(s, []).append(e)

    def grow(p):
        more = [f for f in out.get(edges[p[-1]][1], []) if edges[f][1] != edges[p[-1]][0] and f not in p]
        if len(p) == 3 or not more:
            pieces["-".join(map(str, p))] = p, [edges[x][2] for x in p]
        else:
            for f in more:
                grow([*p, f])

    for e in edges:
        grow([e])
    return pieces


def test_one_search_for_all_targets():
    rnd, pieces = random.Random(1), grid_pieces(6, 2)
    some = SegmentGraph({s: p for s, p in sorted(pieces.items()) if rnd.random() < 0.4})  # with gaps that no chain closes
    names, missing = sorted(some.pieces), 0
    for a in rnd.sample(names, 10):
        targets = [*rnd.sample(names, 10), a]
        got = some.chains(a, targets)
        assert got == {b: some.chain(a, b) for b in targets}
        missing += sum(v is None for v in got.values())
    assert missing


def test_a_search_asks_for_the_followers_of_a_piece_once():
    own = SegmentGraph(grid_pieces(6, 2))
    asked, found = [], own.found
    own.found = lambda a: asked.append(a) or found(a)
    names = sorted(own.pieces)
    own.chains(names[0], names[::7])
    own.chains(names[1], names[::7])
    assert len(asked) == len(set(asked))


def test_gaps_are_searched_by_many_tasks(spark):
    from roadmatch.config import MatchConfig
    from roadmatch.operators.stitching import fill_gaps

    pieces = grid_pieces(4, 2)
    names = sorted(pieces)
    ends = {e: (0, 0) for p, _ in pieces.values() for e in p}
    segments = spark.createDataFrame([(s, p, x) for s, (p, x) in pieces.items()], "seg_id string, edge_ids array<long>, edge_lens array<double>")
    edges = spark.createDataFrame([(e, s, d, 100.0) for e, (s, d) in ends.items()], "edge_id long, src long, dst long, length_m double")
    gaps = spark.createDataFrame([(a, b) for a in names[:12] for b in names[-3:]], "seg_a string, seg_b string").coalesce(1)
    found = fill_gaps(gaps, segments, edges, MatchConfig())
    assert found.rdd.getNumPartitions() > 1
    own = SegmentGraph(pieces)
    want = {(a, b): own.chain(a, b) for a in names[:12] for b in names[-3:]}
    assert {(r.seg_a, r.seg_b): (r.cost, r.chain) for r in found.collect()} == {k: (v[0], v[1][1:-1]) if v else (None, []) for k, v in want.items()}

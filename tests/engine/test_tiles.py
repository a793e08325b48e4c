"""Pieces and candidates by tiles of the map, held to plain recursion and to the joins on the whole map."""

from roadmatch.config import MatchConfig
from roadmatch.operators import segments

SIDE = 24


def grid_map(spark, side=SIDE):
    """A bent grid of side x side crossings, with both directions of each road."""
    xy = {r * side + c: (100.0 * c + (7 * r + c) % 11, 100.0 * r + (3 * c + r) % 13) for r in range(side) for c in range(side)}
    rows = []
    for a, (x, y) in xy.items():
        for d, (dc, dr) in enumerate(((1, 0), (0, 1), (-1, 0), (0, -1))):
            if 0 <= a % side + dc < side and 0 <= a // side + dr < side:
                b = a + dc + dr * side
                u, w = xy[b]
                rows.append((4 * a + d, a, b, 4 * b + (d + 2) % 4, ((u - x) ** 2 + (w - y) ** 2) ** 0.5, [(x, y), (u, w)], "local"))
    v = spark.createDataFrame([(a, *p) for a, p in xy.items()], "vertex_id long, x double, y double")
    return v, spark.createDataFrame(rows, "edge_id long, src long, dst long, twin_id long, length_m double, shape array<struct<x:double,y:double>>, road_class string"), rows


def grown(rows, k):
    out = {}
    for e, s, d, twin, length, *_ in rows:
        out.setdefault(s, []).append((e, d, min(e, twin), length))
    found = {}

    def go(at, ids, unds, length):
        more = [o for o in out[at] if o[2] not in unds and length + o[3] <= k + 1e-9]
        for e, d, und, own in more:
            go(d, [*ids, e], {*unds, und}, length + own)
        if not more and ids:
            found["-".join(map(str, ids))] = length

    for a in out:
        go(a, [], set(), 0.0)
    return found


def test_pieces_of_many_tiles_are_those_of_the_whole_map(spark):
    v, e, rows = grid_map(spark)
    cfg = MatchConfig(k_m=250.0)
    want = grown(rows, 250.0)
    got = {r.seg_id: r.length_m for r in segments.generate(v, e, cfg).collect()}
    assert got == want
    n = segments.counts(v, e, cfg).first()
    assert (n.segments, n.mean_edges, n.longest_m) == (len(want), round(sum(s.count("-") + 1 for s in want) / len(want), 4), round(max(want.values()), 4))


def test_no_roads_no_pieces(spark):
    v, e, _ = grid_map(spark, 2)
    assert segments.generate(v, e.where("false"), MatchConfig()).isEmpty()
    assert tuple(segments.counts(v, e.where("false"), MatchConfig()).first()) == (0, None, None)


def trips_on(spark, trips=30, fixes=6):
    rows = []
    for t in range(trips):
        x, y = 90.0 * (t % 20) + 35, 400.0 * (t % 5) + 60
        for q in range(fixes if t % 7 else 1):
            rows.append((t, q, x + 110.0 * q + (17 * t + 5 * q) % 40, y + 60.0 * q * (t % 3) + (11 * t + 3 * q) % 40))
    rows.append((999, 0, -5000.0, -5000.0))  # far from every road
    return spark.createDataFrame(rows, "trip_id long, seq int, x double, y double")


def test_candidates_by_tile_are_those_of_all_pieces(spark):
    from pyspark.sql import functions as F

    from roadmatch.operators import candidates, select

    v, e, _ = grid_map(spark)
    f = trips_on(spark)
    for cfg in (MatchConfig(k_m=250.0, d_max_m=120.0), MatchConfig(k_m=250.0, d_max_m=90.0, distance="point"), MatchConfig(k_m=150.0, d_max_m=120.0, boundary="cover"), MatchConfig(k_m=250.0, d_max_m=120.0, stop="some")):
        c = candidates.build(f, segments.generate(v, e, cfg), v, cfg).cache()
        own = candidates.per_fix(f, v, e, cfg).cache()
        want = c.groupBy("trip_id", "seq").agg(F.count("*").alias("n"), F.sum(F.round(F.col("d_curve") * 1000).cast("long")).alias("total"), F.min("seg_id").alias("least_id"))
        assert sorted(map(tuple, own.select("trip_id", "seq", "n", "total", "least_id").collect())) == sorted(map(tuple, want.collect())) != []
        assert sorted(map(tuple, own.select("trip_id", "seq", "nearest.seg_id").collect())) == sorted(map(tuple, select.greedy(c).collect()))


def test_no_candidate_moves_between_tasks(spark):
    from roadmatch.operators import candidates
    from roadmatch.plans.inspect import operators

    v, e, _ = grid_map(spark)
    kinds = operators(candidates.per_fix(trips_on(spark), v, e, MatchConfig(k_m=250.0, d_max_m=120.0)))
    assert not any("Join" in k for k in kinds)

"""Small cases worked by hand, and properties that always hold."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from roadmatch import schema
from roadmatch.config import MICRO, MatchConfig
from roadmatch.functions import geometry as geo
from roadmatch.operators import baselines, network, objective, segments, select, stitch, stitching, viterbi
from roadmatch.operators.candidates import line_distances
from roadmatch.sources.tables import load_model, read_fixes, save_model, write_fixes

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def line(spark):
    """Four roads in a row, 100, 150, 200 and 100 m, one way."""
    xs = [0.0, 100.0, 250.0, 450.0, 550.0]
    v = spark.createDataFrame([(i, x, 0.0) for i, x in enumerate(xs)], schema.VERTICES)
    e = spark.createDataFrame([(10 + i, i, i + 1, 90 + i, b - a, [(a, 0.0), (b, 0.0)], "local") for i, (a, b) in enumerate(zip(xs[:-1], xs[1:], strict=True))], schema.EDGES)
    return v, e


def ids(df):
    return {r.seg_id: r.stop_reason for r in df.collect()}


def test_boundaries(line):
    v, e = line
    cover = ids(segments.generate(v, e, MatchConfig(k_m=250.0, boundary="cover")))
    assert cover == {"10-11": "length", "11-12": "length", "12-13": "length", "13": "dead_end"}
    longest = ids(segments.generate(v, e, MatchConfig(k_m=250.0)))
    assert longest == {"10-11": "length", "11": "length", "12": "length", "13": "dead_end"}


def test_long_edge(line):
    v, e = line
    assert "12" not in ids(segments.generate(v, e, MatchConfig(k_m=180.0))) and ids(segments.generate(v, e, MatchConfig(k_m=180.0, boundary="cover")))["12"] == "length"
    assert [r.edge_id for r in segments.coverage(e, segments.generate(v, e, MatchConfig(k_m=180.0))).collect()] == [12]


def test_stop_some(spark):
    v = spark.createDataFrame([(i, float(i), 0.0) for i in range(4)], schema.VERTICES)
    e = spark.createDataFrame([(1, 0, 1, 91, 100.0, [(0.0, 0.0), (100.0, 0.0)], "local"), (2, 1, 2, 92, 50.0, [(100.0, 0.0), (150.0, 0.0)], "local"), (3, 1, 3, 93, 500.0, [(100.0, 0.0), (600.0, 0.0)], "local")], schema.EDGES)
    assert "1" not in ids(segments.generate(v, e, MatchConfig(k_m=200.0)))
    assert {"1", "1-2"} <= ids(segments.generate(v, e, MatchConfig(k_m=200.0, stop="some"))).keys()


def test_uturn_and_turning(spark):
    v = spark.createDataFrame([(0, 0.0, 0.0), (1, 100.0, 0.0)], schema.VERTICES)
    e = spark.createDataFrame([(1, 0, 1, 2, 100.0, [(0.0, 0.0), (100.0, 0.0)], "local"), (2, 1, 0, 1, 100.0, [(100.0, 0.0), (0.0, 0.0)], "local")], schema.EDGES)
    assert ids(segments.generate(v, e, MatchConfig(k_m=900.0))) == {"1": "dead_end", "2": "dead_end"}
    back = segments.generate(v, e, MatchConfig(k_m=900.0, allow_uturn=True))
    assert ids(back) == {"1-2": "dead_end", "2-1": "dead_end"} and back.first().turn_rad == pytest.approx(math.pi)
    assert ids(segments.generate(v, e, MatchConfig(k_m=900.0, allow_uturn=True, turn_limit=3.0))) == {"1-2": "turn", "2-1": "turn"}


def test_network_is_checked(line, spark):
    v, e = line
    assert network.build(v, e).count() == 4
    with pytest.raises(ValueError, match="unknown_ends"):
        network.build(v.where("vertex_id < 4"), e)
    with pytest.raises(ValueError, match="missing"):
        network.build(v, e.drop("length_m"))


def test_distances(spark):
    row = spark.range(1).select(
        geo.point_polyline(F.lit(0.0), F.lit(4.0), F.expr("array(struct(3.0D as x, 0.0D as y), struct(3.0D as x, 4.0D as y))")).alias("to_line"),
        geo.point_polyline(F.lit(0.0), F.lit(0.0), F.expr("array(struct(3.0D as x, 4.0D as y))")).alias("to_point"),
        geo.frechet(F.expr("array(struct(0.0D as x, 0.0D as y), struct(1.0D as x, 0.0D as y))"), F.expr("array(struct(0.0D as x, 3.0D as y), struct(1.0D as x, 4.0D as y))")).alias("frechet"),
        geo.length_of(F.expr("array(struct(0.0D as x, 0.0D as y), struct(3.0D as x, 4.0D as y), struct(3.0D as x, 6.0D as y))")).alias("length"),
        geo.shape_turn(F.expr("array(struct(0.0D as x, 0.0D as y), struct(1.0D as x, 0.0D as y), struct(1.0D as x, 1.0D as y))")).alias("turn"),
    ).first()
    assert row[:4] == (3.0, 5.0, 4.0, 7.0) and row.turn == pytest.approx(math.pi / 2)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.floats(-500, 500), st.floats(-500, 500)), min_size=1, max_size=6), st.tuples(st.floats(-500, 500), st.floats(-500, 500)))
def test_kernel_distance_is_the_least_over_samples(pts, p):
    x, y = np.array([a for a, _ in pts]), np.array([b for _, b in pts])
    d = line_distances(np.array([0]), np.array([p[0]]), np.array([p[1]]), np.array([0, len(pts)]), x, y)[0]
    t = np.linspace(0, 1, 400)
    near = min(np.hypot(p[0] - (a[0] + t * (b[0] - a[0])), p[1] - (a[1] + t * (b[1] - a[1]))).min() for a, b in zip(pts, pts[1:] or pts, strict=False))
    assert d <= near + 1e-9 and near - d < 6


def test_consistency(spark):
    a, b, c = [1, 2, 3], [2, 3, 4], [1, 3, 4]
    rows = [(a, b), (b, a), (a, a), (a, c), (a, [7])]
    df = spark.createDataFrame([(x, [10.0] * len(x), y, [10.0] * len(y)) for x, y in rows], "a array<long>, la array<double>, b array<long>, lb array<double>")
    got = df.select(stitch.score(F.col("a"), F.col("la"), F.col("b"), F.col("lb")).alias("s"), stitch.merge(F.col("a"), F.col("b")).alias("m"), stitch.relation(F.col("a"), F.col("b")).alias("r")).collect()
    assert [r.s for r in got] == [pytest.approx(0.5), 1.0, 0.0, 1.0, 1.0]
    assert got[0].m == [1, 2, 3, 4] and got[1].m is None and [r.r for r in got] == ["consistent", "overlapping", "same", "overlapping", "apart"]
    whole = spark.createDataFrame([("a", a, [10.0] * 3), ("b", b, [10.0] * 3)], "seg_id string, edge_ids array<long>, edge_lens array<double>")
    assert {(r.seg_a, r.seg_b): round(r.score, 6) for r in stitch.pairs(whole).collect()} == {("a", "a"): 0.0, ("b", "b"): 0.0, ("a", "b"): 0.5}


def test_weights(spark):
    n = spark.createDataFrame([(1, i, "x") for i in range(9)] + [(1, 9, "y")], schema.ASSIGNMENT)
    y = {r.seg_id: r.y for r in select.update_weights(n, MatchConfig()).collect()}
    assert y["x"] == pytest.approx(0.1111, abs=1e-4) and y["y"] == pytest.approx(0.9999, abs=1e-4)
    assert objective.mass_check(n).first() == (10, 10)


@given(st.integers(0, 1000), st.floats(1e-4, 1e4))
def test_bound_of_the_logarithm(n, y):
    assert select.surrogate(n, y) >= math.log(n + 1e-4) - 1e-7
    assert select.surrogate(n, 1 / (n + 1e-4)) == pytest.approx(math.log(n + 1e-4), abs=1e-9)


@settings(max_examples=80, deadline=None)
@given(st.data())
def test_chain_is_the_cheapest(data):
    """The kernel against every possible choice."""
    sizes = data.draw(st.lists(st.integers(1, 4), min_size=1, max_size=4))
    seqs = np.repeat(np.arange(len(sizes)), sizes)
    n, lam = len(seqs), 10
    cost = np.array(data.draw(st.lists(st.integers(0, 12), min_size=n, max_size=n)), np.int64)
    all_pairs = [(i, j) for i in range(n) for j in range(n) if seqs[j] == seqs[i] + 1]
    pairs = data.draw(st.lists(st.sampled_from(all_pairs), unique=True)) if all_pairs else []
    pc = {p: data.draw(st.integers(0, lam)) for p in pairs}
    pa, pb, c = (np.array(x, np.int64) for x in ([p[0] for p in pairs], [p[1] for p in pairs], list(pc.values())))
    total, chain = viterbi.best_chain(seqs, cost, pa, pb, c, lam)
    best = [(cost[i], [i]) for i in range(n) if seqs[i] == 0]
    for k in range(1, len(sizes)):
        best = [(t + pc.get((w[-1], j), lam) + cost[j], [*w, j]) for t, w in best for j in range(n) if seqs[j] == k]
    assert total == min(t for t, _ in best)
    assert total == sum(cost[i] for i in chain) + sum(pc.get(p, lam) for p in zip(chain[:-1], chain[1:], strict=True))


def test_gap_search_agrees_with_and_without_bound(spark):
    from roadmatch.sources import fixtures as fx

    v, e = fx.toy_vertices(spark, SF), fx.toy_edges(spark, SF)
    s = segments.generate(v, e, MatchConfig(k_m=450.0))
    pieces = {r.seg_id: (list(r.edge_ids), list(r.edge_lens)) for r in s.collect()}
    place = {r.edge_id: (r.shape[-1].x, r.shape[-1].y) for r in e.collect()}
    names = sorted(pieces)
    plain, led = stitching.SegmentGraph(pieces), stitching.SegmentGraph(pieces, place, 450.0)
    for a, b in [(names[i], names[(i * 37 + 11) % len(names)]) for i in range(0, len(names), 9)]:
        one, two = plain.chain(a, b), led.chain(a, b)
        assert (one is None) == (two is None) and (one is None or one[0] == pytest.approx(two[0]))


def test_hmm_prefers_the_straight_road():
    roads = stitching.Roads([(1, 0, 1, 100.0), (2, 1, 2, 100.0), (3, 0, 3, 100.0)])
    shapes = {1: [(0.0, 0.0), (100.0, 0.0)], 2: [(100.0, 0.0), (200.0, 0.0)], 3: [(0.0, 0.0), (0.0, 100.0)]}
    pts = [{"x": 20.0, "y": 15.0, "edge_ids": [1, 3]}, {"x": 150.0, "y": 5.0, "edge_ids": [2]}]
    assert [c[0] for c in baselines.hmm_chain(pts, roads, shapes, 10.0, 10.0)] == [1, 2]


def test_files_and_model(spark, tmp_path):
    fixes = spark.createDataFrame([(1, 0, None, 1.5, 2.5), (2, 1, None, 3.0, 4.0)], schema.FIXES)
    for fmt in ("parquet", "csv", "json"):
        assert sorted(read_fixes(spark, write_fixes(fixes, f"{tmp_path}/{fmt}", fmt), fmt).collect()) == sorted(fixes.collect())
    write_fixes(fixes, f"{tmp_path}/cut", buckets=2)
    assert spark.read.parquet(f"{tmp_path}/cut").where("trip_bucket = 1").count() == 1
    s = spark.createDataFrame([("1", 0, 1, [1], [5.0], [0, 1], [(0.0, 0.0), (5.0, 0.0)], 5.0, 0.0, "length"), ("2", 0, 1, [2], [5.0], [0, 1], [(0.0, 0.0), (5.0, 0.0)], 5.0, 0.0, "length")], schema.SEGMENTS)
    w = spark.createDataFrame([("1", 3, 1 / 3.0001)], schema.WEIGHTS)
    save_model(s, w, f"{tmp_path}/model")
    pieces, weights = load_model(spark, f"{tmp_path}/model")
    assert [r.seg_id for r in pieces.collect()] == ["1"] and weights.first().n == 3


def test_micro():
    assert MICRO == 10**6

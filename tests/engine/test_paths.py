"""Paths by tiles are those of a search over the whole map."""

import pytest
from pyspark.sql import functions as F

from roadmatch.operators import baselines, paths, stitching
from roadmatch.operators.tiles import TILE_EDGES
from roadmatch.sources import fixtures as fx

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def parts(spark):
    """Some trips, two of which are too long for a small tile, on a map with bent roads and a crossing without a way out."""
    e = fx.city_edges(spark, SF, "curved").where("src <> 40").cache()
    f = fx.order_fixes(spark, SF).where("trip_id % 3 = 0")
    far = F.when(F.col("trip_id") % 50 == 0, F.col("seq") * 700.0 + 30).otherwise(F.col("x"))
    f = f.withColumn("x", far).cache()
    rows = sorted((r.edge_id, r.src, r.dst, r.length_m, [(p.x, p.y) for p in r.shape]) for r in e.collect())
    return f, e, stitching.Roads([r[:4] for r in rows]), {r[0]: r[4] for r in rows}


def plain(parts, choose):
    f, e, roads, shapes = parts
    near: dict[int, dict] = {}
    for r in sorted(baselines.near_edges(f, e, 200.0).collect()):
        near.setdefault(r.trip_id, {}).setdefault(r.seq, []).append(r)
    out = []
    for t, fixes in near.items():
        out += [(t, i, e, round(a, 6), round(b, 6), bridge) for i, (e, a, b, bridge) in enumerate(stitching.trace_trip(choose([fixes[q] for q in sorted(fixes)]), set(roads.of), roads))]
    return sorted(out)


def rows(df):
    return sorted((r.trip_id, r.pos, r.edge_id, round(r.from_m, 6), round(r.to_m, 6), r.bridge) for r in df.collect())


@pytest.mark.parametrize("size", [60, TILE_EDGES])  # small tiles: trips move on to larger ones
def test_nearest(parts, monkeypatch, size):
    monkeypatch.setattr(paths, "TILE_EDGES", size)
    for module in (baselines, stitching):  # roads are not brought together, however many they are
        monkeypatch.setattr(module, "MOST_SHARED", 10, raising=False)
    best = lambda own: min(own, key=lambda r: (round(r.d, 6), r.edge_id))
    want = plain(parts, lambda pts: [stitching.snap(p[0].x, p[0].y, [best(p).edge_id], parts[3]) for p in pts])
    assert rows(baselines.nearest_match(*parts[:2])) == want


@pytest.mark.parametrize("size", [60, TILE_EDGES])
@pytest.mark.parametrize("slots", [5, paths.SLOTS])  # also where the table of lengths begins anew
def test_hidden_markov(parts, monkeypatch, size, slots):
    monkeypatch.setattr(paths, "TILE_EDGES", size)
    monkeypatch.setattr(paths, "SLOTS", slots)
    chain = lambda pts: baselines.hmm_chain([{"x": p[0].x, "y": p[0].y, "edge_ids": [r.edge_id for r in p]} for p in pts], parts[2], parts[3], 15.0, 90.0)
    assert rows(baselines.hmm_match(*parts[:2], 15.0, 90.0)) == plain(parts, chain)


def test_median_is_exact(spark):
    for values in ([3.5], [0.2, 0.9, 7.0, 7.5], [1.1, 1.2, 1.3, 250.0, 1.15]):
        df = spark.createDataFrame([(v,) for v in [*values, None]], "v double")
        assert paths.median(df, "v") == pytest.approx(df.agg(F.percentile("v", 0.5)).first()[0])
    assert paths.median(df.limit(0), "v") is None


def test_only_the_asked_trips_are_stitched(spark, monkeypatch):
    """Paths of some trips are those they have among the paths of all, and no other trip is stitched."""
    from roadmatch import pipeline
    from roadmatch.config import MatchConfig

    v, e = fx.toy_vertices(spark, SF), fx.toy_edges(spark, SF)
    f, cfg = fx.toy_fixes(spark, SF).where("trip_id < 16"), MatchConfig(k_m=450.0, max_iter=2)
    want = rows(pipeline.match_collection(v, e, f, cfg).paths.where("trip_id < 4"))
    real, seen = stitching.stitch, []
    monkeypatch.setattr(stitching, "stitch", lambda chosen, *rest: (seen.append({r.trip_id for r in chosen.collect()}), real(chosen, *rest))[1])
    got = pipeline.match_collection(v, e, f, cfg, only=f.where("trip_id < 4").select("trip_id").distinct())
    assert rows(got.paths) == want and want and seen == [{0, 1, 2, 3}]
    assert got.fit.assignment.select("trip_id").distinct().count() == 16

"""Pieces that are broadcast: choices, nearest pieces and counts are those of the joins."""

import pytest
from pyspark.sql import functions as F

from roadmatch import queries
from roadmatch.config import MatchConfig
from roadmatch.operators import candidates, objective, relational, segments, select, shared, stitch, viterbi
from roadmatch.sources import fixtures as fx

SF = "/root/testdata/sf0.001"
TOY = MatchConfig(k_m=450.0, y_tol=-1.0)


@pytest.fixture(scope="module")
def parts(spark):
    v, e = fx.toy_vertices(spark, SF).cache(), fx.toy_edges(spark, SF)
    s = segments.generate(v, e, TOY).cache()
    f = fx.toy_fixes(spark, SF).where("trip_id < 24").cache()
    far = f.withColumn("x", F.when((F.col("trip_id") % 5 == 0) & (F.col("seq") == F.col("trip_id") % 3), 1e6).otherwise(F.col("x"))).cache()  # fixes without candidates
    return v, s, f, far, shared.of(s, v, TOY), candidates.build(far, s, v, TOY, detail=True).cache()


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_nearest_pieces(parts):
    v, s, _, far, own, c = parts
    want = relational.top_candidates(c, 3).select("trip_id", "seq", "seg_id", "rank")
    assert rows(shared.nearest(far, own, TOY, 3)) == rows(want)


def test_counts_by_point(parts):
    v, s, _, far, own, c = parts
    want = candidates.by_point_only(far, s, TOY).groupBy("trip_id", "seq").agg(F.count("*").alias("n"))
    assert rows(shared.counts_by_point(far, own, TOY.d_max_m)) == rows(want)


def test_mass_of_a_fit_in_one_kernel(parts):
    r = objective.mass_check(select.fit_shared(parts[3], parts[4], 188, TOY.with_(max_iter=1)).assignment).first()
    assert r.uses == r.choices == 24 * 5 - 5  # all fixes but the five far ones


@pytest.mark.parametrize("mu", [0.5, 1e-4])  # with and without pruning
def test_rounds_are_those_of_the_stored_lattice(parts, mu):
    v, s, _, far, own, c = parts
    cfg = TOY.with_(max_iter=2, mu=mu)
    fit, want = select.fit_shared(far, own, 188, cfg), select.fit(c, 188, cfg)
    assert rows(fit.assignment) == rows(want.assignment) and [t[:3] for t in fit.trace] == [t[:3] for t in want.trace]


def test_objective_from_the_choices_alone(parts):
    _, s, _, far, own, c = parts
    cfg = TOY.with_(max_iter=2)
    fit, p = select.fit_shared(far, own, 188, cfg), stitch.pairs(s).cache()
    assert objective.joint(fit.assignment, fit.chosen, p, 188, cfg).first().total == pytest.approx(objective.joint(fit.assignment, c, p, 188, cfg).first().total)


def test_too_many_or_bent_pieces_are_not_shared(parts, spark, monkeypatch):
    v, s, *_ = parts
    assert shared.of(s, v, TOY.with_(distance="frechet")) is None
    assert shared.of(s.withColumn("poly", F.concat("poly", F.slice("poly", 1, 1))), v, TOY) is None
    monkeypatch.setattr(shared, "MOST_PIECES", 100)
    assert shared.of(s, v, TOY) is None
    assert queries.toy_shared(spark, SF)[3] is None


def test_first_round_moves_no_candidate(spark):
    """The first round is solved where the trips are: nothing but fixes goes through an exchange."""
    got = queries.Q["m_dp_first_iteration"](spark, SF)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "seg_id" not in "".join(line for line in plan.splitlines() if "Exchange" in line) and "MapInArrow" in plan
    v, e, f = fx.toy_vertices(spark, SF), fx.toy_edges(spark, SF), fx.toy_fixes(spark, SF).where("trip_id < 40")
    s = segments.generate(v, e, queries.TOY)
    want = viterbi.assign_relational(candidates.build(f, s, v, queries.TOY, detail=True), s, None, queries.TOY, most_steps=5)
    assert rows(got.where("trip_id < 40").select("trip_id", "seq", "seg_id", "cost")) == rows(want.select("trip_id", "seq", "seg_id", "cost"))


def test_counts_need_no_distance_of_pieces(parts, monkeypatch):
    """Counts come from roads alone; the long way gives the same."""
    own, far = parts[4], parts[3].toPandas()
    x, y = far.x.to_numpy(), far.y.to_numpy()
    long = shared.Shared.near_edges
    monkeypatch.setattr(shared.Shared, "near_edges", None)
    short = own.counts(x, y, 200.0)
    monkeypatch.setattr(shared.Shared, "near_edges", long)
    monkeypatch.setattr(own, "held", None)
    assert short.tolist() == own.counts(x, y, 200.0).tolist() and short.max() > 0

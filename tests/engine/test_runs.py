"""Whole runs on the smallest tables."""

import duckdb
import pytest
from pyspark.sql import functions as F

from roadmatch import queries
from roadmatch.config import MatchConfig
from roadmatch.functions.registry import register, total_length
from roadmatch.operators import additional, candidates, metrics, objective, select, stitch, viterbi
from roadmatch.pipeline import match_collection
from roadmatch.plans.inspect import operators
from roadmatch.sources import fixtures as fx
from roadmatch.streaming import trips as st

SF = "/root/testdata/sf0.001"

TOY = MatchConfig(k_m=450.0, max_iter=4)


@pytest.fixture(scope="module")
def toy(spark):
    v, e, f, s, c = queries.toy(spark, SF)
    return tuple(x.cache() for x in (v, e, f.where("trip_id < 100"), s, c.where("trip_id < 100")))


@pytest.fixture(scope="module")
def matched(spark, toy):
    v, e, f, _, _ = toy
    return match_collection(v, e, f, TOY)


def rows(df):
    return sorted(map(tuple, df.select("trip_id", "seq", "seg_id").collect()))


def test_kernels_agree(toy, matched):
    _, _, _, s, c = toy
    w = matched.fit.weights
    lat = viterbi.lattice(c, TOY)
    cost = {r.seg_id: r.w for r in viterbi.weight_cost(w, TOY).collect()}
    want = rows(viterbi.assign_arrow(lat, cost, TOY))
    assert rows(viterbi.assign_relational(c, s, w, TOY, 5)) == want == rows(viterbi.assign_catalyst(lat, TOY, w)) == rows(viterbi.assign_arrow(viterbi.with_weights(lat, w, TOY), None, TOY))


def test_pruning_changes_nothing(toy):
    c = toy[4]
    one, two = select.fit(c, 188, TOY), select.fit(c, 188, TOY, prune=False)
    assert rows(one.assignment) == rows(two.assignment) and [t[:3] for t in one.trace] == [t[:3] for t in two.trace]


def test_objective_falls_and_used_set_shrinks(toy):
    _, _, _, s, c = toy
    p = stitch.pairs(s).cache()
    for mu in (0.5, 10.0, 100.0):
        cfg = TOY.with_(mu=mu, y_tol=-1.0)
        totals, used = [], []
        for n in (1, 2, 3):
            fit = select.fit(c, 188, cfg.with_(max_iter=n))
            totals.append(objective.joint(fit.assignment, c, p, 188, cfg).first().total)
            used.append(fit.trace[-1][1])
        assert totals == sorted(totals, reverse=True) and used == sorted(used, reverse=True)


def test_more_weight_on_regularity_uses_fewer_pieces(toy):
    used = [select.fit(toy[4], 188, TOY.with_(mu=mu)).trace[-1][1] for mu in (0.1, 10.0, 100.0)]
    assert used == sorted(used, reverse=True)


def test_no_weight_means_each_trip_alone(toy):
    c = toy[4]
    cfg = TOY.with_(mu=0.0)
    whole = rows(select.fit(c, 188, cfg).assignment)
    some = rows(select.fit(c.where("trip_id % 7 = 3"), 188, cfg).assignment)
    assert some == [r for r in whole if r[0] % 7 == 3]


def test_paths_are_whole(toy, matched):
    v, e, f, _, _ = toy
    got = metrics.breaks(matched.paths, e).first()
    assert got.breaks == 0 and matched.paths.select("trip_id").distinct().count() == 100
    assert matched.paths.groupBy("trip_id", "edge_id").count().where("count > 1").isEmpty()
    truth = fx.toy_steps(matched.paths.sparkSession, SF).select("trip_id", F.col("seq").alias("step"), "vertex_id")
    gaps = metrics.vertex_gaps(matched.paths, e, truth, v)
    assert metrics.accuracy(gaps, "joint").first().p > 0.9
    curve = [r.p for r in metrics.curve(gaps, "joint").orderBy("eps_m").collect()]
    assert curve == sorted(curve)


def test_unseen_trips(toy, matched):
    v, e, f, _, _ = toy
    new = f.where("trip_id < 20").withColumn("trip_id", F.col("trip_id") + 500)
    got = rows(additional.assign(new, v, matched.segments, matched.fit.weights, TOY))
    assert [(t - 500, q, s) for t, q, s in got] == [r for r in rows(matched.fit.assignment) if r[0] < 20]
    assert metrics.breaks(additional.match(new, v, e, matched.segments, matched.fit.weights, TOY), e).first().breaks == 0


def test_empty_policies(toy):
    v, e, f, s, _ = toy
    far = f.where("trip_id < 4").withColumn("x", F.when(F.col("seq") == 2, F.col("x") + 5000).otherwise(F.col("x")))
    c = candidates.build(far, s, v, TOY).cache()
    kept, _ = candidates.on_empty(far, c, s, "skip_point", 200.0)
    assert kept.count() == c.select("trip_id", "seq").distinct().count() < far.count()
    split, told = candidates.on_empty(far, c, s, "split_trip", 200.0)
    assert split.count() == told.select("trip_id", "seq").distinct().count()
    with pytest.raises(ValueError):
        candidates.on_empty(far, c, s, "other", 200.0)


def test_variants_of_distance(toy):
    v, _, f, s, c = toy
    point = candidates.build(f, s, v, TOY.with_(distance="point"))
    assert point.where("d_curve > d_point").isEmpty() and c.where("d_curve < d_point").isEmpty()
    assert candidates.build(f, s, v, TOY.with_(distance="frechet")).where("d_curve < d_point").isEmpty()


def test_plans(toy):
    _, _, f, s, c = toy
    kinds = operators(viterbi.lattice(c, TOY))
    assert "CartesianProduct" not in kinds and "BatchEvalPython" not in kinds
    assert "CartesianProduct" not in operators(stitch.pairs(s)) and "BroadcastNestedLoopJoin" not in operators(stitch.pairs(s))


def test_sql_functions(spark, toy):
    register(spark)
    assert spark.sql("SELECT d_curve(3.0D, 5.0D) AS d, stitch_score(array(1L, 2L), array(5.0D, 5.0D), array(2L, 3L), array(5.0D, 5.0D)) AS s").first() == (5.0, pytest.approx(2 / 3))
    got = spark.sql("SELECT * FROM k_segments(0L, 250.0D, array(1L, 2L), array(0L, 1L), array(1L, 2L), array(100.0D, 100.0D))").collect()
    assert [tuple(r) for r in got] == [("1-2", 200.0)]
    one = total_length(spark, toy[2]).where("trip_id = 1").first().length_m
    pts = sorted((r.seq, r.x, r.y) for r in toy[2].where("trip_id = 1").collect())
    assert one == pytest.approx(sum(((a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2) ** 0.5 for a, b in zip(pts, pts[1:], strict=False)))


def test_stream_assembles_and_matches(spark, toy, matched, tmp_path):
    v, e, f, _, _ = toy
    fixes = f.where("trip_id < 6").select((F.col("trip_id") * 10 + F.col("seq")).alias("event_id"), F.col("trip_id").alias("user_id"), F.expr("timestamp '2024-01-01' + make_interval(0, 0, 0, 0, 0, seq * 2, 0)").alias("ts"), "x", "y")
    fixes.repartition(2, "user_id").write.parquet(f"{tmp_path}/in")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    stream = spark.readStream.schema(fixes.schema).parquet(f"{tmp_path}/in")
    q = st.match_stream(st.assemble(stream, most_fixes=5), v, e, matched.segments, matched.fit.weights, TOY, f"{tmp_path}/out", f"{tmp_path}/check")
    q.awaitTermination(120)
    got = spark.read.parquet(f"{tmp_path}/out")
    assert got.select("trip_id").distinct().count() == 6
    want = matched.paths.where("trip_id < 6").select((F.col("trip_id") * 1000).alias("trip_id"), "pos", "edge_id")
    assert sorted(map(tuple, got.select("trip_id", "pos", "edge_id").collect())) == sorted(map(tuple, want.collect()))


def test_stream_drops_late_and_repeated_events(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    ev.coalesce(1).write.parquet(f"{tmp_path}/in")
    ev.limit(50).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    out = st.run_to_end(st.deduplicated(st.read_events(spark, f"{tmp_path}/in", 2)), "append")
    assert out.count() == ev.count()


LIGHT = [n for n in queries.oracle_sql() if n.startswith(("op_", "src_", "st_", "c_sampling", "m_vertices", "m_edges", "m_degrees", "m_segments", "m_fixes", "m_truth", "m_stitch_scores", "b_nearest_edge"))]


@pytest.mark.parametrize("name", LIGHT)
def test_sql_gives_the_same(spark, name):
    con = duckdb.connect()
    for t in ("nation", "customer", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    own = queries.queries()[name](spark, SF)
    cur = con.execute(queries.oracle_sql()[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == sorted(own.columns)
    tidy = lambda r: tuple(round(float(x), 3) if isinstance(x, float) else x if isinstance(x, (str, type(None))) else int(x) for x in r)
    key = lambda r: str(r)
    assert sorted((tidy(r) for r in own.select(*names).collect()), key=key) == sorted((tidy(r) for r in cur.fetchall()), key=key)

"""Operators on Spark: frames, plans, measures, the method end to end, streams."""

import itertools
import math

import duckdb
import numpy as np
import pandas as pd
import pytest
from tests.conftest import MID, SMALL
from pyspark.sql import functions as F

import verify_local
from driftfields import schema
from driftfields.operators import frames as Fr
from driftfields.operators import ihmm, knots, metrics, model, outliers, simulate, stats, transitions
from driftfields.operators.gp import GpSearch
from driftfields.plans import core, relational, streams


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in verify_local.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    return con


ALL = {**core.QUERIES, **relational.QUERIES, **streams.QUERIES}
SQL = {**core.SQL, **relational.SQL, **streams.SQL}


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_its_sql(spark, db, name):
    df = ALL[name](spark, SMALL)
    cur = db.execute(SQL[name])
    cols = [d[0] for d in cur.description]
    assert sorted(cols) == sorted(df.columns)
    assert verify_local.canon([tuple(r) for r in df.collect()], df.columns) == verify_local.canon(cur.fetchall(), cols)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_is_pruned_and_pushed(spark):
    p = plan(relational.scan_pruned(spark, SMALL))
    assert "PushedFilters: [IsNotNull" in p and "GreaterThan(value,120.0)" in p and "props" not in p


def test_packing_moves_points_once(spark):
    obs = simulate.simulate(spark, 6, 5, simulate.Planted(1))[0]
    p = plan(Fr.pack(obs, 3).groupBy("block_id").applyInPandas(lambda d: d[["block_id"]], "block_id long"))
    assert p.count("Exchange") == 1


def test_frames_leave_out_bad_rows_and_index_is_gapless(spark):
    rows = [(1, "2024-01-01 00:10:00", 0.0, 1.0), (2, "2024-01-01 05:00:00", 1.0, None), (3, "2024-01-01 07:00:00", 2.0, float("nan")), (4, "2024-01-01 09:00:00", 4.0, 2.0), (5, None, 1.0, 1.0)]
    df = spark.createDataFrame(rows, "id long, t string, x double, y double").withColumn("t", F.col("t").cast("timestamp_ntz"))
    got = Fr.build_frames(df, Fr.FrameSpec("t", simulate.HOUR, ("x",), ("y",), "id")).orderBy("obs_id").collect()
    assert [(r.frame_id, r.obs_id, r.x, r.y) for r in got] == [(1, 1, [0.0], [1.0]), (2, 4, [1.0], [2.0])]
    good, bad = schema.quarantine(df, "t", "y")
    assert (good.count(), bad.count()) == (2, 3)
    with pytest.raises(ValueError):
        schema.check(df, schema.OBSERVATIONS)


def test_stats_modes_agree_and_split(spark):
    obs = simulate.simulate(spark, 4, 9, simulate.Planted(1), ragged=True)[0]
    z = np.linspace(0, 1, 4)[:, None]
    a, b = (sorted(stats.frame_stats(obs, z, 0.3, m).collect()) for m in ("gram", "packed"))
    for p, q in zip(a, b):
        assert p.n == q.n and np.allclose(p.gram, q.gram) and np.allclose(p.proj, q.proj) and p.yy == pytest.approx(q.yy)


@pytest.fixture(scope="module")
def labels(spark):
    rng = np.random.default_rng(0)
    a = rng.integers(0, 3, 14)
    b = np.where(rng.random(14) < 0.7, a, rng.integers(0, 3, 14))
    return a, b


def frame(spark, a, b):
    return spark.createDataFrame(pd.DataFrame({"a": list(map(int, a)), "b": list(map(int, b))}))


def test_measures_against_definitions(spark, labels):
    a, b = labels
    got = metrics.all_measures(frame(spark, a, b), "a", "b")
    pairs = list(itertools.combinations(range(len(a)), 2))
    assert got["rand"] == pytest.approx(np.mean([(a[i] == a[j]) == (b[i] == b[j]) for i, j in pairs]))

    def mi(a, b):
        n = len(a)
        return sum((a == x).__and__(b == y).sum() / n * math.log(n * ((a == x) & (b == y)).sum() / ((a == x).sum() * (b == y).sum())) for x in set(a) for y in set(b) if ((a == x) & (b == y)).any())

    h = lambda v: -sum((v == x).mean() * math.log((v == x).mean()) for x in set(v))
    rng = np.random.default_rng(1)
    emi = np.mean([mi(a, rng.permutation(b)) for _ in range(4000)])
    assert got["nmi"] == pytest.approx(mi(a, b) / ((h(a) + h(b)) / 2))
    assert got["v"] == pytest.approx(got["nmi"])
    assert metrics.expected_mi(frame(spark, a, b), "a", "b").first()[0] == pytest.approx(emi, abs=0.01)


@pytest.mark.parametrize("b, want", [([0, 0, 1, 1, 2, 2], 1.0), ([2, 2, 0, 0, 1, 1], 1.0), ([0] * 6, 0.0)])
def test_measures_on_contingencies(spark, b, want):
    got = metrics.all_measures(frame(spark, [0, 0, 1, 1, 2, 2], b), "a", "b")
    assert got["ari"] == pytest.approx(want) and got["ami"] == pytest.approx(want, abs=1e-9) and got["homogeneity"] == pytest.approx(want)


def test_transition_powers_add(spark):
    p = transitions.transition_matrix(core.table(spark, SMALL, "events"), "user_id", "event_id", "event_type")
    m = lambda h: {(r.i, r.j): r.p for r in transitions.transition_power(p, h).collect()}
    two, sparse = m(2), {(r.i, r.j): r.p for r in transitions._squared_power(p.select("i", "j", "p"), 3).collect()}
    three = m(3)
    assert all(sparse[k] == pytest.approx(v) for k, v in three.items() if k in sparse)
    for i in {k[0] for k in two}:
        assert sum(v for k, v in two.items() if k[0] == i) == pytest.approx(1)
    part = transitions.transition_power(p, 2, ["view", "click"], renormalise=True).collect()
    assert len(part) == 4 and sum(r.p for r in part if r.i == "view") == pytest.approx(1)


def test_prior_table_rows_sum_to_one(spark):
    n, m = ihmm.path_counts(core.table(spark, SMALL, "conversations"), "conv_id", "turn", "role")
    for r in ihmm.ihmm_prior(n, m, 3.0, 2.0, 1.0).groupBy("i").agg(F.sum("p").alias("s")).collect():
        assert r.s == pytest.approx(1)


@pytest.fixture(scope="module")
def fitted(spark):
    p = simulate.Planted(4 * simulate.HOUR, 1, 4, 1.0, 8, outliers=0.001)
    obs, truth = simulate.events_planted(spark, MID, p)
    cfg = model.FitConfig(knots.line_knots(60), m0=60, conc=ihmm.Concentrations(3, 2, 1))
    return obs, truth, model.fit(obs.drop("odd"), cfg)


def test_full_method_recovers_fields(spark, fitted):
    obs, truth, m = fitted
    got = metrics.all_measures(m.assignments.join(truth.withColumnRenamed("state", "t"), "frame_id"), "t", "state")
    assert got["rand"] >= 0.95 and abs(m.k - 4) <= 1
    assert m.transitions.sum() == 180 - 1  # all steps, those between blocks too
    assert m.visits.sum() >= m.k and (m.visits >= 1).all()
    ll = model.avg_loglik(m, Fr.pack(obs, 60))
    assert -90 < ll < -60 and model.avg_loglik(m, Fr.pack(obs, 60), per_point=True) == pytest.approx(ll * 180 / 10000, rel=1e-6)


def test_outliers_are_found(spark, fitted):
    obs, _, m = fitted
    r = outliers.outliers(m, obs, quantile=0.99999).join(obs.select("obs_id", "odd"), "obs_id").where("odd or flagged").collect()
    assert sum(x.flagged and x.odd for x in r) >= 0.9 * sum(x.odd for x in r)
    top = outliers.outliers(m, obs, "euclid", top_per_frame=2).where("flagged").groupBy("frame_id").count().collect()
    assert {x["count"] for x in top} == {2}


def test_model_survives_saving(spark, fitted, tmp_path):
    _, _, m = fitted
    m.save(spark, str(tmp_path / "m"))
    back = model.FieldModel.load(spark, str(tmp_path / "m"))
    points = spark.createDataFrame([(0, [0.3]), (1, [0.6])], "state int, x array<double>")
    assert m.predict_field(points).collect() == back.predict_field(points).collect()
    assert back.assignments.count() == 180 and np.array_equal(back.transitions, m.transitions)
    assert {r.dim for r in m.fields_table(spark).select("dim").distinct().collect()} == {0}


@pytest.mark.parametrize("how", ["viterbi", "greedy", "argmax"])
def test_labels_of_new_frames(spark, fitted, how):
    obs, truth, m = fitted
    got = m.label(Fr.pack(obs, 60), how).join(truth.withColumnRenamed("state", "t"), "frame_id")
    assert metrics.rand_index(got, "t", "state").first()[0] >= 0.95


def test_null_workload_has_few_fields(spark):
    obs = simulate.events_frames(spark, SMALL, simulate.DAY)
    assert model.fit(obs, model.FitConfig(knots.line_knots(20), m0=10, l_max=2)).k <= 2


@pytest.mark.parametrize("over", [{"theta_policy": "shared"}, {"theta_policy": "reopt"}, {"keep_moves": True}, {"search": GpSearch(kind="matern52")}, {"emission": "diag"}])
def test_variants_run(spark, over):
    obs, truth = simulate.simulate(spark, 24, 25, simulate.Planted(1, 1, 3, 0.5, 2, "1"), ragged=True)
    m = model.fit(obs, model.FitConfig(knots.line_knots(25), m0=12, n0=1, l_max=2, **over))
    assert metrics.rand_index(m.assignments.join(truth.withColumnRenamed("state", "t"), "frame_id"), "t", "state").first()[0] >= 0.85


def test_merge_on_spark_equals_driver(spark, fitted):
    from driftfields.operators.blocks import merge_distributed, merge_features

    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(c, 0.1, (5, 4)) for c in (0, 4)])
    df = spark.createDataFrame([(k % 5, k // 5, v.tolist()) for k, v in enumerate(x)], "block_id long, local_state int, feature array<double>")
    got = {(r.block_id, r.local_state): r.state for r in merge_distributed(df, 2, 4)[0].collect()}
    want = merge_features(x, 2, 4)[0]
    assert len({(want[k], got[(k % 5, k // 5)]) for k in range(10)}) == 2


def test_online_equals_batch(spark):
    a = streams.online_fit(spark, SMALL).orderBy("frame_id").toPandas()
    b = streams.online_fit_stateful(spark, SMALL).orderBy("frame_id").toPandas()
    pd.testing.assert_frame_equal(a, b)
    from driftfields.streaming.online import OnlineBlock

    pts = streams._points(core.table(spark, SMALL, "events"), streams._users(spark, SMALL)).toPandas().sort_values(["bucket", "obs_id"])
    block = OnlineBlock(streams.spec())
    want = []
    for t, q in pts.groupby("bucket"):
        if t in set(a["frame_id"]):
            want.append(block.step(int(t), np.stack(q["x"]), np.stack(q["y"]))[0])
            block = OnlineBlock.load(streams.spec(), block.dump())
    assert len(a) >= 29 and a["state"].tolist() == want and len(set(want)) <= 5


def test_knots_and_sketches(spark):
    obs = simulate.simulate(spark, 5, 40, simulate.Planted(1, 2, 9))[0]
    k = knots.kmeans_knots(obs, 6, 1)
    assert k.shape == (6, 2) and (np.abs(k) <= 1).all()
    r = relational.sketches(spark, MID).first()
    v = sorted(x.value for x in core.table(spark, MID, "events").select("value").collect())
    assert r.keys == pytest.approx(150, rel=0.1) and r.kll_median == pytest.approx(v[len(v) // 2], rel=0.1)


def test_sampler_moments(spark):
    rows = ihmm.sample_ihmm(spark, 50, 1.0, 5.0, 1.0, 3, 30).toPandas()
    assert len(rows) == 1500 and (rows[rows.t == 1].state == 1).all() and (rows[rows.t == 1].oracle == 1).all()
    few = ihmm.sample_ihmm(spark, 50, 50.0, 0.5, 1.0, 3, 30).toPandas()
    assert few.groupby("replica").state.max().mean() < rows.groupby("replica").state.max().mean()


def test_source_streams_the_same_rows(spark):
    from driftfields.sources.driftsim import register
    from driftfields.streaming.online import run_to_table

    register(spark)
    opts = {"frames": "12", "n": "5"}
    batch = spark.read.format("driftsim").options(**opts).load()
    stream = run_to_table(spark.readStream.format("driftsim").options(**opts).load(), "sim")
    assert sorted(map(tuple, stream.collect()))[: 5 * 10] == sorted(map(tuple, batch.collect()))[: 5 * 10]


def test_entry(spark):
    import __spark_entry__ as e

    rows = e.entry(spark).collect()
    assert len(rows) == 30 and len({r.state for r in rows}) <= 5
    assert set(e.oracle_sql()) <= set(e.queries())


def test_dirichlet_mixture_uses_all_points(spark):
    from driftfields.baselines.dirichlet_mixture import dirichlet_gp_mixture
    from driftfields.operators.forward import make_frame
    from driftfields.operators.gp import fit_frame
    from driftfields.operators.sparse import Basis

    rng = np.random.default_rng(0)
    x, y = rng.random((70, 1)), rng.normal(size=(70, 1))
    obs = spark.createDataFrame([(1, k, x[k].tolist(), y[k].tolist()) for k in range(70)], "frame_id long, obs_id long, x array<double>, y array<double>")
    z, s = knots.line_knots(10), GpSearch()
    g, amp, noise, _ = fit_frame(x, y, s)
    want = make_frame(Basis(z, s.ells, s.kind), 1, x, y, g, amp, noise).fresh
    assert dirichlet_gp_mixture(obs, z, sweeps=1).loglik_per_frame == pytest.approx(want)
    assert abs(dirichlet_gp_mixture(obs, z, sweeps=1, n_cap=30).loglik_per_frame) < 0.6 * abs(want)


def test_fit_finds_more_than_64_states(spark):
    rng = np.random.default_rng(1)
    waves = 4 * rng.normal(size=(80, 4))
    rows = []
    for t in range(640):
        field = (t // 4 * 7) % 80  # four frames of a field, two visits in different blocks
        x = rng.random(12)
        y = np.cos(np.pi * np.outer(x, np.arange(4))) @ waves[field] + 0.1 * rng.normal(size=12)
        rows += [(t, 100 * t + k, [float(x[k])], [float(y[k])]) for k in range(12)]
    obs = spark.createDataFrame(rows, "frame_id long, obs_id long, x array<double>, y array<double>")
    fitted = model.fit(obs, model.FitConfig(knots.line_knots(8), m0=20, conc=ihmm.Concentrations(3, 2, 1), n0=0, polish=False))
    assert fitted.info["components"] > 130 and 72 <= len(fitted.fields) <= 88


def test_blocks_without_a_common_field_stay_apart(spark):
    rng = np.random.default_rng(0)
    x = np.linspace(0, 1, 40)
    shapes = [np.sin(6 * x) * 6, 8 - 12 * x]
    rows = [(t, t * 100 + k, [float(x[k])], [float(shapes[(t - 1) // 6][k] + rng.normal())]) for t in range(1, 13) for k in range(40)]
    obs = spark.createDataFrame(rows, "frame_id long, obs_id long, x array<double>, y array<double>")
    m = model.fit(obs, model.FitConfig(knots.line_knots(15), m0=6, conc=ihmm.Concentrations(3, 2, 1), l_max=2))
    states = {r.frame_id: r.state for r in m.assignments.collect()}
    assert m.k == 2 and len({states[t] for t in range(1, 7)}) == 1 and states[1] != states[12]
    same = spark.createDataFrame([(t, i, a, [float(shapes[0][k % 40] + rng.normal())]) for k, (t, i, a, _) in enumerate(rows)], obs.schema)
    assert model.fit(same, model.FitConfig(knots.line_knots(15), m0=6, conc=ihmm.Concentrations(3, 2, 1), l_max=2)).k == 1


def test_exact_fields_need_a_second_density(spark):
    with pytest.raises(ValueError, match="emission2"):
        model.fit(spark.createDataFrame([], "frame_id long, obs_id long, x array<double>, y array<double>"), model.FitConfig(knots.line_knots(5), emission="exact"))


def test_baseline_hmm_recovers_planted_states(spark):
    from driftfields.baselines.gaussian_hmm import gaussian_hmm

    obs, truth = simulate.events_planted(spark, MID, simulate.Planted(4 * simulate.HOUR, 1, 4, 1.0, 8))
    short, long = gaussian_hmm(obs, 4, iters=1, restarts=1), gaussian_hmm(obs, 4, restarts=1)
    assert long.loglik > short.loglik
    got = metrics.all_measures(spark.createDataFrame(gaussian_hmm(obs, 4).labels).join(truth.withColumnRenamed("state", "t"), "frame_id"), "t", "state")
    assert got["rand"] >= 0.9


@pytest.mark.parametrize("a, b", [([], []), ([1], [2]), ([1, 1, 1], [2, 2, 2]), ([1, 1, 1], [1, 2, 3]), ([1, 2, 3], [4, 5, 6]), ([1, 2, None, None], [1, 1, 2, 3])])
def test_all_measures_are_those_of_the_single_ones(spark, a, b):
    df = spark.createDataFrame(list(zip(a, b)), "a int, b int")
    if None in a:
        df = df.fillna(-1)
    got = metrics.all_measures(df, "a", "b")
    for f in (metrics.rand_index, metrics.adjusted_rand, metrics.normalized_mi, metrics.adjusted_mi, metrics.v_measure):
        for name, want in f(df, "a", "b").first().asDict().items():
            assert got[name] == want or abs(got[name] - want) < 1e-12, name

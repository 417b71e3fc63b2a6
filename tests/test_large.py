"""Frames of many points: sums instead of matrices of squared size."""

import tracemalloc

import numpy as np
import pytest

from driftfields.operators import knots, sparse
from tests.conftest import SMALL


def peak_mb(f):
    tracemalloc.start()
    try:
        out = f()
        return out, tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def points(n, seed=0):
    rng = np.random.default_rng(seed)
    x = rng.random((n, 1))
    return x, 3 * np.sin(6 * x) + rng.normal(size=(n, 1))


def test_low_rank_density_of_a_long_frame_needs_only_sums():
    basis = sparse.Basis(np.linspace(0, 1, 60)[:, None], (0.1, 0.3))
    fields = [sparse.Field(basis, g, np.array([4.0]), np.array([1.0])) for g in (0, 1)]
    first, second = (sparse.Frame(t, *points(20_000, t)) for t in (0, 1))

    def run():
        for f in fields:
            f.add(first)
        return sparse.emissions(second, fields, "lowrank")

    got, mb = peak_mb(run)
    assert mb < 50
    for f, ll in zip(fields, got):
        whole = sparse.Field(basis, f.g, f.amp, f.noise)
        whole.add(sparse.Frame(2, np.concatenate((first.x, second.x)), np.concatenate((first.y, second.y))))
        assert ll == pytest.approx(whole.evidence() - f.evidence(), abs=1e-4)


def test_kernel_factor_equals_dense_algebra(monkeypatch):
    from driftfields.operators import gp

    x, y = points(700)
    s = gp.GpSearch()
    want = gp.fit_frame(x, y, s), gp.log_marginal(x, y, 0.18, np.array([3.0]), np.array([0.5]))
    monkeypatch.setattr(gp, "DENSE", 100)
    got = gp.fit_frame(x, y, s), gp.log_marginal(x, y, 0.18, np.array([3.0]), np.array([0.5]))
    assert got[0][0] == want[0][0] and np.allclose(got[0][1], want[0][1], rtol=1e-6) and np.allclose(got[0][2], want[0][2], rtol=1e-6)
    assert got[0][3] == pytest.approx(want[0][3], abs=1e-4) and got[1] == pytest.approx(want[1], abs=1e-4)


def test_exact_fit_of_a_long_frame_fits_in_memory():
    from driftfields.operators.gp import GpSearch, fit_frame

    (_, _, noise, _), mb = peak_mb(lambda: fit_frame(*points(6000), GpSearch()))
    assert mb < 50 and noise[0] == pytest.approx(1, abs=0.1)


def test_exact_field_by_features_equals_dense(monkeypatch):
    basis = lambda: sparse.Basis(np.linspace(0, 1, 10)[:, None], (0.3, 0.2))

    def run():
        f = sparse.ExactField(basis(), 1, np.array([2.0]), np.array([0.5]))
        frames = [sparse.Frame(t, *points(200, t)) for t in range(3)]
        out = [f.density(frames[0])]
        f.add(frames[0])
        f.add(frames[1])
        out.append(f.density(frames[2]))
        f.add(frames[0], -1)
        return [*out, f.density(frames[2])], f

    want, _ = run()
    monkeypatch.setattr(sparse, "DENSE", 100)
    got, f = run()
    from driftfields.operators.gp import posterior

    mean, cov = posterior(f.x[0], f.y[0][:, 0], f.basis.z, 0.2, 2.0, 0.5)
    assert np.allclose(got, want, atol=1e-5)
    assert np.allclose(f.at_knots()[0][:, 0], mean, atol=1e-6) and np.allclose(f.at_knots()[1][:, 0], np.diag(cov), atol=1e-6)


def test_stream_buffers_are_arrays_and_keep_every_point():
    import pickle

    import pandas as pd

    from driftfields.streaming import online

    x, y = points(3000)
    t = np.arange(3000) % 3
    pdf = pd.DataFrame({"bucket": t, "obs_id": np.arange(3000)[::-1], "x": list(x), "y": list(y)})
    buffer: dict = {}
    for a in range(0, 3000, 500):
        online._buffer(buffer, pdf[a : a + 500])
    assert len(pickle.dumps({k: [online._joined(v)] for k, v in buffer.items()})) < 30 * 3000  # 24 bytes a point
    seen = []

    class Block:
        class spec:
            width = 1

        def step(self, frame_id, x, y):
            seen.append((frame_id, x, y))
            return 0, 1, False, 0.0

    rows = online._close(Block(), buffer, 2, "z")
    assert [r[1] for r in rows] == [0, 1] and [r[-1] for r in rows] == [1000, 1000] and list(buffer) == [2]
    assert np.array_equal(seen[1][1], x[t == 1][::-1]) and np.array_equal(seen[1][2], y[t == 1][::-1])


def test_an_online_step_of_a_long_frame_fits_in_memory():
    from driftfields.operators.ihmm import Concentrations
    from driftfields.streaming.online import OnlineBlock, OnlineSpec

    block = OnlineBlock(OnlineSpec(np.linspace(0, 1, 30)[:, None], (1.0,), Concentrations(3, 2, 1), 1))
    out, mb = peak_mb(lambda: [block.step(t, *points(6000, t))[0] for t in range(3)])
    assert mb < 50 and out == [0, 0, 0]


def test_posterior_of_many_small_frames_is_solved_in_batches(spark):
    from driftfields.operators import gp

    rng = np.random.default_rng(0)
    rows = [(t, 10 * t + k, [float(rng.random())], [float(rng.normal())]) for t in range(40) for k in range(t % 4)]
    obs = spark.createDataFrame(rows, "frame_id long, obs_id long, x array<double>, y array<double>")
    goals = [(t, k, [0.3 * (k + 1)]) for t in range(40) for k in range(1 + t % 3)]
    out = gp.gp_posterior(obs, spark.createDataFrame(goals, "frame_id long, target_id long, x array<double>"), 0.3, 8.0, 1.0, 0.5)
    assert "FlatMapCoGroups" not in out._jdf.queryExecution().executedPlan().toString()  # no call of Python for each frame
    got = {(r.frame_id, r.target_id): (r.mean, r.var) for r in out.collect()}
    assert len(got) == len(goals)
    for t, k, z in goals:
        mine = [r for r in rows if r[0] == t]
        want = (0.5, 8.0)
        if mine:
            m, c = gp.posterior(np.array([r[2] for r in mine]), np.array([r[3][0] for r in mine]), np.array([z]), 0.3, 8.0, 1.0, 0.5)
            want = (m[0], c[0, 0])
        assert got[t, k] == pytest.approx(want)


def reads(df, name):
    return any(f.endswith(f"/{name}.parquet") for f in df.inputFiles())


def test_grid_knots_span_the_table(spark):
    from driftfields.plans import core

    assert reads(core.grid_knots_2d(spark, SMALL), "lineitem")
    df = spark.createDataFrame([(3, 7), (12, 9)], "a int, b int")
    got = {r.knot_id: (r.z1, r.z2) for r in knots.grid_over(df, "a", "b", 4).collect()}
    assert len(got) == 16 and got[0] == (3, 7) and got[15] == (12, 9) and got[4] == (6, 7)


def test_line_knots_span_the_table(spark):
    from driftfields.plans import core

    assert reads(core.line_knots(spark, SMALL), "events")
    df = spark.createDataFrame([(3,), (12,), (5,)], "a int")
    assert [r.z for r in knots.line_over(df, "a", 4).orderBy("knot_id").collect()] == [3, 6, 9, 12]


def hours(spark):
    from driftfields.plans import core

    rows = core.table(spark, SMALL, "events").selectExpr("event_type", "date_trunc('hour', ts) AS h").distinct().collect()
    return {e: sum(r.event_type == e for r in rows) for e in {r.event_type for r in rows}}


def test_prior_paths_follow_the_events(spark):
    import zlib

    from driftfields.operators import ihmm
    from driftfields.plans import core

    got = core.ihmm_sample(spark, SMALL).toPandas()
    want = {zlib.crc32(e.encode()): n for e, n in hours(spark).items()}
    assert got.groupby("replica").size().to_dict() == want
    for q, n in want.items():
        s, o = ihmm.draw_path(n, ihmm.Concentrations(3.0, 2.0, 1.0), np.random.default_rng([7, q]))
        mine = got[got.replica == q].sort_values("t")
        assert mine.state.tolist() == (s + 1).tolist() and mine.oracle.tolist() == o.tolist()


def test_decay_starts_from_the_events(spark):
    from driftfields.plans import relational

    got = relational.recursive_decay(spark, SMALL).collect()
    users = {r.event_type: r.n for r in relational.ev(spark, SMALL, "event_type", "user_id").distinct().groupBy("event_type").count().withColumnRenamed("count", "n").collect()}
    assert len(got) == 12 * len(users) and all(r.p == pytest.approx(users[r.event_type] * 0.9 ** (r.h - 1), abs=1e-5) for r in got)


def test_simulated_frames_are_as_long_as_the_hours(spark):
    from driftfields.plans import core, relational

    got = relational.simulator_source(spark, SMALL).groupBy("frame_id").count().orderBy("frame_id").collect()
    want = core.frames_hourly(spark, SMALL).orderBy("bucket").collect()
    assert [r["count"] for r in got] == [r.n for r in want]


def test_walks_follow_the_events(spark):
    import zlib

    from driftfields.operators import ihmm
    from driftfields.plans import relational

    got = relational.udtf_walk_prior(spark, SMALL).toPandas()
    want = hours(spark)
    assert got.groupby("event_type").size().to_dict() == want
    for e, n in want.items():
        s, _ = ihmm.draw_path(n, ihmm.Concentrations(3.0, 2.0, 1.0), np.random.default_rng(zlib.crc32(e.encode())))
        assert got[got.event_type == e].sort_values("t").state.tolist() == (s + 1).tolist()

"""The search over a frame's kernel counts all its points, in every query that fits frames."""

import numpy as np
import pytest

from driftfields.operators import gp
from tests.conftest import MID

#: Queries by finding of round 03.
QUERIES = ["label_new_frames", "polish", "fit_one_block", "fit_full_d2", "fit_exact_fields", "fit_no_refine", "fit_null_workload", "merge_blocks", "outliers_planted", "predict_fields", "stream_label", "tune_n0"]


@pytest.mark.parametrize("dim, kind", [(1, "rbf"), (2, "rbf"), (1, "matern52")])
def test_features_and_whole_matrix_give_one_fit(monkeypatch, dim, kind):
    rng = np.random.default_rng(0)
    x = rng.random((600, dim))
    y = 3 * np.sin(6 * x[:, :1]) + rng.normal(size=(600, 2))
    s = gp.GpSearch(kind=kind)
    got = gp.fit_frame(x, y, s)
    monkeypatch.setattr(gp, "FEW", 1000)
    want = gp.fit_frame(x, y, s)
    assert got[0] == want[0] and got[3] == pytest.approx(want[3], abs=1e-6)
    assert np.allclose(got[1], want[1], rtol=1e-8) and np.allclose(got[2], want[2], rtol=1e-8)


def test_factor_stops_at_the_most_pivots_and_keeps_its_products():
    x = np.random.default_rng(0).random((500, 1))
    k, whole = gp.KernelFactor(0.1), gp.KernelFactor(0.1)
    assert not k.cover(x, 5) and k.rank == 5 and whole.cover(x)
    assert k.cover(x) and k.rank == whole.rank
    for f in (k, whole):
        assert np.allclose(f.features(x).T @ f.features(x), gp.unit_kernel(x, x, 0.1), atol=1e-7)


def test_products_of_the_axes_are_the_kernel():
    rng = np.random.default_rng(0)
    x = 2 * rng.random((3000, 2)) - 1
    y = 3 * np.sin(3 * x) + rng.normal(size=(3000, 2))
    k = gp.AxesFactor(0.3)
    assert k.cover(x) and k.rank < 700 and not gp.AxesFactor(0.3).cover(x, 100)
    assert np.abs(k.features(x).T @ k.features(x) - gp.unit_kernel(x, x, 0.3)).max() < 1e-11
    s = gp.GpSearch(ells=(0.3, 0.5))
    g, amp, noise, ll = gp.fit_frame(x, y, s)
    assert g in (0, 1) and ll == pytest.approx(gp.log_marginal(x, y, s.ells[g], amp, noise), abs=1e-5)


def test_each_point_of_a_long_frame_counts(spark):
    """An even choice of 400 of these points sees zeros only."""
    n = 700
    x = np.linspace(0, 1, n)
    y = np.where(np.isin(np.arange(n), np.linspace(0, n - 1, 400).astype(int)), 0.0, np.where(np.arange(n) % 2, 5.0, -5.0))
    packed = spark.createDataFrame([(0, 1, n, x.tolist(), y.tolist())], "block_id long, frame_id long, n long, x array<double>, y array<double>")
    r = gp.fit_frame_gps(packed, (1, 1)).first()
    g, amp, noise, ll = gp.fit_frame(x[:, None], y[:, None], gp.GpSearch())
    assert r.ell_id == g and r.noise[0] == pytest.approx(noise[0]) and r.noise[0] > 1 and r.loglik == pytest.approx(ll)


@pytest.fixture(scope="module")
def crowded(spark, tmp_path_factory):
    """The events of sf0.01 in a twelfth of their time: some 660 points in four hours."""
    from pyspark.sql import functions as F

    path = str(tmp_path_factory.mktemp("crowded"))
    e = spark.read.parquet(f"{MID}/events.parquet")
    low = e.agg(F.min("ts")).first()[0]
    e.withColumn("ts", F.lit(low) + (F.col("ts") - F.lit(low)) / 12).write.parquet(f"{path}/events.parquet")
    return path


class Seen(Exception):
    pass


@pytest.mark.parametrize("name", QUERIES)
def test_search_of_a_query_uses_all_points(spark, crowded, monkeypatch, name):
    from driftfields.operators import model
    from driftfields.plans import core, streams

    seen = []

    def spy(packed, dims, search=None):
        some = packed.where("frame_id <= 2").persist()
        seen.append((some.collect(), dims, search, gp.fit_frame_gps(some, dims, search).collect()))
        raise Seen

    monkeypatch.setattr(model, "fit_frame_gps", spy)
    with pytest.raises(Seen):
        (core.QUERIES | streams.QUERIES)[name](spark, crowded)
    frames, (dx, dy), search, fits = seen[0]
    by = {f.frame_id: f for f in fits}
    assert frames and all(q.n > 500 for q in frames)
    for q in frames:
        g, amp, noise, ll = gp.fit_frame(gp.unpack(q.x, dx), gp.unpack(q.y, dy), search)
        f = by[q.frame_id]
        assert (f.n, f.ell_id) == (q.n, g) and f.loglik == pytest.approx(ll)
        assert f.amp == pytest.approx(amp.tolist()) and f.noise == pytest.approx(noise.tolist())

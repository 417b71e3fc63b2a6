"""Gaussian-emission hidden Markov model with a fixed number of states (B1).

binned: a mean per state and spatial bin; pooled: one mean per state. A frame
enters as its bins' sums, so points are read once; expectation runs per
sequence in one task, by log-space forward and backward passes.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftfields.operators import decode

FLOOR = 1e-3


@dataclass
class HmmResult:
    labels: pd.DataFrame
    k: int
    loglik: float
    loglik_per_frame: float
    seconds: float
    means: np.ndarray
    var: np.ndarray


def bin_sums(obs: DataFrame, bins: int, domain: tuple[float, float]) -> DataFrame:
    """frame_id, bin, output sums: one row for each frame and occupied bin."""
    lo, hi = domain
    cell = lambda c: F.least(F.greatest(F.floor((c - lo) / (hi - lo) * bins), F.lit(0)), F.lit(bins - 1))
    one = obs.select("frame_id", F.aggregate("x", F.lit(0).cast("long"), lambda a, c: a * bins + cell(c)).alias("bin"), F.posexplode("y").alias("dim", "v"))
    return one.groupBy("frame_id", "bin", "dim").agg(F.count("*").alias("n"), F.sum("v").alias("s"), F.sum(F.col("v") * F.col("v")).alias("q"))


def densities(n: np.ndarray, s: np.ndarray, q: np.ndarray, mean: np.ndarray, var: np.ndarray) -> np.ndarray:
    """T x K log densities of frames given by their cells' counts, sums and squares."""
    return np.stack([-0.5 * ((q - 2 * m * s + n * m**2) / v + n * np.log(2 * np.pi * v)).sum(1) for m, v in zip(mean, var)], 1)


def m_step(gamma: np.ndarray, n: np.ndarray, s: np.ndarray, q: np.ndarray, mean: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Means by state and cell, one variance a state, from responsibilities (T x K)."""
    w = gamma.T @ n
    mean = np.where(w > 1e-9, gamma.T @ s / np.maximum(w, 1e-9), mean)
    spread = (gamma.T @ q - 2 * mean * (gamma.T @ s) + mean**2 * w).sum(1, keepdims=True) / np.maximum(w.sum(1, keepdims=True), 1e-9)
    return mean, np.broadcast_to(np.maximum(spread, FLOOR), mean.shape)


def _em(n: np.ndarray, s: np.ndarray, q: np.ndarray, k: int, iters: int, seed: int) -> tuple:
    """n, s, q: T x C (cells = bins x outputs) counts, sums and squares."""
    t_max, cells = n.shape
    rng = np.random.default_rng(seed)
    overall = np.divide(s.sum(0), np.maximum(n.sum(0), 1))
    x = np.where(n > 0, s / np.maximum(n, 1), overall[None])
    centers = [x[int(rng.integers(t_max))]]
    for _ in range(k - 1):
        d = np.min([((x - c) ** 2).sum(1) for c in centers], axis=0)
        centers.append(x[int(rng.choice(t_max, p=d / d.sum()))] if d.sum() > 0 else x[int(rng.integers(t_max))])
    mean = np.array(centers, float)
    var = np.full(mean.shape, max(float((q.sum() - (s**2 / np.maximum(n, 1)).sum()) / max(n.sum(), 1)), FLOOR))
    trans = np.log(np.full((k, k), 0.1 / k) + 0.9 * np.eye(k))
    start = np.full(k, -np.log(k))
    total = -np.inf
    for _ in range(iters):
        ll = densities(n, s, q, mean, var)
        gamma, pairs, new = decode.forward_backward(ll, trans, start)
        mean, var = m_step(gamma, n, s, q, mean)
        trans = np.log((pairs + 1e-2) / (pairs + 1e-2).sum(1, keepdims=True))
        start = np.log(gamma[0] + 1e-12)
        if abs(new - total) < 1e-6 * abs(new):
            break
        total = new
    ll = densities(n, s, q, mean, var)
    path = decode.viterbi_np(ll, trans, start)
    return path, ll, mean, var, new


def cell_arrays(pdf: pd.DataFrame) -> tuple:
    """bin_sums() as (frames, cells, T x C counts, sums and squares)."""
    frames = np.sort(pdf["frame_id"].unique())
    ids, col = np.unique(pdf["bin"].to_numpy() * (int(pdf["dim"].max()) + 1) + pdf["dim"].to_numpy(), return_inverse=True)
    row = np.searchsorted(frames, pdf["frame_id"].to_numpy())
    n, s, q = (np.zeros((len(frames), len(ids))) for _ in range(3))
    n[row, col], s[row, col], q[row, col] = pdf["n"], pdf["s"], pdf["q"]
    return frames, ids, n, s, q


def gaussian_hmm(obs: DataFrame, k: int, variant: str = "binned", iters: int = 50, seed: int = 0, bins: int = 8, domain: tuple[float, float] = (0.0, 1.0), restarts: int = 3) -> HmmResult:
    """All k states are kept (their number is the cap). One sequence; a zone or replica is a call of its own."""
    t0 = time.time()
    sums = bin_sums(obs, bins if variant == "binned" else 1, domain)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        frames, _, n, s, q = cell_arrays(pdf)
        best = None
        for r in range(restarts):
            got = _em(n, s, q, k, iters, seed + r)
            if best is None or got[4] > best[4]:
                best = got
        path, ll, mean, var, total = best
        return pd.DataFrame({"frame_id": frames, "state": path.astype("int32"), "loglik": ll[np.arange(len(path)), path], "total": total, "means": [mean.ravel().tolist()] + [None] * (len(path) - 1), "var": [np.asarray(var).ravel().tolist()] + [None] * (len(path) - 1)})

    rows = sums.groupBy(F.lit(0).alias("seq")).applyInPandas(run, "frame_id long, state int, loglik double, total double, means array<double>, var array<double>").toPandas()
    first = rows[rows["means"].notna()].iloc[0]
    return HmmResult(rows[["frame_id", "state", "loglik"]], k, float(rows["total"].iloc[0]), float(rows["loglik"].mean()), time.time() - t0, np.array(first["means"]).reshape(k, -1), np.array(first["var"]).reshape(k, -1))

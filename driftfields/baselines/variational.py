"""Finite hidden Markov model with Gaussian-process emissions by stochastic variational inference (B2).

A field is a Bayesian linear model on random Fourier features; rows of the
transition matrix have Dirichlet posteriors. A step takes a few subchains,
finds their state posteriors by forward and backward passes with expected log
transitions, and moves the global natural parameters towards the scaled sums
of the minibatch at a decreasing rate.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from driftfields.functions.special import digamma
from driftfields.operators import decode
from driftfields.operators.frames import pack
from driftfields.operators.gp import unpack


@dataclass
class VariationalResult:
    labels: pd.DataFrame
    k: int
    loglik_per_frame: float
    seconds: float


def random_features(d: int, count: int, ell: float, seed: int, kernel: str = "rbf") -> tuple[np.ndarray, np.ndarray]:
    """Frequencies and phases: RBF spectrum, or a mixture of two shifted ones (spectral)."""
    rng = np.random.default_rng(seed)
    w = rng.standard_normal((count, d)) / ell
    if kernel == "spectral":
        w += rng.choice([-1, 1], (count, 1)) * rng.choice([0.0, 2 * np.pi], (count, 1))
    return w, rng.uniform(0, 2 * np.pi, count)


def variational_gp_hmm(obs: DataFrame, k: int = 8, features: int = 40, minibatch: int = 8, chain: int = 30, steps: int = 120, rho: float = 0.6, tau: float = 4.0, ell: float = 0.15, seed: int = 0, kernel: str = "rbf", restarts: int = 1) -> VariationalResult:
    """Sequential steps on one replica: one task over its packed frames."""
    t0 = time.time()

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("frame_id")
        dx = len(pdf["x"].iloc[0]) // int(pdf["n"].iloc[0])
        dy = len(pdf["y"].iloc[0]) // int(pdf["n"].iloc[0])
        w, b = random_features(dx, features, ell, seed, kernel)
        phi = [np.sqrt(2 / features) * np.cos(unpack(x, dx) @ w.T + b) for x in pdf["x"]]
        y = [unpack(v, dy) for v in pdf["y"]]
        t_max = len(y)
        grams = np.stack([p.T @ p for p in phi])
        projs = np.stack([p.T @ v for p, v in zip(phi, y)])
        sq, n = np.stack([(v**2).sum(0) for v in y]), np.array([len(v) for v in y])
        best = None
        for r in range(restarts):
            got = _svi(grams, projs, sq, n, k, minibatch, min(chain, t_max), steps, rho, tau, seed + r)
            if best is None or got[2] > best[2]:
                best = got
        path, ll, _ = best
        return pd.DataFrame({"frame_id": pdf["frame_id"], "state": path.astype("int32"), "loglik": ll[np.arange(t_max), path]})

    rows = pack(obs, None).groupBy("block_id").applyInPandas(run, "frame_id long, state int, loglik double").toPandas()
    return VariationalResult(rows, int(rows["state"].nunique()), float(rows["loglik"].mean()), time.time() - t0)


def _svi(grams, projs, sq, n, k, minibatch, chain, steps, rho, tau, seed):
    rng = np.random.default_rng(seed)
    t_max, f, p = projs.shape
    amp = max(float(sq.sum() / n.sum() / 1), 1e-3)
    noise = np.full(p, amp / 2)
    # natural parameters: precision and precision x mean of the weights, per state
    seeds = rng.choice(t_max, k, replace=t_max < k)
    prec = np.stack([np.eye(f) / amp + grams[t] / noise[0] for t in seeds])
    lin = np.stack([projs[t] / noise[None] for t in seeds])
    trans = np.ones((k, k)) + 5 * np.eye(k)

    def emission(rows: np.ndarray) -> np.ndarray:
        cov = np.linalg.inv(prec)
        mean = cov @ lin  # k, f, p
        e = np.empty((len(rows), k))
        for j in range(k):
            fit = sq[rows] - 2 * np.einsum("fp,tfp->tp", mean[j], projs[rows]) + np.einsum("fp,tfg,gp->tp", mean[j], grams[rows], mean[j])
            fit += np.einsum("fg,tgf->t", cov[j], grams[rows])[:, None]
            e[:, j] = -0.5 * (fit / noise[None] + n[rows][:, None] * np.log(2 * np.pi * noise)[None]).sum(1)
        return e

    def log_trans() -> np.ndarray:
        return (digamma(trans.ravel()) - np.repeat(digamma(trans.sum(1)), k)).reshape(k, k)

    start = np.full(k, -np.log(k))
    for s in range(1, steps + 1):
        rate = (s + tau) ** -rho
        g, pairs = np.zeros((k, f, f)), np.zeros((k, k))
        h, resid, weight, used = np.zeros((k, f, p)), np.zeros(p), 0.0, 0
        lt = log_trans()
        for _ in range(minibatch):
            a = int(rng.integers(max(t_max - chain, 0) + 1))
            rows = np.arange(a, a + chain)
            gamma, pr, _ = decode.forward_backward(emission(rows), lt, start)
            g += np.einsum("tk,tfg->kfg", gamma, grams[rows])
            h += np.einsum("tk,tfp->kfp", gamma, projs[rows])
            pairs += pr
            used += len(rows)
            mean = np.linalg.solve(prec, lin)
            for j in range(k):
                resid += (gamma[:, j][:, None] * (sq[rows] - 2 * np.einsum("fp,tfp->tp", mean[j], projs[rows]) + np.einsum("fp,tfg,gp->tp", mean[j], grams[rows], mean[j]))).sum(0)
            weight += n[rows].sum()
        scale = t_max / used
        prec = (1 - rate) * prec + rate * (np.eye(f)[None] / amp + scale * g / noise.mean())
        lin = (1 - rate) * lin + rate * scale * h / noise[None, None]
        trans = (1 - rate) * trans + rate * (1 + scale * pairs)
        noise = np.maximum((1 - rate) * noise + rate * resid / weight, 1e-3)
    e = emission(np.arange(t_max))
    path = decode.viterbi_np(e, log_trans(), start)
    return path, e, float(e[np.arange(t_max), path].sum())

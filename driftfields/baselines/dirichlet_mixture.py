"""Dirichlet-process mixture of Gaussian-process fields without time dynamics, by Gibbs sweeps."""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from driftfields.operators.forward import make_frame
from driftfields.operators.frames import pack
from driftfields.operators.gp import GpSearch, fit_frame, unpack
from driftfields.operators.sparse import Basis, Field, emissions


@dataclass
class MixtureResult:
    labels: pd.DataFrame
    k: int
    loglik_per_frame: float
    seconds: float


def dirichlet_gp_mixture(obs: DataFrame, knots: np.ndarray, concentration: float = 1.0, sweeps: int = 3, n_cap: int | None = None, seed: int = 0, search: GpSearch | None = None, emission: str = "lowrank") -> MixtureResult:
    """Sequential by nature: a chain is one task over all frames of a replica; frames are fitted apart before.

    All points count; n_cap keeps as many evenly spread ones of each frame (30 in the published comparison).
    """
    t0, s = time.time(), search or GpSearch()
    packed = pack(obs, None)

    def fits(batches):
        for pdf in batches:
            rows = []
            for b, t, n, x, y in zip(pdf["block_id"], pdf["frame_id"], pdf["n"], pdf["x"], pdf["y"]):
                x, y = unpack(x, len(x) // int(n)), unpack(y, len(y) // int(n))
                if n_cap is not None and len(x) > n_cap:
                    pick = np.linspace(0, len(x) - 1, n_cap).astype(int)
                    x, y = x[pick], y[pick]
                g, amp, noise, _ = fit_frame(x, y, s)
                rows.append((b, t, len(x), x.ravel().tolist(), y.ravel().tolist(), g, amp.tolist(), noise.tolist()))
            yield pd.DataFrame(rows, columns=["block_id", "frame_id", "n", "x", "y", "ell_id", "amp", "noise"])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("frame_id")
        rng = np.random.default_rng(seed)
        data = []
        for t, n, x, y, g, amp, noise in zip(pdf["frame_id"], pdf["n"], pdf["x"], pdf["y"], pdf["ell_id"], pdf["amp"], pdf["noise"]):
            data.append((int(t), unpack(x, len(x) // int(n)), unpack(y, len(y) // int(n)), int(g), np.asarray(amp), np.asarray(noise)))
        noise = np.mean([d[5] for d in data], 0)
        basis = Basis(knots, s.ells, s.kind)
        frames = [make_frame(basis, t, x, y, g, amp, noise) for t, x, y, g, amp, _ in data]
        n = len(frames)
        z = np.full(n, -1)
        fields: dict[int, Field] = {}
        sizes: dict[int, int] = {}
        nxt = 0
        ll = np.zeros(n)
        for _ in range(sweeps):
            for t in rng.permutation(n):
                f = frames[t]
                if z[t] >= 0:
                    sizes[z[t]] -= 1
                    fields[z[t]].add(f, -1)
                    if not sizes[z[t]]:
                        del fields[z[t]], sizes[z[t]]
                ks = list(fields)
                em = emissions(f, [fields[k] for k in ks], emission) if ks else np.empty(0)
                p = np.append(np.log([sizes[k] for k in ks]) + em if ks else em, np.log(concentration) + f.fresh)
                p = np.exp(p - p.max())
                c = int(rng.choice(len(p), p=p / p.sum()))
                ll[t] = em[c] if c < len(ks) else f.fresh
                if c == len(ks):
                    k, nxt = nxt, nxt + 1
                    fields[k], sizes[k] = Field(basis, f.ell_id, f.amp, noise), 0
                else:
                    k = ks[c]
                z[t] = k
                sizes[k] += 1
                fields[k].add(f)
        return pd.DataFrame({"frame_id": pdf["frame_id"], "state": np.unique(z, return_inverse=True)[1].astype("int32"), "loglik": ll})

    parts = max(8, packed.sparkSession.sparkContext.defaultParallelism)
    fitted = packed.repartition(parts, "frame_id").mapInPandas(fits, "block_id long, frame_id long, n long, x array<double>, y array<double>, ell_id int, amp array<double>, noise array<double>")
    rows = fitted.groupBy("block_id").applyInPandas(run, "frame_id long, state int, loglik double").toPandas()
    return MixtureResult(rows, int(rows["state"].nunique()), float(rows["loglik"].mean()), time.time() - t0)

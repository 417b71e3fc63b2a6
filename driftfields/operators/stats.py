"""Kernel columns and additive statistics with DataFrame functions (M2, M8), and their way into fields."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from driftfields.operators.gp import unpack
from driftfields.operators.sparse import Basis, Field, Frame

#: Above so many knots products of columns give way to matrix products in Arrow batches.
NATIVE_KNOTS = 8


def sqdist(x: Column, z: Column) -> Column:
    return F.aggregate(F.zip_with(x, z, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)


def rbf(x: Column, z: Column, ell: float, amp: float = 1.0) -> Column:
    """Kernel value of two arrays."""
    return F.lit(amp) * F.exp(-sqdist(x, z) / F.lit(2 * ell * ell))


def kernel_table(df: DataFrame, knots: DataFrame, ell: float, amp: float = 1.0) -> DataFrame:
    """Every point with every knot; knots are a small broadcast table by design (m rows)."""
    return df.crossJoin(F.broadcast(knots)).withColumn("k", rbf(F.col("x"), F.col("z"), ell, amp))


def frame_stats(obs: DataFrame, knots: np.ndarray, ell: float, mode: str = "auto", keys: tuple[str, ...] = ("frame_id",), output: int = 0) -> DataFrame:
    """keys, n, yy, gram (packed lower triangle), proj: sums over points at unit amplitude.

    gram: partial sums of column products, combined on the map side; packed:
    matrix products per group in Arrow batches; auto picks by the knots' number.
    """
    m = len(knots)
    if mode == "auto":
        mode = "gram" if m <= NATIVE_KNOTS else "packed"
    if mode == "gram":
        ks = [f"_k{i}" for i in range(m)]
        rows = obs.select(*keys, F.col("y")[output].alias("_y"), *[rbf(F.col("x"), F.array(*[F.lit(float(v)) for v in z]), ell).alias(k) for k, z in zip(ks, knots)])
        aggs = [F.count("*").alias("n"), F.sum(F.col("_y") * F.col("_y")).alias("yy")]
        aggs += [F.sum(F.col(ks[i]) * F.col(ks[j])).alias(f"_g{i}_{j}") for i in range(m) for j in range(i + 1)]
        aggs += [F.sum(F.col(k) * F.col("_y")).alias(f"_b{i}") for i, k in enumerate(ks)]
        out = rows.groupBy(*keys).agg(*aggs)
        return out.select(*keys, "n", "yy", F.array(*[F.col(f"_g{i}_{j}") for i in range(m) for j in range(i + 1)]).alias("gram"), F.array(*[F.col(f"_b{i}") for i in range(m)]).alias("proj"))
    kinds = ", ".join(f"{k} {obs.schema[k].dataType.simpleString()}" for k in keys)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        from driftfields.operators.gp import unit_kernel

        x, y = np.stack(pdf["x"].to_numpy()), np.array([v[output] for v in pdf["y"]])
        k = unit_kernel(np.asarray(knots), x, ell)
        return pd.DataFrame({**{c: [pdf[c].iloc[0]] for c in keys}, "n": [len(x)], "yy": [float(y @ y)], "gram": [(k @ k.T)[np.tril_indices(m)].tolist()], "proj": [(k @ y).tolist()]})

    return obs.select(*keys, "x", "y").groupBy(*keys).applyInPandas(run, f"{kinds}, n long, yy double, gram array<double>, proj array<double>")


def to_field(basis: Basis, g: int, amp: float, noise: float, n: int, yy: float, gram: np.ndarray, proj: np.ndarray) -> Field:
    """A one-output field from raw sums (packed triangle)."""
    m = basis.m
    full = np.zeros((m, m))
    full[np.tril_indices(m)] = gram
    full = full + np.tril(full, -1).T
    f = Field(basis, g, np.array([amp]), np.array([noise]))
    inv = basis.inv(g)
    f.gram, f.proj = inv @ full @ inv.T, (inv @ np.asarray(proj, float))[:, None]
    f.yy, f.n, f.frames = np.array([yy]), int(n), 1
    return f


def sparse_posterior(stats: DataFrame, knots: np.ndarray, ell: float, amp: float, noise: float, key: str = "frame_id") -> DataFrame:
    """key, knot_id, mean, var, evidence, bound: posterior on the knots from additive statistics."""
    basis = Basis(knots, (ell,))

    def run(batches):
        for pdf in batches:
            rows = []
            for r in pdf.itertuples():
                f = to_field(basis, 0, amp, noise, r.n, r.yy, np.asarray(r.gram), np.asarray(r.proj))
                mean, var = f.at_knots()
                e, b = f.evidence(), f.bound()
                rows += [(getattr(r, key), i, float(mean[i, 0]), float(var[i, 0]), e, b) for i in range(basis.m)]
            yield pd.DataFrame(rows, columns=[key, "knot_id", "mean", "var", "evidence", "bound"])

    return stats.mapInPandas(run, f"{key} long, knot_id int, mean double, var double, evidence double, bound double")


__all__ = ["Frame", "frame_stats", "kernel_table", "rbf", "sparse_posterior", "sqdist", "to_field", "unpack"]

"""Knots: grids, lines, k-means++ centres of pooled places."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def line_knots(m: int, lo: float = 0.0, hi: float = 1.0) -> np.ndarray:
    return np.linspace(lo, hi, m)[:, None]


def grid_knots(per_dim: int, dims: int = 2, lo: float = -1.0, hi: float = 1.0) -> np.ndarray:
    axes = np.meshgrid(*[np.linspace(lo, hi, per_dim)] * dims, indexing="ij")
    return np.stack([a.ravel() for a in axes], 1)


def kmeans_knots(obs: DataFrame, m: int, seed: int = 0, sample: float | None = None) -> np.ndarray:
    """Centres of the pooled places by parallel k-means++ on a hash sample."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    from driftfields.operators.frames import hash_sample

    rows = hash_sample(obs, sample, f"knots{seed}") if sample else obs
    data = rows.select(array_to_vector("x").alias("features"))
    model = KMeans(k=m, seed=seed, initMode="k-means||", maxIter=20).fit(data)
    return np.array(sorted(c.tolist() for c in model.clusterCenters()))


def knots_table(spark: SparkSession, knots: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(k, z.tolist()) for k, z in enumerate(knots)], "knot_id int, z array<double>")


def _span(points: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """One row with the least and largest value of each column: lo0, hi0, lo1, ..."""
    return points.agg(*[f(c).cast("double").alias(f"{n}{k}") for k, c in enumerate(columns) for n, f in (("lo", F.min), ("hi", F.max))])


def grid_over(points: DataFrame, x1: str, x2: str, per_dim: int) -> DataFrame:
    """knot_id, z1, z2: the grid over the places that a table covers."""
    at = lambda i, k: F.col(f"lo{k}") + i * (F.col(f"hi{k}") - F.col(f"lo{k}")) / F.lit(float(per_dim - 1))
    ids = points.sparkSession.range(per_dim * per_dim).select("id", F.floor(F.col("id") / per_dim).alias("i"), (F.col("id") % per_dim).alias("j"))
    return ids.crossJoin(F.broadcast(_span(points, (x1, x2)))).select(F.col("id").alias("knot_id"), at(F.col("i"), 0).alias("z1"), at(F.col("j"), 1).alias("z2"))


def line_over(points: DataFrame, x: str, m: int) -> DataFrame:
    """knot_id, z: m equally spaced knots over the places that a table covers."""
    ids = points.sparkSession.range(m).select(F.col("id").cast("int").alias("knot_id"))
    return ids.crossJoin(F.broadcast(_span(points, (x,)))).select("knot_id", (F.col("lo0") + F.col("knot_id") * (F.col("hi0") - F.col("lo0")) / F.lit(float(m - 1))).alias("z"))


def grid_table(spark: SparkSession, per_dim: int, lo: float = -1.0, hi: float = 1.0) -> DataFrame:
    """The two-dimensional grid as a table, without a driver array."""
    step = (hi - lo) / (per_dim - 1)
    a = spark.range(per_dim).select((F.lit(lo) + F.col("id") * step).alias("z1"), F.col("id").alias("i"))
    b = spark.range(per_dim).select((F.lit(lo) + F.col("id") * step).alias("z2"), F.col("id").alias("j"))
    return a.crossJoin(b).select((F.col("i") * per_dim + F.col("j")).alias("knot_id"), "z1", "z2")

"""SQL-bodied scalar functions, Arrow functions, an aggregate and table functions for SQL users."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """rbf, ihmm_p, lgamma_, digamma_, normal_cdf, frame_evidence, viterbi_path, walk_prior."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rbf(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, ell DOUBLE, amp DOUBLE) RETURNS DOUBLE RETURN amp * exp(-aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v) / (2 * ell * ell))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ihmm_p(n DOUBLE, row_n DOUBLE, same BOOLEAN, m DOUBLE, all_m DOUBLE, o INT, alpha DOUBLE, beta DOUBLE, gamma DOUBLE) RETURNS DOUBLE RETURN CASE WHEN o = 0 THEN (n + IF(same, alpha, 0D)) / (row_n + alpha + beta) ELSE beta / (row_n + alpha + beta) * m / (all_m + gamma) END")
    spark.udf.register("lgamma_", lgamma_)
    spark.udf.register("digamma_", digamma_)
    spark.udf.register("normal_cdf", normal_cdf)
    spark.udf.register("frame_evidence", frame_evidence)
    spark.udtf.register("viterbi_path", viterbi_path)
    spark.udtf.register("walk_prior", walk_prior)


@F.arrow_udf("double")
def lgamma_(x: pa.Array) -> pa.Array:
    from driftfields.functions.special import lgamma

    return pa.array(lgamma(x.to_numpy(zero_copy_only=False)))


@F.arrow_udf("double")
def digamma_(x: pa.Array) -> pa.Array:
    from driftfields.functions.special import digamma

    return pa.array(digamma(x.to_numpy(zero_copy_only=False)))


@F.arrow_udf("double")
def normal_cdf(x: pa.Array) -> pa.Array:
    from driftfields.functions.special import normal_cdf as cdf

    return pa.array(np.asarray(cdf(x.to_numpy(zero_copy_only=False)), float))


@F.pandas_udf("double")
def frame_evidence(x: pd.Series, y: pd.Series) -> float:
    """Low-rank evidence of a frame's points on two knots (1/4, 3/4), length-scale 0.3, amplitude 8, noise 1."""
    from driftfields.operators.sparse import Basis, Field, Frame

    f = Field(Basis(np.array([[0.25], [0.75]]), (0.3,)), 0, np.array([8.0]), np.array([1.0]))
    f.add(Frame(0, x.to_numpy(float)[:, None], y.to_numpy(float)[:, None]))
    return f.evidence()


@F.udtf(returnType="frame_id: bigint, state: int")
class viterbi_path:
    """viterbi_path(TABLE(rows of frame_id, m) PARTITION BY ... ORDER BY frame_id): best path of three sticky states with means -2, 0, 2."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["frame_id"], row["m"]))

    def terminate(self):
        from driftfields.operators.decode import viterbi_np

        m = np.array([x[1] for x in self.rows], float)
        ll = -0.5 * (m[:, None] - np.array([-2.0, 0.0, 2.0])[None]) ** 2 / 2.25 - 0.5 * np.log(2 * np.pi * 2.25)
        path = viterbi_np(ll, np.log(np.full((3, 3), 0.1) + 0.7 * np.eye(3)), np.full(3, -math.log(3)))
        for (t, _), s in zip(self.rows, path.tolist()):
            yield t, s


@F.udtf(returnType="t: bigint, state: int, oracle: int")
class walk_prior:
    """walk_prior(length, alpha, beta, gamma, seed): one path of the prior."""

    def eval(self, length: int, alpha: float, beta: float, gamma: float, seed: int):
        from driftfields.operators.ihmm import Concentrations, draw_path

        s, o = draw_path(length, Concentrations(float(alpha), float(beta), float(gamma)), np.random.default_rng(seed))
        for t, (a, b) in enumerate(zip(s.tolist(), o.tolist()), 1):
            yield t, a + 1, b

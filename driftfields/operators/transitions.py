"""Transition matrices, their powers, dwell times, frequent patterns."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

#: States up to which powers are taken on the driver.
DRIVER_STATES = 4096


def transition_matrix(path: DataFrame, seq: str, pos: str, state: str, smoothing: float | None = None) -> DataFrame:
    """i, j, n, p from neighbouring rows of each sequence; with smoothing, all pairs of states that occur."""
    w = W.partitionBy(seq).orderBy(pos)
    n = path.select(F.col(state).alias("i"), F.lead(state).over(w).alias("j")).where("j is not null").groupBy("i", "j").agg(F.count("*").alias("n"))
    if smoothing is not None:
        s = path.select(F.col(state).alias("i")).distinct()  # states: few
        n = s.crossJoin(s.withColumnRenamed("i", "j")).join(n, ["i", "j"], "left").select("i", "j", F.coalesce("n", F.lit(0)).alias("n"))
    weight = F.col("n") + (smoothing or 0.0)
    return n.select("i", "j", "n", (weight / F.sum(weight).over(W.partitionBy("i"))).alias("p"))


def transition_power(p: DataFrame, h: int, states: list | None = None, renormalise: bool = False) -> DataFrame:
    """i, j, p of the h-step chain; powered first, then restricted to states."""
    ids = [r[0] for r in p.select(F.col("i").alias("s")).union(p.select("j")).distinct().orderBy("s").limit(DRIVER_STATES + 1).collect()]
    if len(ids) <= DRIVER_STATES:
        at = {s: k for k, s in enumerate(ids)}
        m = np.zeros((len(ids),) * 2)
        for r in p.select("i", "j", "p").collect():
            m[at[r["i"]], at[r["j"]]] = r["p"]
        m = np.linalg.matrix_power(m, h)
        kind = p.schema["i"].dataType.simpleString()
        out = p.sparkSession.createDataFrame([(a, b, float(m[i, j])) for i, a in enumerate(ids) for j, b in enumerate(ids)], f"i {kind}, j {kind}, p double")
    else:
        out = _squared_power(p.select("i", "j", "p"), h)
    if states is not None:
        out = out.where(F.col("i").isin(states) & F.col("j").isin(states))
        if renormalise:
            out = out.withColumn("p", F.col("p") / F.sum("p").over(W.partitionBy("i")))
    return out


def multiply(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sparse product of two matrices (i, j, p)."""
    b = b.select(F.col("i").alias("k"), F.col("j").alias("j2"), F.col("p").alias("q"))
    return a.join(b, F.col("j") == F.col("k")).groupBy("i", F.col("j2").alias("j")).agg(F.sum(F.col("p") * F.col("q")).alias("p"))


def _squared_power(p: DataFrame, h: int) -> DataFrame:
    from driftfields.operators.store import staged

    out, base = None, p
    while h:
        if h & 1:
            out = base if out is None else staged(multiply(out, base), "power")
        h >>= 1
        if h:
            base = staged(multiply(base, base), "power")
    return out


def state_runs(path: DataFrame, seq: str, pos: str, state: str) -> DataFrame:
    """Maximal runs of one state: sequence, run number, state, first and last position, length."""
    w = W.partitionBy(seq).orderBy(pos)
    starts = F.when(F.lag(state).over(w) == F.col(state), 0).otherwise(1)
    marked = path.withColumn("_new", starts).withColumn("run", F.sum("_new").over(w.rowsBetween(W.unboundedPreceding, 0)))
    return marked.groupBy(seq, "run", state).agg(F.min(pos).alias("first_pos"), F.max(pos).alias("last_pos"), F.count("*").alias("length"))


def prominent_patterns(assignments: DataFrame, fields: DataFrame, top: int = 6) -> DataFrame:
    """The most frequent states with their field means on the knots."""
    best = assignments.groupBy("state").agg(F.count("*").alias("frames")).orderBy(F.desc("frames"), "state").limit(top)
    return fields.join(F.broadcast(best), "state")  # top rows

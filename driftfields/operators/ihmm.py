"""Infinite hidden Markov model prior: counts, one-step probabilities, sampler."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


@dataclass(frozen=True)
class Concentrations:
    """alpha: staying, beta: asking the oracle, gamma: a new state from the oracle."""

    alpha: float = 3.0
    beta: float = 2.0
    gamma: float = 1.0


def log0(x) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.log(x)


class Counts:
    """Transition counts N and oracle counts M of a growing path, in one task."""

    def __init__(self, size: int = 4):
        self.n, self.m, self.k = np.zeros((size, size)), np.zeros(size), 0

    def new_state(self) -> int:
        if self.k == len(self.m):
            self.n = np.pad(self.n, ((0, self.k), (0, self.k)))
            self.m = np.pad(self.m, (0, self.k))
        self.k += 1
        return self.k - 1

    def step(self, i: int, c: Concentrations) -> tuple[np.ndarray, np.ndarray, float]:
        """Probabilities from i: (j without oracle), (j through it), (new through it)."""
        k = self.k
        total = self.n[i, :k].sum() + c.alpha + c.beta
        stay = self.n[i, :k].copy()
        stay[i] += c.alpha
        oracle = c.beta / total / (self.m[:k].sum() + c.gamma)
        return stay / total, oracle * self.m[:k], oracle * c.gamma

    def record(self, i: int, j: int, oracle: bool) -> None:
        self.n[i, j] += 1
        self.m[j] += oracle


def recount(labels: np.ndarray, c: Concentrations, keep: np.ndarray | None = None) -> tuple[Counts, np.ndarray]:
    """Counts and oracle bits of a path with states 0..K-1; steps that touch a frame outside keep don't count."""
    out = Counts(max(int(labels.max(initial=-1)) + 1, 1))
    out.k = int(labels.max(initial=-1)) + 1
    bits = np.zeros(len(labels), int)
    before, met = -1, set()
    for t, s in enumerate(labels.tolist()):
        if keep is not None and not keep[t]:
            before = -1
            continue
        if s not in met:
            bits[t] = 1
            met.add(s)
            out.m[s] += 1
            if before >= 0:
                out.n[before, s] += 1
        elif before >= 0:
            plain, oracle, _ = out.step(before, c)
            bits[t] = int(oracle[s] > plain[s])
            out.record(before, s, bool(bits[t]))
        before = s
    return out, bits


def chain(counts: Counts, c: Concentrations, fresh: bool) -> np.ndarray:
    """Log transition matrix with the oracle summed out; with fresh, a last state without counts of its own."""
    k = counts.k
    p = np.zeros((k + fresh, k + fresh))
    share = counts.m[:k] / (counts.m[:k].sum() + c.gamma)
    new = c.gamma / (counts.m[:k].sum() + c.gamma)
    for i in range(k + fresh):
        own = counts.n[i, :k] if i < k else np.zeros(k)
        total = own.sum() + c.alpha + c.beta
        p[i, :k] = (own + c.beta * share) / total
        if fresh:
            p[i, k] = c.beta * new / total
        p[i, i] += c.alpha / total
    return log0(p)


def smoothed_chain(n: np.ndarray, m: np.ndarray, c: Concentrations) -> np.ndarray:
    """Log transitions of the alternation: counts, staying and the oracle over the known states, rows normalised."""
    share = m / max(m.sum(), 1e-300)
    p = n + c.alpha * np.eye(len(m)) + c.beta * share[None]
    return log0(p / p.sum(1, keepdims=True))


# DataFrame forms
def path_counts(path: DataFrame, seq: str, pos: str, state: str) -> tuple[DataFrame, DataFrame]:
    """transitions(i, j, n) inside sequences, and visits(state, m): first visits of a state in a sequence, which go through the oracle."""
    w = W.partitionBy(seq).orderBy(pos)
    steps = path.withColumn("i", F.lag(state).over(w)).withColumn("j", F.col(state))
    n = steps.where("i is not null").groupBy("i", "j").agg(F.count("*").alias("n"))
    m = path.groupBy(F.col(state).alias("state")).agg(F.countDistinct(seq).alias("m"))
    return n, m


def ihmm_prior(transitions: DataFrame, oracle_counts: DataFrame, alpha: float, beta: float, gamma: float) -> DataFrame:
    """i, j (null: new), o, p: the one-step prior as three joined branches.

    States are few by nature; the product of from-states and states is over
    aggregates, whose size follows the number of states squared.
    """
    states = oracle_counts.select("state", "m")
    totals = transitions.groupBy(F.col("i").alias("state")).agg(F.sum("n").alias("row_n"))
    whole = states.agg(F.sum("m").alias("all_m"))
    frm = states.select(F.col("state").alias("i")).join(totals.withColumnRenamed("state", "i"), "i", "left").select("i", (F.coalesce("row_n", F.lit(0)) + alpha + beta).alias("s"))
    grid = frm.crossJoin(states.withColumnRenamed("state", "j")).crossJoin(F.broadcast(whole))
    grid = grid.join(transitions, ["i", "j"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    plain = grid.select("i", "j", F.lit(0).alias("o"), ((F.col("n") + F.when(F.col("i") == F.col("j"), alpha).otherwise(0.0)) / F.col("s")).alias("p"))
    oracle = grid.select("i", "j", F.lit(1).alias("o"), (F.lit(beta) / F.col("s") * F.col("m") / (F.col("all_m") + gamma)).alias("p"))
    new = frm.crossJoin(F.broadcast(whole)).select("i", F.lit(None).cast(grid.schema["j"].dataType).alias("j"), F.lit(1).alias("o"), (F.lit(beta) / F.col("s") * gamma / (F.col("all_m") + gamma)).alias("p"))
    return plain.unionByName(oracle).unionByName(new)


def draw_path(length: int, c: Concentrations, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """States and oracle bits of one sequence from the prior."""
    counts, s, o = Counts(), np.zeros(length, int), np.zeros(length, int)
    if not length:
        return s, o
    counts.new_state()
    counts.m[0] += 1
    o[0] = 1
    for t in range(1, length):
        plain, oracle, new = counts.step(s[t - 1], c)
        p = np.concatenate((plain, oracle, [new]))
        pick = int(rng.choice(len(p), p=p / p.sum()))
        k = counts.k
        j, o[t] = (pick, 0) if pick < k else (pick - k, 1)
        if pick == 2 * k:
            j = counts.new_state()
        counts.record(s[t - 1], j, bool(o[t]))
        s[t] = j
    return s, o


def sample_paths(lengths: DataFrame, alpha: float, beta: float, gamma: float, seed: int = 0) -> DataFrame:
    """lengths(replica, length) -> replica, t, state, oracle: a sequence of that length for each row."""
    c = Concentrations(alpha, beta, gamma)

    def run(batches):
        for pdf in batches:
            for q, length in zip(pdf["replica"].tolist(), pdf["length"].tolist()):
                s, o = draw_path(length, c, np.random.default_rng([seed, q]))
                yield pd.DataFrame({"replica": q, "t": np.arange(1, length + 1), "state": s + 1, "oracle": o})

    return lengths.select(F.col("replica").cast("long"), F.col("length").cast("long")).mapInPandas(run, "replica long, t long, state long, oracle long")


def sample_ihmm(spark: SparkSession, length: int, alpha: float, beta: float, gamma: float, seed: int = 0, replicas: int = 1) -> DataFrame:
    """replica, t, state, oracle: one sequence per replica, in parallel."""
    return sample_paths(spark.range(replicas).select(F.col("id").alias("replica"), F.lit(length).alias("length")), alpha, beta, gamma, seed)

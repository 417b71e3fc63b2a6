"""Agreement of labels, errors of K, likelihood and cost measures (C1-C13), on contingency counts.

Every measure groups once by the label pair; all else works on that small table.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Column of a table of label pairs that says how often each occurs.
TIMES = "_times"


def label_pairs(df: DataFrame, a: str, b: str) -> DataFrame:
    """a, b, n: one row a pair that occurs; rows of a table that has TIMES count so often."""
    n = F.sum(TIMES) if TIMES in df.columns else F.count("*")
    return df.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(n.alias("n"))


def contingency(df: DataFrame, a: str, b: str) -> DataFrame:
    """a, b, n, na, nb, total: one row a pair that occurs."""
    pairs = label_pairs(df, a, b)
    ra = pairs.groupBy("a").agg(F.sum("n").alias("na"))
    rb = pairs.groupBy("b").agg(F.sum("n").alias("nb"))
    total = pairs.agg(F.sum("n").alias("total"))
    return pairs.join(ra, "a").join(rb, "b").crossJoin(F.broadcast(total))  # one row


def _pairs2(c: Column) -> Column:
    c = c.cast("double")
    return c * (c - 1) / 2


def _pair_sums(df: DataFrame, a: str, b: str) -> DataFrame:
    """One row: pairs together in both, in a, in b, and all."""
    t = label_pairs(df, a, b)
    both = t.agg(F.coalesce(F.sum(_pairs2(F.col("n"))), F.lit(0.0)).alias("both"), F.coalesce(F.sum("n"), F.lit(0)).alias("total"))
    one = t.groupBy("a").agg(F.sum("n").alias("n")).agg(F.coalesce(F.sum(_pairs2(F.col("n"))), F.lit(0.0)).alias("in_a"))
    two = t.groupBy("b").agg(F.sum("n").alias("n")).agg(F.coalesce(F.sum(_pairs2(F.col("n"))), F.lit(0.0)).alias("in_b"))
    return both.crossJoin(F.broadcast(one)).crossJoin(F.broadcast(two)).withColumn("all", _pairs2(F.col("total")))  # one row each


def _rand() -> Column:
    return F.when(F.col("all") > 0, (F.col("all") + 2 * F.col("both") - F.col("in_a") - F.col("in_b")) / F.col("all")).otherwise(1.0).alias("rand")


def _ari() -> Column:
    expected = F.col("in_a") * F.col("in_b") / F.col("all")
    top = (F.col("in_a") + F.col("in_b")) / 2
    return F.when((F.col("all") == 0) | (top == expected), 1.0).otherwise((F.col("both") - expected) / (top - expected)).alias("ari")


def rand_index(df: DataFrame, a: str, b: str) -> DataFrame:
    """Share of pairs on which both labellings agree."""
    return _pair_sums(df, a, b).select(_rand())


def adjusted_rand(df: DataFrame, a: str, b: str) -> DataFrame:
    return _pair_sums(df, a, b).select(_ari())


def information(df: DataFrame, a: str, b: str) -> DataFrame:
    """One row: mi, h_a, h_b in nats, and the number of rows."""
    t = contingency(df, a, b)
    n, total = F.col("n"), F.col("total")
    mi = t.agg(F.sum(n / total * F.ln(n * total / (F.col("na").cast("double") * F.col("nb")))).alias("mi"), F.first("total").alias("total"))
    ent = lambda col, size, out: t.select(col, size, "total").distinct().agg((-F.sum(F.col(size) / total * F.ln(F.col(size) / total))).alias(out))
    return mi.crossJoin(F.broadcast(ent("a", "na", "h_a"))).crossJoin(F.broadcast(ent("b", "nb", "h_b")))


def norm_of(kind: str) -> Column:
    a, b = F.col("h_a"), F.col("h_b")
    return {"min": F.least(a, b), "max": F.greatest(a, b), "arithmetic": (a + b) / 2, "geometric": F.sqrt(a * b)}[kind]


def _nmi(norm: str) -> Column:
    d = norm_of(norm)
    return F.when(d > 0, F.greatest(F.col("mi"), F.lit(0.0)) / d).otherwise(F.when((F.col("h_a") == 0) & (F.col("h_b") == 0), 1.0).otherwise(0.0)).alias("nmi")


def normalized_mi(df: DataFrame, a: str, b: str, norm: str = "arithmetic") -> DataFrame:
    return information(df, a, b).select(_nmi(norm))


def _v(row: DataFrame, beta: float) -> DataFrame:
    h = F.when(F.col("h_a") > 0, F.col("mi") / F.col("h_a")).otherwise(1.0)
    c = F.when(F.col("h_b") > 0, F.col("mi") / F.col("h_b")).otherwise(1.0)
    return row.withColumns({"homogeneity": h, "completeness": c}).withColumn("v", F.when((F.col("homogeneity") * beta + F.col("completeness")) > 0, (1 + beta) * F.col("homogeneity") * F.col("completeness") / (F.col("homogeneity") * beta + F.col("completeness"))).otherwise(0.0))


def v_measure(df: DataFrame, a: str, b: str, beta: float = 1.0) -> DataFrame:
    """homogeneity, completeness and V of b as clusters of classes a."""
    return _v(information(df, a, b), beta).select("homogeneity", "completeness", "v")


def expected_mi(df: DataFrame, a: str, b: str) -> DataFrame:
    """One row emi: the mean of MI over all permutations of one labelling.

    Only the distinct class sizes with their multiplicities enter, so repeated
    sizes are computed once; the pairs of sizes come from two small aggregates.
    """
    from pyspark.sql.functions import pandas_udf

    t = label_pairs(df, a, b)
    sa = t.groupBy("a").agg(F.sum("n").alias("na")).groupBy("na").agg(F.count("*").alias("ka"))
    sb = t.groupBy("b").agg(F.sum("n").alias("nb")).groupBy("nb").agg(F.count("*").alias("kb"))
    total = t.agg(F.sum("n").alias("total"))

    @pandas_udf("double")
    def term(x: pd.Series, y: pd.Series, n: pd.Series) -> pd.Series:
        import numpy as np

        from driftfields.functions.special import lgamma

        out = []
        for p, q, m in zip(x, y, n):
            k = np.arange(max(1, p + q - m), min(p, q) + 1)
            if not len(k):
                out.append(0.0)
                continue
            log_h = lgamma(p + 1) + lgamma(q + 1) + lgamma(m - p + 1) + lgamma(m - q + 1) - lgamma(m + 1) - lgamma(k + 1) - lgamma(p - k + 1) - lgamma(q - k + 1) - lgamma(m - p - q + k + 1)
            out.append(float((k / m * np.log(m * k / (p * q)) * np.exp(log_h)).sum()))
        return pd.Series(out)

    grid = sa.crossJoin(sb).crossJoin(F.broadcast(total))
    return grid.agg(F.sum(F.col("ka") * F.col("kb") * term("na", "nb", "total")).alias("emi"))


def _ami(norm: str) -> Column:
    d = norm_of(norm) - F.col("emi")
    same = (F.col("h_a") == 0) & (F.col("h_b") == 0)
    return F.when(same, 1.0).when(F.abs(d) < 1e-15, 0.0).otherwise((F.col("mi") - F.col("emi")) / d).alias("ami")


def adjusted_mi(df: DataFrame, a: str, b: str, norm: str = "arithmetic") -> DataFrame:
    return information(df, a, b).crossJoin(F.broadcast(expected_mi(df, a, b))).select(_ami(norm))


def k_deviation(runs: DataFrame, k_true: int) -> DataFrame:
    """Mean over runs(k) of the distance of K from the truth."""
    return runs.agg(F.avg(F.abs(F.col("k") - k_true)).alias("k_dev"))


def _sums(pairs: DataFrame) -> DataFrame:
    """One row with what all measures need, from one grouping of a, b, TIMES by pair, by either label and in all."""
    n, level = F.col("n"), F.col("level")
    cells = pairs.groupingSets([["a", "b"], ["a"], ["b"], []], "a", "b").agg(F.sum(TIMES).alias("n"), F.grouping_id().alias("level"))
    in_pair, by_a, by_b = level == 0, level == 1, level == 2
    zero = lambda of, x: F.coalesce(F.sum(F.when(of, x)), F.lit(0.0))
    one = cells.agg(
        F.coalesce(F.sum(F.when(level == 3, n)), F.lit(0)).alias("total"),
        *[zero(of, _pairs2(n)).alias(c) for of, c in ((in_pair, "both"), (by_a, "in_a"), (by_b, "in_b"))],
        *[F.sum(F.when(of, n * F.ln(n))).alias(c) for of, c in ((in_pair, "log_ab"), (by_a, "log_a"), (by_b, "log_b"))],
        *[F.count(F.when(of, 1)).alias(c) for of, c in ((by_a, "k_a"), (by_b, "k_b"))],
    )
    total = F.col("total")
    # a labelling with one class has no entropy, whatever the rounding
    entropy = lambda c: F.when(F.col(f"k_{c}") == 1, 0.0).otherwise(F.ln(total) - F.col(f"log_{c}") / total)
    mi = F.when((F.col("k_a") == 1) | (F.col("k_b") == 1), 0.0).otherwise(F.ln(total) + (F.col("log_ab") - F.col("log_a") - F.col("log_b")) / total)
    return one.withColumns({"all": _pairs2(total), "h_a": entropy("a"), "h_b": entropy("b"), "mi": mi})


def all_measures(df: DataFrame, a: str, b: str) -> dict[str, float]:
    """All measures in one job; the labels are read once, into the table of pairs."""
    pairs = label_pairs(df, a, b).withColumnRenamed("n", TIMES).persist()
    try:
        row = _v(_sums(pairs).crossJoin(F.broadcast(expected_mi(pairs, "a", "b"))), 1.0)  # one row each
        return row.select(_rand(), _ari(), _nmi("arithmetic"), _ami("arithmetic"), "homogeneity", "completeness", "v").first().asDict()
    finally:
        pairs.unpersist()


def silhouette(features: DataFrame, labels: str, vector: str = "features") -> float:
    """Mean silhouette by squared Euclidean distance (C11)."""
    from pyspark.ml.evaluation import ClusteringEvaluator

    return ClusteringEvaluator(featuresCol=vector, predictionCol=labels).evaluate(features)


def transition_profile(p: DataFrame) -> DataFrame:
    """transitions(i, j, p) -> mean self-transition and share of zero cells."""
    k = p.select(F.col("i").alias("s")).union(p.select("j")).distinct().agg(F.count("*").alias("k"))
    sums = p.agg(F.sum(F.when(F.col("i") == F.col("j"), F.col("p")).otherwise(0.0)).alias("diag"), F.sum(F.when(F.col("p") > 0, 1).otherwise(0)).alias("full"))
    return sums.crossJoin(F.broadcast(k)).select((F.col("diag") / F.col("k")).alias("self_mass"), (1 - F.col("full") / (F.col("k") * F.col("k"))).alias("zero_share"))


@contextmanager
def timed(stage: str, into: dict[str, float]) -> Iterator[None]:
    """Wall time of a stage."""
    t = time.time()
    yield
    into[stage] = into.get(stage, 0.0) + time.time() - t


def cost_counters(n: int, m: int, k: int, grid: int) -> dict[str, float]:
    """Order-of-magnitude work of one frame: search, emissions under k fields, one update."""
    return {"search": grid * n**3, "emissions": k * (n * m * m + n**3 / 3), "update": n * m * m + m**3 / 3, "exact_update": float(n) ** 3}


__all__ = [n for n, v in globals().items() if isinstance(v, Callable) and not n.startswith("_")]

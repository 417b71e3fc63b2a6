"""Relational operators that the workloads need, as thin named compositions of DataFrame functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

#: Rows up to which a side may be broadcast on request.
BROADCAST_ROWS = 1_000_000


def attach(df: DataFrame, small: DataFrame, on: str | list[str] | Column, strategy: str = "auto", how: str = "inner") -> DataFrame:
    """Join; broadcast only a side whose size is checked, merge and shuffle_hash by hint, auto leaves it to the optimiser."""
    if strategy == "broadcast":
        small = F.broadcast(small) if small.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else small
    elif strategy != "auto":
        small = small.hint(strategy)
    return df.join(small, on, how)


def pairs_within(df: DataFrame, frame: str, x: str, key: str, radius: float) -> DataFrame:
    """Pairs of points of a frame whose places differ by at most radius: equal or neighbouring cells, then the exact test."""
    cell = F.floor(F.col(x) / radius).cast("long")
    a = df.select(F.col(frame).alias("frame"), F.col(key).alias("a"), F.col(x).alias("xa"), cell.alias("cell"))
    b = df.select(F.col(frame).alias("frame"), F.col(key).alias("b"), F.col(x).alias("xb"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    return a.join(b, ["frame", "cell"]).where((F.col("a") < F.col("b")) & (F.abs(F.col("xa") - F.col("xb")) <= radius)).select("frame", "a", "b")


def join_intervals(points: DataFrame, runs: DataFrame, by: str, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """points whose ``at`` lies in [lo, hi] of a run of the same key: equal time buckets, then the exact test."""
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    q = runs.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(q, [by, "_b"]).where(F.col(at).between(F.col(lo), F.col(hi))).drop("_b")


def asof(left: DataFrame, right: DataFrame, on: str, by: str, value: str) -> DataFrame:
    """left with the value of the latest right row of the same key at or before it (one sort instead of a range join)."""
    both = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side")).unionByName(right.select(on, by, F.col(value).alias("_v"), F.lit(0).alias("_side")), allowMissingColumns=True)
    w = W.partitionBy(by).orderBy(on, "_side").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(f"prev_{value}", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_v", "_side")


def in_frames(df: DataFrame, keys: DataFrame, on: str) -> DataFrame:
    return df.join(keys, on, "left_semi")


def not_in_frames(df: DataFrame, keys: DataFrame, on: str) -> DataFrame:
    return df.join(keys, on, "left_anti")


def align_states(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    return a.join(b, on, "full_outer")


def pairs_next(df: DataFrame, seq: str, pos: str, state: str) -> DataFrame:
    w = W.partitionBy(seq).orderBy(pos)
    return df.select(seq, pos, F.col(state).alias("i"), F.lead(state).over(w).alias("j")).where("j is not null")


def topk_per_frame(df: DataFrame, frame: str, order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rk", F.row_number().over(W.partitionBy(frame).orderBy(*order))).where(F.col("rk") <= k)


def rolling_rows(c: str, seq: str, pos: str, k: int) -> Column:
    return F.avg(c).over(W.partitionBy(seq).orderBy(pos).rowsBetween(-(k - 1), 0))


def rolling_range(c: str, seq: str, micros: str, width: int) -> Column:
    return F.sum(c).over(W.partitionBy(seq).orderBy(micros).rangeBetween(-width, 0))


def matrix_view(t: DataFrame, states: list[str]) -> DataFrame:
    """transitions(i, j, n) as one column per target state."""
    return t.groupBy("i").pivot("j", states).agg(F.sum("n")).na.fill(0)


def long_view(m: DataFrame, states: list[str]) -> DataFrame:
    return m.unpivot("i", states, "j", "n")


def sketches(df: DataFrame, key: str, value: str) -> DataFrame:
    """Approximate distinct keys and quantiles in bounded memory."""
    return df.agg(F.approx_count_distinct(key, 0.02).alias("keys"), F.percentile_approx(value, [0.1, 0.5, 0.9], 10_000).alias("quantiles"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double(F.col(value).cast("double")), F.lit(0.5)).alias("kll_median"))

"""Planted responses on the tables' own times and places, and a free simulator."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from driftfields.functions import portable as P
from driftfields.operators.frames import FrameSpec, build_frames

HOUR = 3_600_000_000
DAY = 24 * HOUR


def planted_state(frame: Column, k: int, dwell: int, salt: str) -> Column:
    """The state of a frame: constant over ``dwell`` frames, drawn by hash."""
    return F.floor(P.unit(F.floor((frame - 1) / F.lit(dwell)).cast("long"), salt) * k).cast("int")


def sql_state(frame: str, k: int, dwell: int, salt: str) -> str:
    return f"floor({P.sql_unit(f'(({frame} - 1) // {dwell})', salt)} * {k})::INTEGER"


@dataclass(frozen=True)
class Planted:
    """A planted workload on events: width of a frame, dimension, noise variance, censoring, limits."""

    width: int
    dim: int = 1
    k: int = 4
    noise: float = 4.0
    dwell: int = 8
    salt: str = "0"
    frames: int | None = None
    censor: bool = False
    outliers: float = 0.0
    #: factor on the fields: smaller ones are harder to tell apart
    scale: float = 1.0


def plant(obs: DataFrame, p: Planted) -> tuple[DataFrame, DataFrame]:
    """(observations with planted y, truth(frame_id, state)) on observations that have x."""
    if p.frames:
        obs = obs.where(F.col("frame_id") <= p.frames)
    s = planted_state(F.col("frame_id"), p.k, p.dwell, f"state{p.salt}")
    sd = p.noise**0.5
    if p.dim == 1:
        ys = [p.scale * P.wave(s, F.col("x")[0]) + sd * P.gauss(F.col("obs_id"), f"n{p.salt}")]
    else:
        ys = [p.scale * P.flow(s, F.col("x")[0], F.col("x")[1], j) + sd * P.gauss(F.col("obs_id"), f"n{j}{p.salt}") for j in (0, 1)]
    rows = obs.withColumn("odd", (P.unit(F.col("obs_id"), f"out{p.salt}") < p.outliers) if p.outliers else F.lit(False))
    # an odd point is reversed, and pushed further the wrong way
    rows = rows.withColumn("y", F.array(*[F.when(F.col("odd"), -y - F.signum(y) * 8.0 * sd).otherwise(y) for y in ys]))
    if p.censor:
        # a fixed third of the first axis
        lo, hi = (1 / 3, 2 / 3) if p.dim == 1 else (-1.0, -1 / 3)
        rows = rows.where(~F.col("x")[0].between(lo, hi))
    truth = obs.select("frame_id").distinct().select("frame_id", planted_state(F.col("frame_id"), p.k, p.dwell, f"state{p.salt}").alias("state"))
    return rows, truth


def events_frames(spark: SparkSession, sf_dir: str, width: int, dim: int = 1) -> DataFrame:
    """Frames of the event table: place = user (and the JSON value k), on (0, 1) or (-1, 1)^2; y = value."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "user_id", "value", *(["props"] if dim == 2 else []))
    x = ("user_id",) if dim == 1 else ("user_id", "from_json(props, 'k int').k")
    return build_frames(events, FrameSpec("ts", width, x, ("value",), "event_id", domain=(0.0, 1.0) if dim == 1 else (-1.0, 1.0)))


def events_planted(spark: SparkSession, sf_dir: str, p: Planted) -> tuple[DataFrame, DataFrame]:
    return plant(events_frames(spark, sf_dir, p.width, p.dim), p)


def lineitem_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A frame per ship date: place = (part, supplier) on (-1, 1)^2, y = (quantity, price / 1000).

    (order, line) repeats, so the point id hashes all key columns and a number
    among equal rows.
    """
    from pyspark.sql.window import Window as W

    cols = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(*cols)
    occurrence = F.row_number().over(W.partitionBy(*cols).orderBy(F.lit(1)))
    key = F.concat_ws("|", *[F.col(c).cast("string") for c in cols], occurrence.cast("string"))
    rows = rows.withColumn("point_id", F.conv(F.substring(F.md5(key.cast("binary")), 1, 15), 16, 10).cast("long"))
    return build_frames(rows, FrameSpec("l_shipdate", DAY, ("l_partkey", "l_suppkey"), ("l_quantity", "l_extendedprice / 1000"), "point_id", domain=(-1.0, 1.0)))


def simulate(spark: SparkSession, frames: int, n: int, p: Planted, ragged: bool = False) -> tuple[DataFrame, DataFrame]:
    """Frames from nothing: n points each (n/2 to 3n/2 if ragged), places uniform by hash."""
    size = F.floor(F.lit(n) * (F.lit(0.5) + P.unit(F.col("frame_id"), f"size{p.salt}"))).cast("int") if ragged else F.lit(n)
    rows = spark.range(1, frames + 1).select(F.col("id").alias("frame_id")).withColumn("i", F.explode(F.sequence(F.lit(1), size)))
    rows = rows.withColumn("obs_id", F.col("frame_id") * 1_000_000 + F.col("i"))
    x1 = P.unit(F.col("obs_id"), f"x1{p.salt}")
    x = F.array(x1) if p.dim == 1 else F.array(2 * x1 - 1, 2 * P.unit(F.col("obs_id"), f"x2{p.salt}") - 1)
    return plant(rows.select("frame_id", "obs_id", x.alias("x"), F.array(F.lit(0.0)).alias("y"), F.lit(None).cast("string").alias("zone")), p)

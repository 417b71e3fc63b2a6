"""From rows to frames: time buckets, normalised places, compact index, blocks, packing."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.schema import usable

ORIGIN = "1970-01-01 00:00:00"


@dataclass(frozen=True)
class FrameSpec:
    """time_col is a TIMESTAMP or TIMESTAMP_NTZ, width in microseconds; x and y are columns or SQL expressions."""

    time_col: str
    width: int
    x: tuple[str, ...]
    y: tuple[str, ...]
    obs_id: str
    zone_col: str | None = None
    #: (low, high) per place column, mapped to domain; None: taken from the data
    ranges: tuple[tuple[float, float] | None, ...] | None = None
    domain: tuple[float, float] = (0.0, 1.0)


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a time stamp with or without a zone."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz '{ORIGIN}', cast({ts} as timestamp_ntz))")


def bucket(ts: str, width: int) -> Column:
    return F.floor(micros(ts) / F.lit(width)).cast("long")


def normalise(c: Column, lo: Column | float, hi: Column | float, to: tuple[float, float] = (0.0, 1.0)) -> Column:
    """Affine map of (lo, hi) to the domain; a single value goes to its middle."""
    lo, hi = (v if isinstance(v, Column) else F.lit(float(v)) for v in (lo, hi))
    return F.when(hi > lo, F.lit(float(to[0])) + (c.cast("double") - lo) / (hi - lo) * float(to[1] - to[0])).otherwise(F.lit((to[0] + to[1]) / 2))


def frame_index(buckets: DataFrame) -> DataFrame:
    """buckets(bucket), any number of rows each -> (bucket, frame_id), frame_id counting from 1 in order.

    Distinct buckets are range-partitioned; each partition's offset is the
    number of buckets before it, so no window holds them all.
    """
    distinct = buckets.select("bucket").distinct().repartitionByRange("bucket").withColumn("part", F.spark_partition_id())
    distinct = distinct.persist()
    sizes = distinct.groupBy("part").agg(F.count("*").alias("n"), F.min("bucket").alias("first"))
    # as many rows as partitions
    offsets = sizes.select("part", F.coalesce(F.sum("n").over(W.orderBy("first").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    rank = F.row_number().over(W.partitionBy("part").orderBy("bucket"))
    return distinct.withColumn("rank", rank).join(F.broadcast(offsets), "part").select("bucket", (F.col("before") + F.col("rank")).cast("long").alias("frame_id"))


def build_frames(df: DataFrame, spec: FrameSpec) -> DataFrame:
    """frame_id, obs_id, x, y, zone: one row a point; rows with null or NaN coordinates are left out (see schema.quarantine)."""
    xs = [f"_x{k}" for k in range(len(spec.x))]
    ys = [f"_y{k}" for k in range(len(spec.y))]
    rows = df.select(
        bucket(spec.time_col, spec.width).alias("bucket"), F.expr(spec.obs_id).cast("long").alias("obs_id"),
        *[F.expr(e).cast("double").alias(c) for c, e in zip(xs + ys, spec.x + spec.y)],
        (F.col(spec.zone_col).cast("string") if spec.zone_col else F.lit(None).cast("string")).alias("zone"),
    )
    rows = rows.where(usable(rows, "bucket", *xs, *ys))
    ranges = spec.ranges or (None,) * len(xs)
    if any(r is None for r in ranges):
        limits = rows.agg(*[f(c).alias(f"{c}_{n}") for c in xs for f, n in ((F.min, "lo"), (F.max, "hi"))])
        rows = rows.crossJoin(F.broadcast(limits))  # one row
    place = [normalise(F.col(c), F.col(f"{c}_lo") if r is None else r[0], F.col(f"{c}_hi") if r is None else r[1], spec.domain) for c, r in zip(xs, ranges)]
    index = frame_index(rows)
    return rows.join(index, "bucket").select("frame_id", "obs_id", F.array(*place).alias("x"), F.array(*[F.col(c) for c in ys]).alias("y"), "zone")


def censor(df: DataFrame, axis: int, lo: float, hi: float) -> DataFrame:
    """Without the points whose coordinate lies in [lo, hi]."""
    return df.where(~F.col("x")[axis].between(lo, hi))


def assign_blocks(frames: DataFrame, m0: int | None) -> DataFrame:
    """Adds block_id; None puts all frames in one block."""
    return frames.withColumn("block_id", F.floor((F.col("frame_id") - 1) / F.lit(m0)).cast("long") if m0 else F.lit(0).cast("long"))


def pack(obs: DataFrame, m0: int | None, blocks: int | None = None) -> DataFrame:
    """block_id, frame_id, n, x, y: one row a frame, points by obs_id, coordinates flattened.

    The block is assigned first and the rows are dealt by it, so that the
    grouping by (block_id, frame_id) and the later one by block_id share one
    exchange of the points.
    """
    rows = assign_blocks(obs, m0)
    rows = rows.repartition(blocks, "block_id") if blocks else rows.repartition("block_id")
    pts = F.array_sort(F.collect_list(F.struct("obs_id", "x", "y")))
    packed = rows.groupBy("block_id", "frame_id").agg(pts.alias("p"))
    return packed.select("block_id", "frame_id", F.size("p").cast("long").alias("n"), F.flatten(F.transform("p", lambda q: q["x"])).alias("x"), F.flatten(F.transform("p", lambda q: q["y"])).alias("y"))


def hash_sample(df: DataFrame, fraction: float, salt: str, key: str = "obs_id") -> DataFrame:
    """A repeatable sample by md5 of the key."""
    from driftfields.functions.portable import unit

    return df.where(unit(F.col(key), salt) < fraction)

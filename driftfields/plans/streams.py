"""Driver queries on the streaming forms, run over the events as a file stream, with batch SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftfields.functions import portable as P
from driftfields.operators import knots as K
from driftfields.operators import simulate as S
from driftfields.operators.frames import bucket
from driftfields.operators.ihmm import Concentrations
from driftfields.plans.core import r
from driftfields.streaming import online as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: The watermark of the replays; what lies behind it at the end has not closed.
DELAY_US = 3_600_000_000
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def replay(spark: SparkSession, sf: str) -> DataFrame:
    from driftfields.sources.io import stream_points

    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    return O.with_event_time(stream_points(spark, f"{sf}/events*.parquet", schema), "ts", "1 hour")


@query(f"SELECT epoch_us(ts) // 3600000000 * 3600000000 AS start_us, count(*) AS n FROM events GROUP BY 1 HAVING start_us + 3600000000 <= (SELECT max(epoch_us(ts)) // 1000 * 1000 FROM events) - {DELAY_US}")
def stream_tumbling(spark, sf):
    g = replay(spark, sf).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "n")
    return O.run_to_table(g, "tumbling")


@query("SELECT event_id FROM events")
def stream_dedup(spark, sf):
    e = replay(spark, sf).select("event_id", "ts")
    twice = e.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")
    return O.run_to_table(O.dedup(twice, ["event_id"]).select("event_id"), "dedup")


@query("SELECT a.event_id AS view_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 2 HOUR")
def stream_pairs(spark, sf):
    e = replay(spark, sf).select("event_id", "user_id", "event_type", "ts")
    left = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("ts_view"))
    right = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("ts_buy"))
    return O.run_to_table(O.stream_pairs(left, right, "user_id", "ts_view", "ts_buy", "2 hours").select("view_id", "purchase_id"), "pairs")


def _points(df: DataFrame, users: int) -> DataFrame:
    """Planted points of day frames from the event stream."""
    rows = df.select("ts", F.col("event_id").alias("obs_id"), bucket("ts", S.DAY).alias("bucket"), (F.col("user_id") / F.lit(float(users))).alias("x0"))
    s = S.planted_state(F.col("bucket") + 1, 4, 4, "online")
    return rows.select(F.lit("all").alias("zone"), "ts", "bucket", "obs_id", F.array("x0").alias("x"), F.array(P.wave(s, F.col("x0")) + P.gauss(F.col("obs_id"), "online")).alias("y"))


def spec() -> O.OnlineSpec:
    return O.OnlineSpec(K.line_knots(30), (1.0,), Concentrations(3, 2, 1), S.DAY)


def _users(spark, sf) -> int:
    return spark.read.parquet(f"{sf}/events.parquet").agg(F.max("user_id")).first()[0]


@query()
def online_fit(spark, sf):
    return O.run_to_table(O.online_fit(_points(replay(spark, sf), _users(spark, sf)), spec()), "online")


@query()
def online_fit_stateful(spark, sf):
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, ROCKS)
    try:
        return O.run_to_table(O.online_fit_stateful(_points(replay(spark, sf), _users(spark, sf)), spec()), "online-stateful")
    finally:
        spark.conf.set(key, before)


@query()
def stream_label(spark, sf):
    """Packed frames of a fitted model's own data, streamed and labelled one by one."""
    from driftfields.operators.frames import pack
    from driftfields.operators.store import staged
    from driftfields.plans.core import small_fit

    m, obs, truth = small_fit(spark, sf, l_max=1)
    packed = staged(pack(obs, 60), "stream-frames")
    path = packed.inputFiles()[0].rpartition("/")[0]
    got = O.run_to_table(O.stream_label(spark.readStream.schema(packed.schema).parquet(path), m), "labels")
    return got.join(truth.withColumnRenamed("state", "truth"), "frame_id").select("frame_id", "state", "truth", r("loglik", 4).alias("loglik"))



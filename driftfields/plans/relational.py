"""Driver queries on the relational operators, each with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.functions import portable as P
from driftfields.operators import frames as Fr
from driftfields.operators import relops as R
from driftfields.operators import simulate as S
from driftfields.operators import transitions as Tr
from driftfields.plans.core import DAY_POINTS, STATS2, VIT, day_planted, posterior_ctes, r, rs, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
EVIDENCE = f"WITH {STATS2}, {posterior_ctes('st')} SELECT frame_id, {rs('evidence', 3)} AS evidence FROM ev"
TYPES = ("cart", "click", "purchase", "search", "view")


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def ev(spark, sf, *cols):
    return table(spark, sf, "events").select(*cols)


def day(c: str = "ts"):
    return Fr.bucket(c, S.DAY)


DAY = "epoch_us(ts) // 86400000000"


@query("SELECT event_id, value FROM events WHERE value > 120 AND event_type = 'purchase'")
def scan_pruned(spark, sf):
    from driftfields.sources.io import read_points

    return read_points(spark, f"{sf}/events.parquet", ["event_id", "value"], "value > 120 and event_type = 'purchase'")


@query("SELECT fmt, count(*) AS n, sum(event_id)::BIGINT AS key_sum, 0::BIGINT AS bad FROM events, (SELECT unnest(['csv', 'json']) AS fmt) GROUP BY fmt")
def scan_text_formats(spark, sf):
    from driftfields.sources.io import text_round_trip

    return text_round_trip(ev(spark, sf, "event_id", "user_id", "value"))


@query()
def simulator_source(spark, sf):
    """Simulated frames, as many and as long as the hours of the events."""
    from driftfields.sources.driftsim import register

    register(spark)
    hours = ev(spark, sf, "ts").where("ts is not null").select(Fr.bucket("ts", S.HOUR).alias("bucket"))
    sizes = hours.groupBy("bucket").agg(F.count("*").alias("n")).join(Fr.frame_index(hours), "bucket").select("frame_id", "n")
    top = sizes.agg(F.count("*").alias("frames"), F.coalesce(F.max("n"), F.lit(0)).alias("n")).first()
    made = spark.read.format("driftsim").option("frames", top["frames"]).option("n", top["n"]).option("parts", 48).load()
    return made.join(sizes, "frame_id").where(F.col("obs_id") - F.col("frame_id") * 1_000_000 < F.col("n")).drop("n")


@query("SELECT c_nationkey, n_name, r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def zone_join_region(spark, sf):
    n, g = table(spark, sf, "nation"), table(spark, sf, "region")
    c = table(spark, sf, "customer").groupBy("c_nationkey").agg(F.count("*").alias("n"))
    named = R.attach(n.select("n_nationkey", "n_name", "n_regionkey"), g.select("r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"), "broadcast")
    return R.attach(c, named, F.col("c_nationkey") == F.col("n_nationkey"), "broadcast").select("c_nationkey", "n_name", "r_name", "n")


@query("SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) + 0.0 AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_merge_orders(spark, sf):
    o, li = table(spark, sf, "orders").select("o_orderkey", "o_orderpriority"), table(spark, sf, "lineitem").select("l_orderkey", "l_quantity")
    return R.attach(o, li, F.col("o_orderkey") == F.col("l_orderkey"), "merge").groupBy("o_orderpriority").agg(F.count("*").alias("n"), r(F.sum("l_quantity"), 2).alias("qty"))


@query("SELECT d.doc_id, lang, source, quality, toxic FROM documents d JOIN labels l ON d.doc_id = l.doc_id")
def join_hash_labels(spark, sf):
    d, lab = table(spark, sf, "documents").select("doc_id", "lang", "source"), table(spark, sf, "labels").select("doc_id", "quality", "toxic")
    return R.attach(d, lab, "doc_id", "shuffle_hash")


@query(f"WITH e AS (SELECT {DAY} AS frame, event_id, value FROM events WHERE event_type = 'purchase') SELECT x.frame, x.event_id AS a, y.event_id AS b FROM e x JOIN e y ON x.frame = y.frame AND x.event_id < y.event_id AND abs(x.value - y.value) <= 0.5")
def pairs_within_radius(spark, sf):
    e = ev(spark, sf, "ts", "event_id", "value", "event_type").where("event_type = 'purchase'").select(day().alias("f"), "event_id", "value")
    return R.pairs_within(e, "f", "value", "event_id", 0.5)


RUNS = "mk AS (SELECT *, epoch_us(ts) AS us, CASE WHEN lag(event_type) OVER w = event_type THEN 0 ELSE 1 END AS nw FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)), nm AS (SELECT *, sum(nw) OVER (PARTITION BY user_id ORDER BY event_id) AS run FROM mk), rn AS (SELECT user_id, run::BIGINT AS run, event_type, min(event_id) AS first_pos, max(event_id) AS last_pos, count(*) AS length FROM nm GROUP BY ALL)"


@query(f"WITH {RUNS} SELECT * FROM rn")
def state_runs(spark, sf):
    return Tr.state_runs(ev(spark, sf, "user_id", "event_id", "event_type"), "user_id", "event_id", "event_type").select("user_id", F.col("run").cast("long").alias("run"), "event_type", "first_pos", "last_pos", "length")


@query(f"WITH {RUNS} SELECT rn.event_type AS state, count(*) AS points, round(sum(e.value), 4) + 0.0 AS total FROM rn JOIN events e ON e.user_id = rn.user_id AND e.event_id BETWEEN first_pos AND last_pos AND rn.length >= 2 GROUP BY 1")
def join_range_runs(spark, sf):
    e = ev(spark, sf, "user_id", "event_id", "event_type", "value")
    runs = Tr.state_runs(e, "user_id", "event_id", "event_type").where("length >= 2").withColumnRenamed("event_type", "state")
    return R.join_intervals(e.select("user_id", "event_id", "value"), runs, "user_id", "event_id", "first_pos", "last_pos", 1000).groupBy("state").agg(F.count("*").alias("points"), r(F.sum("value"), 4).alias("total"))


@query("SELECT l.event_id, l.user_id, arg_max(p.value, p.event_id) AS prev_value FROM events l LEFT JOIN events p ON p.user_id = l.user_id AND p.event_type = 'purchase' AND p.event_id <= l.event_id WHERE l.event_type = 'view' GROUP BY ALL")
def join_asof_frame_label(spark, sf):
    e = ev(spark, sf, "event_id", "user_id", "event_type", "value")
    left, right = e.where("event_type = 'view'").select("event_id", "user_id"), e.where("event_type = 'purchase'").select("event_id", "user_id", "value")
    return R.asof(left, right, "event_id", "user_id", "value")


@query("SELECT event_id FROM events WHERE user_id IN (SELECT user_id FROM events WHERE value > 250)")
def semi_frames(spark, sf):
    e = ev(spark, sf, "event_id", "user_id", "value")
    return R.in_frames(e, e.where("value > 250").select("user_id"), "user_id").select("event_id")


@query("SELECT event_id FROM events WHERE user_id NOT IN (SELECT user_id FROM events WHERE value > 250)")
def anti_frames(spark, sf):
    e = ev(spark, sf, "event_id", "user_id", "value")
    return R.not_in_frames(e, e.where("value > 250").select("user_id"), "user_id").select("event_id")


@query("SELECT coalesce(a.user_id, b.user_id) AS user_id, a.n AS n_low, b.n AS n_high FROM (SELECT user_id, count(*) AS n FROM events WHERE value < 1 GROUP BY 1) a FULL JOIN (SELECT user_id, count(*) AS n FROM events WHERE value > 200 GROUP BY 1) b ON a.user_id = b.user_id")
def align_full_outer(spark, sf):
    e = ev(spark, sf, "user_id", "value")
    low, high = (e.where(c).groupBy("user_id").agg(F.count("*").alias(n)) for c, n in (("value < 1", "n_low"), ("value > 200", "n_high")))
    return R.align_states(low, high, "user_id").select("user_id", "n_low", "n_high")


@query("SELECT user_id, event_id, event_type AS i, nxt AS j FROM (SELECT *, lead(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS nxt FROM events) WHERE nxt IS NOT NULL")
def next_pairs(spark, sf):
    return R.pairs_next(ev(spark, sf, "user_id", "event_id", "event_type"), "user_id", "event_id", "event_type")


@query(f"SELECT {DAY} AS frame, count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def distinct_per_frame(spark, sf):
    return ev(spark, sf, "ts", "user_id", "event_type").groupBy(day().alias("frame")).agg(F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("kinds"))


@query()
def sketches(spark, sf):
    return R.sketches(ev(spark, sf, "user_id", "value"), "user_id", "value")


@query(f"SELECT event_type, {DAY} AS frame, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), ({DAY}), ())")
def grouping_sets_type_day(spark, sf):
    ev(spark, sf, "ts", "event_type").select("event_type", day().alias("frame")).createOrReplaceTempView("gs_events")
    return spark.sql("SELECT event_type, frame, count(*) AS n FROM gs_events GROUP BY GROUPING SETS ((event_type), (frame), ())")


@query(f"SELECT event_type, dayofweek(ts)::BIGINT AS wd, count(*) AS n, round(sum(value), 4) + 0.0 AS total FROM events GROUP BY CUBE (event_type, dayofweek(ts)::BIGINT)")
def cube_type_day(spark, sf):
    return ev(spark, sf, "ts", "event_type", "value").select("event_type", (F.dayofweek("ts") - 1).cast("long").alias("wd"), "value").cube("event_type", "wd").agg(F.count("*").alias("n"), r(F.sum("value"), 4).alias("total"))


@query("SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, c_mktsegment)")
def rollup_zone_state(spark, sf):
    c, n, g = table(spark, sf, "customer").select("c_nationkey", "c_mktsegment"), table(spark, sf, "nation").select("n_nationkey", "n_regionkey"), table(spark, sf, "region").select("r_regionkey", "r_name")
    j = c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(g, F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, round(var_samp(l_quantity), 5) + 0.0 AS v, round(covar_samp(l_quantity, l_extendedprice), 2) + 0.0 AS c, round(corr(l_quantity, l_extendedprice), 6) + 0.0 AS rho FROM lineitem GROUP BY 1")
def moments_xy(spark, sf):
    li = table(spark, sf, "lineitem").select("l_returnflag", "l_quantity", "l_extendedprice")
    return li.groupBy("l_returnflag").agg(r(F.var_samp("l_quantity"), 5).alias("v"), r(F.covar_samp("l_quantity", "l_extendedprice"), 2).alias("c"), r(F.corr("l_quantity", "l_extendedprice")).alias("rho"))


@query(f"WITH {DAY_POINTS} SELECT (frame_id - 1) // 10 AS block_id, frame_id, count(*) AS n, count(*) AS nx FROM obs GROUP BY frame_id")
def packed_sizes(spark, sf):
    return Fr.pack(day_planted(spark, sf)[0], 10).select("block_id", "frame_id", "n", F.size("x").cast("long").alias("nx"))


@query(f"WITH {DAY_POINTS}, b AS (SELECT frame_id, least(floor(x * 8), 7)::BIGINT AS bin, avg(y) AS m FROM obs GROUP BY ALL) SELECT frame_id, arg_max(bin, m) AS best_bin, {rs('max(m)')} AS best FROM b GROUP BY frame_id")
def best_bin_state(spark, sf):
    b = day_planted(spark, sf)[0].groupBy("frame_id", F.least(F.floor(F.col("x")[0] * 8), F.lit(7)).alias("bin")).agg(F.avg(F.col("y")[0]).alias("m"))
    return b.groupBy("frame_id").agg(F.max_by("bin", F.struct("m", F.negate("bin"))).alias("best_bin"), r(F.max("m")).alias("best"))


@query("SELECT event_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER v, 6) + 0.0 AS pr FROM events WINDOW w AS (PARTITION BY user_id ORDER BY value DESC, event_id), v AS (PARTITION BY user_id ORDER BY event_type)")
def rank_windows(spark, sf):
    w, v = W.partitionBy("user_id").orderBy(F.desc("value"), "event_id"), W.partitionBy("user_id").orderBy("event_type")
    e = ev(spark, sf, "event_id", "user_id", "event_type", "value")
    return e.select("event_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("q"), r(F.percent_rank().over(v)).alias("pr"))


@query("SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first, last_value(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last, nth_value(value, 2) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def lag_lead_user(spark, sf):
    w = W.partitionBy("user_id").orderBy("event_id")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    e = ev(spark, sf, "event_id", "user_id", "value")
    return e.select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first_value("value").over(w).alias("first"), F.last_value("value").over(whole).alias("last"), F.nth_value("value", 2).over(whole).alias("second"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) + 0.0 AS smooth FROM events")
def rolling_rows_mean(spark, sf):
    return ev(spark, sf, "event_id", "user_id", "value").select("event_id", r(R.rolling_rows("value", "user_id", "event_id", 5)).alias("smooth"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW), 4) + 0.0 AS day_sum FROM events")
def rolling_range_sum(spark, sf):
    e = ev(spark, sf, "event_id", "user_id", "value", "ts").withColumn("us", Fr.micros("ts"))
    return e.select("event_id", r(R.rolling_range("value", "user_id", "us", S.DAY), 4).alias("day_sum"))


@query(f"SELECT {DAY} AS frame, count(*) AS n FROM events GROUP BY 1 ORDER BY n DESC, frame")
def sorted_frames(spark, sf):
    return ev(spark, sf, "ts").groupBy(day().alias("frame")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "frame")


@query("SELECT * FROM (SELECT epoch_us(l_shipdate) // 86400000000 AS frame, l_orderkey, l_partkey, l_suppkey, l_extendedprice, row_number() OVER (PARTITION BY epoch_us(l_shipdate) // 86400000000 ORDER BY l_extendedprice DESC, l_orderkey, l_partkey, l_suppkey) AS rk FROM lineitem) WHERE rk <= 2")
def topk_per_frame(spark, sf):
    li = table(spark, sf, "lineitem").select(Fr.bucket("l_shipdate", S.DAY).alias("frame"), "l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice")
    top = R.topk_per_frame(li, "frame", [F.desc("l_extendedprice"), F.col("l_orderkey"), F.col("l_partkey"), F.col("l_suppkey")], 2)
    return top.withColumn("rk", F.col("rk").cast("long"))


@query("""WITH a AS (SELECT user_id FROM events WHERE value > 100), b AS (SELECT user_id FROM events WHERE event_type = 'purchase')
SELECT 'union' AS op, count(*) AS n FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b)
UNION ALL SELECT 'except', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT 'except_all', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)""")
def set_ops_frames(spark, sf):
    e = ev(spark, sf, "user_id", "value", "event_type")
    a, b = e.where("value > 100").select("user_id"), e.where("event_type = 'purchase'").select("user_id")
    out = None
    for name, d in (("union", a.union(b).distinct()), ("intersect", a.intersect(b)), ("except", a.subtract(b)), ("intersect_all", a.intersectAll(b)), ("except_all", a.exceptAll(b))):
        one = d.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.union(one)
    return out


TR = "t AS (SELECT i, j, count(*) AS n FROM (SELECT event_type AS i, lead(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS j FROM events) WHERE j IS NOT NULL GROUP BY i, j)"


def _t(spark, sf):
    return Tr.transition_matrix(ev(spark, sf, "user_id", "event_id", "event_type"), "user_id", "event_id", "event_type").select("i", "j", "n")


@query(f"WITH {TR} SELECT i, " + ", ".join(f"coalesce(sum(n) FILTER (j = '{s}'), 0)::BIGINT AS {s}" for s in TYPES) + " FROM t GROUP BY i")
def pivot_transitions(spark, sf):
    return R.matrix_view(_t(spark, sf), list(TYPES))


@query(f"WITH {TR}, g AS (SELECT a.i, b.j FROM (SELECT DISTINCT i FROM t) a, (SELECT unnest({list(TYPES)!r}) AS j) b) SELECT g.i, g.j, coalesce(n, 0)::BIGINT AS n FROM g LEFT JOIN t ON t.i = g.i AND t.j = g.j")
def unpivot_transitions(spark, sf):
    return R.long_view(R.matrix_view(_t(spark, sf), list(TYPES)), list(TYPES))


@query("SELECT event_id, year(ts)::INTEGER AS y, month(ts)::INTEGER AS m, day(ts)::INTEGER AS d, hour(ts)::INTEGER AS h, dayofweek(ts)::INTEGER + 1 AS wd, epoch_us(date_trunc('hour', ts)) AS hour_us FROM events")
def date_parts(spark, sf):
    e = ev(spark, sf, "event_id", "ts")
    trunc = F.date_trunc("hour", "ts").cast("timestamp_ntz")
    return e.withColumn("h0", trunc).select("event_id", F.year("ts").alias("y"), F.month("ts").alias("m"), F.day("ts").alias("d"), F.hour("ts").alias("h"), F.dayofweek("ts").alias("wd"), Fr.micros("h0").alias("hour_us"))


@query("SELECT event_id, epoch_us(ts + INTERVAL 90 MINUTE) AS ends FROM events")
def interval_frames(spark, sf):
    return ev(spark, sf, "event_id", "ts").withColumn("e", F.expr("ts + make_dt_interval(0, 1, 30, 0)")).select("event_id", Fr.micros("e").alias("ends"))


@query("SELECT event_id, ('0x' || substr(md5(event_id || ':p'), 1, 8))::BIGINT AS h, upper(event_type) || '-' || user_id AS label FROM events")
def portable_hash(spark, sf):
    return ev(spark, sf, "event_id", "event_type", "user_id").select("event_id", P.h32(F.col("event_id"), "p").alias("h"), F.concat_ws("-", F.upper("event_type"), "user_id").alias("label"))


@query(f"SELECT event_id, {rs(P.sql_gauss('event_id', 'm'))} AS g, {rs('ln(1 + value)')} AS l, {rs('pow(value, 0.25)')} AS p, (event_id % 7)::BIGINT AS k FROM events")
def math_functions(spark, sf):
    e = ev(spark, sf, "event_id", "value")
    return e.select("event_id", r(P.gauss(F.col("event_id"), "m")).alias("g"), r(F.log1p("value")).alias("l"), r(F.pow("value", F.lit(0.25))).alias("p"), F.pmod("event_id", F.lit(7)).alias("k"))


@query("SELECT event_id, round(-1 + user_id::DOUBLE / (SELECT max(user_id) FROM events) * 2, 6) + 0.0 AS x FROM events")
def normalise_xy(spark, sf):
    e = ev(spark, sf, "event_id", "user_id")
    top = e.agg(F.max("user_id").alias("hi"))
    return e.crossJoin(F.broadcast(top)).select("event_id", r(Fr.normalise(F.col("user_id"), F.lit(0), F.col("hi"), (-1.0, 1.0))).alias("x"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v)), 4) + 0.0 AS norm2, len(embedding)::INTEGER AS d FROM embeddings")
def embedding_norms(spark, sf):
    e = table(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda v: v.cast("double")).alias("v"))
    return e.select("vec_id", r(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x), 4).alias("norm2"), F.size("v").alias("d"))


@query("WITH x AS (SELECT vec_id, label, unnest(embedding)::DOUBLE AS v, generate_subscripts(embedding, 1) AS d FROM embeddings), c AS (SELECT label, d, avg(v) AS m FROM x GROUP BY ALL) SELECT vec_id, round(sum((v - m) * (v - m)), 4) + 0.0 AS dist FROM x JOIN c USING (label, d) GROUP BY vec_id")
def embedding_center_dist(spark, sf):
    e = table(spark, sf, "embeddings").select("vec_id", "label", F.transform("embedding", lambda v: v.cast("double")).alias("v"))
    c = e.select("label", F.posexplode("v").alias("d", "x")).groupBy("label", "d").agg(F.avg("x").alias("m")).groupBy("label").agg(F.array_sort(F.collect_list(F.struct("d", "m"))).alias("c"))
    return e.join(c, "label").select("vec_id", r(F.aggregate(F.zip_with("v", "c", lambda a, b: (a - b["m"]) * (a - b["m"])), F.lit(0.0), lambda s, x: s + x), 4).alias("dist"))


@query("SELECT event_id, CASE event_type WHEN 'view' THEN 0 WHEN 'click' THEN 1 WHEN 'cart' THEN 2 WHEN 'purchase' THEN 3 END::INTEGER AS state FROM events")
def map_relabel(spark, sf):
    m = F.map_from_entries(F.array(*[F.struct(F.lit(k), F.lit(v)) for k, v in (("view", 0), ("click", 1), ("cart", 2), ("purchase", 3))]))
    return ev(spark, sf, "event_id", "event_type").select("event_id", F.element_at(m, F.col("event_type")).alias("state"))


@query("SELECT (props->>'k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def json_props(spark, sf):
    return ev(spark, sf, "props").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))


@query("SELECT event_id, coalesce(nullif(event_type, 'view'), 'none') AS kind, CASE WHEN value > 100 THEN 'high' WHEN value > 50 THEN 'mid' ELSE 'low' END AS level FROM events")
def null_logic(spark, sf):
    e = ev(spark, sf, "event_id", "event_type", "value")
    return e.select("event_id", F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("none")).alias("kind"), F.when(F.col("value") > 100, "high").when(F.col("value") > 50, "mid").otherwise("low").alias("level"))


@query("SELECT least(greatest(floor(value / 25), 0), 9)::BIGINT + 1 AS bin, count(*) AS n FROM events GROUP BY 1")
def spatial_bins(spark, sf):
    return ev(spark, sf, "value").groupBy(F.least(F.width_bucket("value", F.lit(0.0), F.lit(250.0), F.lit(10)), F.lit(10)).cast("long").alias("bin")).agg(F.count("*").alias("n"))


@query(f"SELECT event_id FROM events WHERE {P.sql_unit('event_id', 'sample')} < 0.1")
def hash_sample(spark, sf):
    return Fr.hash_sample(ev(spark, sf, "event_id"), 0.1, "sample", "event_id").select("event_id")


@query("SELECT event_id FROM events e WHERE value > 2 * (SELECT avg(value) FROM events i WHERE i.user_id = e.user_id) AND EXISTS (SELECT 1 FROM events j WHERE j.user_id = e.user_id AND j.event_type = 'purchase')")
def subquery_above_mean(spark, sf):
    ev(spark, sf, "event_id", "user_id", "value", "event_type").createOrReplaceTempView("sq_events")
    return spark.sql("SELECT event_id FROM sq_events e WHERE value > 2 * (SELECT avg(value) FROM sq_events i WHERE i.user_id = e.user_id) AND EXISTS (SELECT 1 FROM sq_events j WHERE j.user_id = e.user_id AND j.event_type = 'purchase')")


@query("WITH RECURSIVE f AS (SELECT event_type, 1::BIGINT AS h, count(DISTINCT user_id)::DOUBLE AS p FROM events GROUP BY event_type UNION ALL SELECT event_type, h + 1, p * 0.9 FROM f WHERE h < 12) SELECT event_type, h, round(p, 6) + 0.0 AS p FROM f")
def recursive_decay(spark, sf):
    """Twelve steps of decay from each event type's number of users."""
    ev(spark, sf, "event_type", "user_id").groupBy("event_type").agg(F.countDistinct("user_id").cast("double").alias("p")).createOrReplaceTempView("decay_start")
    return spark.sql("WITH RECURSIVE f AS (SELECT event_type, 1L AS h, p FROM decay_start UNION ALL SELECT event_type, h + 1, p * 0.9D FROM f WHERE h < 12) SELECT event_type, h, round(p, 6) + 0.0D AS p FROM f")


@query("SELECT epoch_us(ts) // 3600000000 * 3600000000 AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark, sf):
    return ev(spark, sf, "ts", "event_type").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n").select(Fr.micros("start").alias("start_us"), "event_type", "n")


@query("SELECT (epoch_us(ts) // 3600000000 - k) * 3600000000 AS start_us, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1")
def sliding(spark, sf):
    return ev(spark, sf, "ts").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select("w.start", "n").select(Fr.micros("start").alias("start_us"), "n")


@query("WITH a AS (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 21600000000 THEN 0 ELSE 1 END AS nw FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT *, sum(nw) OVER (PARTITION BY user_id ORDER BY us) AS s FROM a) SELECT user_id, min(us) AS start_us, max(us) + 21600000000 AS end_us, count(*) AS n FROM b GROUP BY user_id, s")
def session_windows(spark, sf):
    g = ev(spark, sf, "ts", "user_id").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", "w.start", "w.end", "n")
    return g.select("user_id", Fr.micros("start").alias("start_us"), Fr.micros("end").alias("end_us"), "n")


@query(f"WITH {DAY_POINTS} SELECT obs_id, {rs('2.0 * exp(-(x - 0.5) * (x - 0.5) / 0.08)')} AS k FROM pts")
def sql_rbf(spark, sf):
    from driftfields.functions.sqlfuncs import register

    register(spark)
    S.events_frames(spark, sf, S.DAY).createOrReplaceTempView("rbf_points")
    return spark.sql("SELECT obs_id, round(rbf(x, array(0.5D), 0.2D, 2D), 6) + 0.0D AS k FROM rbf_points")


@query("SELECT user_id, count(*) AS n, round(lgamma(count(*) + 0.5), 6) + 0.0 AS lg FROM events GROUP BY 1")
def udf_lgamma(spark, sf):
    from driftfields.functions.sqlfuncs import lgamma_

    u = ev(spark, sf, "user_id").groupBy("user_id").agg(F.count("*").alias("n"))
    return u.select("user_id", "n", r(lgamma_(F.col("n") + 0.5)).alias("lg"))


@query()
def udtf_walk_prior(spark, sf):
    """The table function beside each event type: a path over the hours in which it occurs."""
    from driftfields.functions.sqlfuncs import register

    register(spark)
    ev(spark, sf, "ts", "event_type").groupBy("event_type").agg(F.countDistinct(Fr.bucket("ts", S.HOUR)).alias("n")).createOrReplaceTempView("walk_zones")
    return spark.sql("SELECT z.event_type, w.* FROM walk_zones z, LATERAL walk_prior(z.n, 3.0D, 2.0D, 1.0D, crc32(z.event_type)) w")


@query(VIT.replace(f", {rs('s', 5)} AS score", ""))
def udtf_viterbi(spark, sf):
    from driftfields.functions.sqlfuncs import register

    register(spark)
    day_planted(spark, sf)[0].groupBy("frame_id").agg(F.avg(F.col("y")[0]).alias("m")).createOrReplaceTempView("vp_rows")
    return spark.sql("SELECT * FROM viterbi_path(TABLE(SELECT frame_id, m, 0 AS seq FROM vp_rows) PARTITION BY seq ORDER BY frame_id)")


@query(EVIDENCE)
def udaf_frame_evidence(spark, sf):
    from driftfields.functions.sqlfuncs import frame_evidence

    obs = day_planted(spark, sf)[0].select("frame_id", F.col("x")[0].alias("x"), F.col("y")[0].alias("y"))
    return obs.groupBy("frame_id").agg(r(frame_evidence("x", "y"), 3).alias("evidence"))

"""The experiment workloads on the given tables: each run is a row of measures.

python -m driftfields.plans.workloads SF_DIR [W1 W5 ...] prints them as JSON lines.
"""

from __future__ import annotations

import json
import sys
import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftfields.baselines.dirichlet_mixture import dirichlet_gp_mixture
from driftfields.baselines.gaussian_hmm import gaussian_hmm
from driftfields.baselines.variational import variational_gp_hmm
from driftfields.operators import knots as K
from driftfields.operators import metrics as Me
from driftfields.operators import simulate as S
from driftfields.operators import transitions as Tr
from driftfields.operators.frames import pack
from driftfields.operators.gp import GpSearch
from driftfields.operators.ihmm import Concentrations
from driftfields.operators.model import FitConfig, FieldModel, avg_loglik, fit
from driftfields.operators.outliers import outliers
from driftfields.operators.store import staged

PAPER = Concentrations(3, 2, 1)
WIDE = GpSearch(ells=tuple(2 * e for e in GpSearch().ells))
#: The fields of the ablations are this much smaller, so that settings make a difference.
HARD = 0.35
MIN20, MIN15 = S.HOUR // 3, S.HOUR // 4


def config(dim: int, **over) -> FitConfig:
    base = FitConfig(K.line_knots(60), 100, PAPER) if dim == 1 else FitConfig(K.grid_knots(10), 200, PAPER, search=WIDE)
    return replace(base, **over)


def measures(labels: DataFrame, truth: DataFrame, k_true: int, k: int) -> dict:
    both = labels.select("frame_id", "state").join(truth.withColumnRenamed("state", "truth"), "frame_id").persist()
    seen = both.select("truth").distinct().count()  # fields that occur in these frames
    agreement = Me.all_measures(both, "truth", "state")
    both.unpersist()
    return {"k": k, "k_true": min(k_true, seen), "k_error": abs(k - min(k_true, seen)), **agreement}


def full(obs: DataFrame, truth: DataFrame, k_true: int, cfg: FitConfig, packed: DataFrame | None = None, fits: DataFrame | None = None) -> tuple[dict, FieldModel]:
    t = time.time()
    m = fit(obs, cfg, packed, fits)
    seconds = time.time() - t
    ll = m.assignments.agg(F.avg("loglik")).first()[0]
    out = {"seconds": seconds, "points": m.info["points"], "points_per_s": m.info["points"] / seconds, "loglik": ll}
    return out | measures(m.assignments, truth, k_true, m.k), m


def other(spark: SparkSession, result, truth: DataFrame, k_true: int) -> dict:
    labels = spark.createDataFrame(result.labels[["frame_id", "state"]])
    return {"seconds": result.seconds, "loglik": result.loglik_per_frame} | measures(labels, truth, k_true, result.k)


def planted(spark: SparkSession, sf: str, p: S.Planted) -> tuple[DataFrame, DataFrame]:
    obs, truth = S.events_planted(spark, sf, p)
    return staged(obs.select("frame_id", "obs_id", "x", "y"), "points"), truth


def w1(spark, sf, salt="0"):
    """Refinement on and off."""
    p = S.Planted(MIN20, 2, 9, 1.0, 4, salt, frames=100, scale=HARD)
    obs, truth = planted(spark, sf, p)
    for on in (True, False):
        yield {"refine": on} | full(obs, truth, 9, config(2, m0=None, refine=on, n0=0, polish=False))[0]


def w2(spark, sf, salt="0"):
    """Block size."""
    obs, truth = planted(spark, sf, S.Planted(MIN20, 2, 9, 2.0, 4, salt, frames=600, scale=HARD))
    for m0 in (50, 100, 300, None):
        yield {"m0": m0} | full(obs, truth, 9, config(2, m0=m0))[0]


def w3(spark, sf, salt="0"):
    """Concentrations."""
    obs, truth = planted(spark, sf, S.Planted(MIN20, 2, 9, 2.0, 4, salt, frames=100, scale=HARD))
    for c in ((10, 1, 1), (1, 10, 1), (1, 1, 10)):
        yield {"conc": c} | full(obs, truth, 9, config(2, m0=None, conc=Concentrations(*c)))[0]


def w4(spark, sf, salt="0"):
    """n0."""
    obs, truth = planted(spark, sf, S.Planted(MIN20, 2, 9, 2.0, 4, salt, frames=150, scale=HARD))
    for n0 in (0, 5, 10):
        yield {"n0": n0} | full(obs, truth, 9, config(2, m0=None, n0=n0))[0]


def _one_dim(spark, sf, salt, censor):
    obs, truth = planted(spark, sf, S.Planted(S.HOUR // 2, 1, 4, 4.0, 8, salt, frames=400, censor=censor))
    yield {"method": "full"} | full(obs, truth, 4, config(1))[0]
    yield {"method": "gaussian_hmm_8"} | other(spark, gaussian_hmm(obs, 8), truth, 4)
    yield {"method": "variational_gp_hmm_8"} | other(spark, variational_gp_hmm(obs, 8), truth, 4)


def w5(spark, sf, salt="0"):
    """One dimension, four fields; with both baselines."""
    yield from _one_dim(spark, sf, salt, False)


def w6(spark, sf, salt="0"):
    """As W5, a third of space censored."""
    yield from _one_dim(spark, sf, salt, True)


def w7(spark, sf, salt="0"):
    """Two dimensions, nine fields, censored."""
    obs, truth = planted(spark, sf, S.Planted(MIN15, 2, 9, 1.0, 8, salt, frames=600, censor=True))
    yield {"method": "full"} | full(obs, truth, 9, config(2))[0]
    yield {"method": "gaussian_hmm_15"} | other(spark, gaussian_hmm(obs, 15, bins=4, domain=(-1.0, 1.0)), truth, 9)
    yield {"method": "dirichlet_gp_mixture"} | other(spark, dirichlet_gp_mixture(obs, K.grid_knots(10), n_cap=30, search=WIDE), truth, 9)


def w8(spark, sf, salt="0"):
    """Noise and points per frame, on test frames."""
    for width, noise, frames in ((MIN20, 1.0, 600), (MIN20, 3.0, 600), (S.HOUR, 3.0, 600)):
        obs, truth = planted(spark, sf, S.Planted(width, 2, 9, noise, 8, salt, frames=frames, scale=HARD))
        cut = frames * 3 // 4
        row, m = full(obs.where(F.col("frame_id") <= cut), truth, 9, config(2))
        test = staged(pack(obs.where(F.col("frame_id") > cut), 200), "test")
        labels = m.label(test)
        yield {"noise": noise, "width_min": width // 60_000_000, "train_seconds": row["seconds"], "test_loglik": avg_loglik(m, test)} | measures(labels, truth, 9, m.k)


def lineitem_planted(spark, sf, outlier_rate=0.0):
    obs = staged(S.lineitem_frames(spark, sf).select("frame_id", "obs_id", "x", "y"), "lineitem")
    pts, truth = S.plant(obs, S.Planted(S.DAY, 2, 12, 2.0, 10, "li", outliers=outlier_rate))
    keep = ["frame_id", "obs_id", "x", "y"] + (["odd"] if outlier_rate else [])
    return staged(pts.select(*keep), "planted"), truth


def w9(spark, sf, salt="0"):
    """The large two-output workload, planted; then its transition and pattern views."""
    obs, truth = lineitem_planted(spark, sf)
    row, m = full(obs, truth, 12, config(2, m0=625, conc=Concentrations(3, 3, 3), emission="lowrank"))
    p = Tr.transition_matrix(m.assignments, "block_id", "frame_id", "state")
    row |= Me.transition_profile(p).first().asDict()
    top = [r["state"] for r in m.assignments.groupBy("state").count().orderBy(F.desc("count")).limit(6).collect()]
    for h in (1, 100, 1200):
        row[f"self_{h}_steps"] = Tr.transition_power(p, h, top).where("i = j").agg(F.avg("p")).first()[0]
    yield row


def w11(spark, sf, salt="0"):
    """Planted outliers."""
    obs, _ = lineitem_planted(spark, sf, 0.001)
    m = fit(obs.drop("odd"), config(2, m0=625, conc=Concentrations(3, 3, 3), emission="lowrank", l_max=3))
    r = outliers(m, obs, quantile=0.99999).join(obs.select("obs_id", "odd"), "obs_id").agg(F.sum((F.col("flagged") & F.col("odd")).cast("int")).alias("hit"), F.sum(F.col("flagged").cast("int")).alias("flagged"), F.sum(F.col("odd").cast("int")).alias("odd")).first()
    yield {"recall": r["hit"] / r["odd"], "precision": r["hit"] / max(r["flagged"], 1), "planted": r["odd"]}


def w12(spark, sf, salt="0"):
    """All events, planted: the throughput claim."""
    obs, truth = planted(spark, sf, S.Planted(S.HOUR, 2, 9, 1.0, 8, salt))
    yield full(obs, truth, 9, config(2))[0]


def w13(spark, sf, salt="0"):
    """No regimes: raw values."""
    obs = S.events_frames(spark, sf, S.DAY)
    m = fit(obs, config(1, m0=10))
    hours = m.assignments.select("state", (F.col("frame_id") % 7).alias("truth"))
    yield {"k": m.k, "ami": Me.adjusted_mi(hours, "truth", "state").first()[0]}


def w15(spark, sf, salt="0"):
    """A model for each region of orders."""
    from driftfields.operators.frames import FrameSpec, build_frames

    t = lambda n: spark.read.parquet(f"{sf}/{n}.parquet")
    o = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    o = o.select("o_orderkey", "o_orderdate", "c_acctbal", "o_totalprice", "n_regionkey")
    for (zone,) in sorted(o.select("n_regionkey").distinct().collect()):
        obs = build_frames(o.where(F.col("n_regionkey") == zone), FrameSpec("o_orderdate", 30 * S.DAY, ("c_acctbal",), ("(o_totalprice - 250000) / 140000",), "o_orderkey"))
        m = fit(obs, config(1, m0=40, l_max=2))
        yield {"zone": zone, "k": m.k, "frames": m.info["frames"], "points": m.info["points"]}


WORKLOADS: dict[str, Callable] = {"W1": w1, "W2": w2, "W3": w3, "W4": w4, "W5": w5, "W6": w6, "W7": w7, "W8": w8, "W9": w9, "W11": w11, "W12": w12, "W13": w13, "W15": w15}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master("local[*]").config("spark.driver.memory", "16g").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or list(WORKLOADS):
        for row in WORKLOADS[name](spark, args[0]):
            print(json.dumps({"workload": name} | {k: round(v, 4) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])

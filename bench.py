"""Headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

os.environ.setdefault("OMP_NUM_THREADS", "1")
os.environ.setdefault("OPENBLAS_NUM_THREADS", "1")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from driftfields.operators import knots as K
    from driftfields.operators import simulate as S
    from driftfields.operators.ihmm import Concentrations
    from driftfields.plans import core, relational
    from driftfields.plans import workloads as Wk

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "16g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    core.QUERIES["frames_day_stats"](spark, sf).collect()  # start the workers
    took: dict[str, float] = {}
    notes: dict[str, dict] = {}

    def lap(name: str, f) -> None:
        t = time.time()
        got = f()
        took[name] = round(time.time() - t, 3)
        if isinstance(got, dict):
            notes[name] = {k: round(v, 4) if isinstance(v, float) else v for k, v in got.items()}

    def run(name: str, obs_truth, k: int, cfg) -> None:
        obs, truth = obs_truth
        lap(name, lambda: Wk.full(obs, truth, k, cfg)[0])

    d1 = lambda censor: Wk.planted(spark, sf, S.Planted(S.HOUR // 2, 1, 4, 4.0, 8, frames=400, censor=censor))
    run("exp1_d1_k4", d1(False), 4, Wk.config(1))
    run("exp2_d1_k4_censored", d1(True), 4, Wk.config(1))
    two = Wk.planted(spark, sf, S.Planted(Wk.MIN15, 2, 9, 1.0, 8, frames=600, censor=True))
    run("exp3_d2_k9_censored", two, 9, Wk.config(2))
    run("all_events_d2_k9", Wk.planted(spark, sf, S.Planted(S.HOUR, 2, 9, 1.0, 8)), 9, Wk.config(2))
    run("lineitem_d2_k12", Wk.lineitem_planted(spark, sf), 12, Wk.config(2, m0=625, conc=Concentrations(3, 3, 3), emission="lowrank"))
    lap("gaussian_hmm_15", lambda: Wk.other(spark, Wk.gaussian_hmm(two[0], 15, bins=4, domain=(-1.0, 1.0)), two[1], 9))
    lap("dirichlet_gp_mixture", lambda: Wk.other(spark, Wk.dirichlet_gp_mixture(two[0], K.grid_knots(10), search=Wk.WIDE), two[1], 9))
    for name in ("frames_hourly", "frame_gram_stats", "sparse_posterior_m2", "ihmm_prior_event_types", "transition_matrix_event_types", "viterbi_binned_hmm", "metric_ami", "outliers_m2"):
        lap(name, lambda q=core.QUERIES[name]: q(spark, sf).agg(F.count("*")).collect())
    for name in ("join_asof_frame_label", "join_range_runs", "rolling_range_sum", "topk_per_frame", "session_windows"):
        lap(name, lambda q=relational.QUERIES[name]: q(spark, sf).agg(F.count("*")).collect())
    print(json.dumps({"metric": "sum of the headline workloads' seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf.rstrip("/").rpartition("sf")[2], "measures": notes}))


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    main()
    sys.stdout.flush()
    os._exit(0)

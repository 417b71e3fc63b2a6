"""Points far from their frame's active field."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.functions.special import chi_square_cutoff
from driftfields.operators.model import FieldModel


def outliers(model: FieldModel, obs: DataFrame, score: str = "maha", quantile: float = 0.9999, top_per_frame: int | None = None) -> DataFrame:
    """frame_id, obs_id, state, score, flagged.

    maha: sum over outputs of squared deviation over noise plus field variance,
    flagged beyond the chi-square quantile; euclid: plain squared deviation.
    top_per_frame flags the largest ones of each frame instead.
    """
    fields, noise = model.fields, model.noise
    cut = chi_square_cutoff(quantile, len(noise))
    # frames with labels: one narrow row a frame, joined by key
    rows = obs.select("frame_id", "obs_id", "x", "y").join(model.assignments.select("frame_id", "state"), "frame_id")

    def run(batches):
        for pdf in batches:
            out = np.zeros(len(pdf))
            state = pdf["state"].to_numpy()
            for k in np.unique(state):
                at = np.flatnonzero(state == k)
                x, y = np.stack(pdf["x"].iloc[at].to_numpy()), np.stack(pdf["y"].iloc[at].to_numpy())
                mean, var = fields[int(k)].predict(x)
                d = (y - mean) ** 2
                out[at] = (d / (noise[None] + var)).sum(1) if score == "maha" else d.sum(1)
            yield pd.DataFrame({"frame_id": pdf["frame_id"], "obs_id": pdf["obs_id"], "state": pdf["state"], "score": out})

    scored = rows.mapInPandas(run, "frame_id long, obs_id long, state int, score double")
    if top_per_frame is not None:
        rank = F.row_number().over(W.partitionBy("frame_id").orderBy(F.desc("score"), "obs_id"))
        return scored.withColumn("flagged", rank <= top_per_frame)
    return scored.withColumn("flagged", F.col("score") > cut)

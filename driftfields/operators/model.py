"""The full method: frames -> blocks -> merge -> alternation, and the fitted model."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from driftfields.operators import decode
from driftfields.operators.blocks import DRIVER_NUMBERS, BlockConfig, merge_distributed, merge_features, run_blocks
from driftfields.operators.frames import pack
from driftfields.operators.forward import pick_kind
from driftfields.operators.gp import GpSearch, fit_frame_gps, pooled_noise, unpack
from driftfields.operators.ihmm import Concentrations, smoothed_chain
from driftfields.operators.sparse import Basis, Field, Frame, emissions
from driftfields.operators.store import staged

STATS = "state int, n_frames long, n_obs long, yy array<double>, gram binary, proj binary"


@dataclass(frozen=True)
class FitConfig:
    knots: np.ndarray
    m0: int | None = 200
    conc: Concentrations = Concentrations()
    n0: int = 3
    l_max: int = 10
    tol: float = 0.0
    emission: str = "auto"
    #: Density of the alternation; exact fields are not additive, so they need one named here.
    emission2: str | None = None
    theta_policy: str = "birth"
    refine: bool = True
    keep_moves: bool = False
    sweeps: int = 1
    search: GpSearch = GpSearch()
    noise: tuple[float, ...] | None = None
    k_range: tuple[int, int] | None = None
    guard: bool = True
    seed: int = 0
    polish: bool = True


@dataclass
class FieldModel:
    basis: Basis
    noise: np.ndarray
    conc: Concentrations
    fields: list[Field]
    transitions: np.ndarray
    visits: np.ndarray
    emission: str = "auto"
    assignments: DataFrame | None = None
    seconds: dict[str, float] = field(default_factory=dict)
    info: dict = field(default_factory=dict)

    @property
    def k(self) -> int:
        return len(self.fields)

    def log_trans(self) -> np.ndarray:
        return smoothed_chain(self.transitions, self.visits, self.conc)

    def state_emissions(self, packed: DataFrame) -> DataFrame:
        """block_id, frame_id, ll array: log density of each frame under each field."""
        dx, dy, fields, kind, basis = self.basis.z.shape[1], len(self.noise), self.fields, self.emission, self.basis

        def run(batches):
            for pdf in batches:
                rows = []
                for x, y in zip(pdf["x"], pdf["y"]):
                    f = Frame(0, unpack(x, dx), unpack(y, dy))
                    rows.append(emissions(f, fields, pick_kind(kind, f.n)).tolist())
                yield pd.DataFrame({"block_id": pdf["block_id"], "frame_id": pdf["frame_id"], "n": pdf["n"], "ll": rows})

        return packed.mapInPandas(run, "block_id long, frame_id long, n long, ll array<double>")

    def label(self, packed: DataFrame, how: str = "viterbi") -> DataFrame:
        """frame_id, state, loglik of new frames: viterbi (per block), greedy or argmax."""
        trans, k = self.log_trans(), self.k
        start = np.full(k, -np.log(max(k, 1)))

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("frame_id")
            ll = np.stack(pdf["ll"].to_numpy())
            if how == "viterbi":
                s = decode.viterbi_np(ll, trans, start)
            elif how == "argmax":
                s = ll.argmax(1)
            elif how == "greedy":
                s = np.empty(len(ll), int)
                for t in range(len(ll)):
                    s[t] = (ll[t] + (trans[s[t - 1]] if t else start)).argmax()
            else:
                raise ValueError(f"unknown way {how}")
            return pd.DataFrame({"block_id": pdf["block_id"], "frame_id": pdf["frame_id"], "state": s, "loglik": ll[np.arange(len(ll)), s]})

        return self.state_emissions(packed).groupBy("block_id").applyInPandas(run, "block_id long, frame_id long, state int, loglik double")

    def predict_field(self, points: DataFrame) -> DataFrame:
        """points(..., state, x) with pred_mean and pred_var arrays, by the broadcast model."""
        fields = self.fields
        names = points.columns

        def run(batches):
            for pdf in batches:
                mean, var = [None] * len(pdf), [None] * len(pdf)
                state = pdf["state"].to_numpy()
                for k in np.unique(state):
                    rows = np.flatnonzero(state == k)
                    m, v = fields[int(k)].predict(np.stack(pdf["x"].iloc[rows].to_numpy()))
                    for r, a, b in zip(rows, m, v):
                        mean[r], var[r] = a.tolist(), b.tolist()
                yield pdf.assign(pred_mean=mean, pred_var=var)[[*names, "pred_mean", "pred_var"]]

        from pyspark.sql import types as T

        out = T.StructType([*points.schema.fields, T.StructField("pred_mean", T.ArrayType(T.DoubleType())), T.StructField("pred_var", T.ArrayType(T.DoubleType()))])
        return points.mapInPandas(run, out)

    def fields_table(self, spark: SparkSession) -> DataFrame:
        """state, knot_id, dim, mean, var."""
        rows = []
        for k, f in enumerate(self.fields):
            mean, var = f.at_knots()
            rows += [(k, i, j, float(mean[i, j]), float(var[i, j])) for i in range(mean.shape[0]) for j in range(mean.shape[1])]
        return spark.createDataFrame(rows, "state int, knot_id int, dim int, mean double, var double")

    def transitions_table(self, spark: SparkSession) -> DataFrame:
        n = self.transitions
        p = n / np.maximum(n.sum(1, keepdims=True), 1)
        return spark.createDataFrame([(i, j, int(n[i, j]), float(p[i, j])) for i in range(self.k) for j in range(self.k)], "i int, j int, n long, p double")

    def save(self, spark: SparkSession, path: str) -> None:
        head = {"ells": list(self.basis.ells), "kind": self.basis.kind, "noise": self.noise.tolist(), "conc": [self.conc.alpha, self.conc.beta, self.conc.gamma], "emission": self.emission}
        rows = [("head", 0, json.dumps(head), self.basis.z.tobytes(), self.transitions.astype(float).tobytes(), self.visits.astype(float).tobytes())]
        for k, f in enumerate(self.fields):
            rows.append(("field", k, json.dumps({"g": f.g, "amp": f.amp.tolist(), "n": int(f.n), "frames": int(f.frames), "yy": f.yy.tolist()}), f.gram.tobytes(), f.proj.tobytes(), b""))
        spark.createDataFrame(rows, "kind string, k int, head string, a binary, b binary, c binary").coalesce(1).write.mode("overwrite").parquet(f"{path}/model")
        if self.assignments is not None:
            self.assignments.write.mode("overwrite").partitionBy("block_id").parquet(f"{path}/assignments")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> FieldModel:
        rows = sorted(spark.read.parquet(f"{path}/model").collect(), key=lambda r: (r["kind"] != "head", r["k"]))
        h = json.loads(rows[0]["head"])
        dims = len(h["noise"])
        k = len(rows) - 1
        fs = [json.loads(r["head"]) for r in rows[1:]]
        m = int(np.sqrt(len(rows[1]["a"]) // 8)) if k else 0
        z = np.frombuffer(rows[0]["a"]).copy()
        basis = Basis(z.reshape(m, -1), tuple(h["ells"]), h["kind"])
        noise = np.array(h["noise"])
        fields = []
        for r, x in zip(rows[1:], fs):
            f = Field(basis, x["g"], np.array(x["amp"]), noise)
            f.gram, f.proj = np.frombuffer(r["a"]).reshape(m, m).copy(), np.frombuffer(r["b"]).reshape(m, dims).copy()
            f.yy, f.n, f.frames = np.array(x["yy"]), x["n"], x["frames"]
            fields.append(f)
        return cls(basis, noise, Concentrations(*h["conc"]), fields, np.frombuffer(rows[0]["b"]).reshape(k, k).copy(), np.frombuffer(rows[0]["c"]).copy(), h["emission"], spark.read.parquet(f"{path}/assignments") if _exists(spark, f"{path}/assignments") else None)


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return bool(p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p))


def _stats(frames: list[Frame], states: np.ndarray, thetas: list[tuple[int, np.ndarray]], basis: Basis, noise: np.ndarray) -> list[tuple]:
    """Additive statistics of a block's frames by state."""
    rows = []
    for k in np.unique(states):
        g, amp = thetas[int(k)]
        f = Field(basis, g, amp, noise)
        for t in np.flatnonzero(states == k):
            f.add(frames[t])
        rows.append((int(k), f.frames, f.n, f.yy.tolist(), f.gram.tobytes(), f.proj.tobytes()))
    return rows


def _sum_stats(pdf: pd.DataFrame) -> pd.DataFrame:
    gram = sum(np.frombuffer(x) for x in pdf["gram"])
    proj = sum(np.frombuffer(x) for x in pdf["proj"])
    return pd.DataFrame({"state": [int(pdf["state"].iloc[0])], "n_frames": [int(pdf["n_frames"].sum())], "n_obs": [int(pdf["n_obs"].sum())], "yy": [np.sum(pdf["yy"].to_list(), axis=0).tolist()], "gram": [gram.tobytes()], "proj": [proj.tobytes()]})


def _to_fields(rows: list, thetas: list[tuple[int, np.ndarray]], basis: Basis, noise: np.ndarray) -> list[Field]:
    fields = []
    by = {r["state"]: r for r in rows}
    for k, (g, amp) in enumerate(thetas):
        f = Field(basis, g, amp, noise)
        if k in by:
            r = by[k]
            f.gram, f.proj = np.frombuffer(r["gram"]).reshape(basis.m, basis.m).copy(), np.frombuffer(r["proj"]).reshape(basis.m, -1).copy()
            f.yy, f.n, f.frames = np.array(r["yy"]), r["n_obs"], r["n_frames"]
        fields.append(f)
    return fields


def state_stats(packed: DataFrame, labels: DataFrame, thetas: list, basis: Basis, noise: np.ndarray, dims: tuple[int, int]) -> list:
    """Per-state sums: partial ones per block, then two levels of adding; at most one row a state reaches the driver."""
    dx, dy = dims

    def run(points: pd.DataFrame, lab: pd.DataFrame) -> pd.DataFrame:
        state = dict(zip(lab["frame_id"], lab["state"]))
        frames = [Frame(int(t), unpack(x, dx), unpack(y, dy)) for t, x, y in zip(points["frame_id"], points["x"], points["y"])]
        rows = _stats(frames, np.array([state[f.frame_id] for f in frames]), thetas, basis, noise) if frames else []
        return pd.DataFrame(rows, columns=["state", "n_frames", "n_obs", "yy", "gram", "proj"]).assign(part=int(points["block_id"].iloc[0]) % 64 if len(points) else 0)

    parts = packed.groupBy("block_id").cogroup(labels.groupBy("block_id")).applyInPandas(run, STATS + ", part long")
    parts = parts.groupBy("state", "part").applyInPandas(lambda pdf: _sum_stats(pdf), STATS)
    return parts.groupBy("state").applyInPandas(_sum_stats, STATS).collect()


def polish(packed: DataFrame, labels: DataFrame, thetas: list, basis: Basis, noise: np.ndarray, conc: Concentrations, dims: tuple[int, int], l_max: int, tol: float, emission: str, reopt: bool = False, bits: DataFrame | None = None) -> tuple[DataFrame, list, list[Field], dict]:
    """Alternate most probable labels and field posteriors.

    labels(block_id, frame_id, state); bits(frame_id, oracle) of the first step. A round is two passes over the cached
    blocks: emissions with each block's max-plus product, then the path inside
    each block with the statistics of its states.
    """
    dx, dy = dims
    k = len(thetas)
    fields = _to_fields(state_stats(packed, labels, thetas, basis, noise, dims), thetas, basis, noise)
    info: dict = {"rounds": 0, "changed": []}
    for _ in range(l_max):
        if reopt:
            thetas = [(f.g, _best_amp(f)) for f in fields]
            fields = _to_fields([{"state": j, "gram": f.gram.tobytes(), "proj": f.proj.tobytes(), "yy": f.yy, "n_obs": f.n, "n_frames": f.frames} for j, f in enumerate(fields)], thetas, basis, noise)
        counts = transition_counts(labels, k)
        trans = smoothed_chain(counts, np.ones(k) if bits is None else oracle_visits(labels, bits, k), conc)
        start = np.full(k, -np.log(k))

        def forward(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("frame_id")
            frames = [Frame(int(t), unpack(x, dx), unpack(y, dy)) for t, x, y in zip(pdf["frame_id"], pdf["x"], pdf["y"])]
            ll = np.stack([emissions(f, fields, pick_kind(emission, f.n)) for f in frames])
            return pd.DataFrame({"block_id": [int(pdf["block_id"].iloc[0])], "ll": [ll.tobytes()], "product": [decode.block_product(ll, trans).tobytes()], "first": [decode.first_scores(ll, trans, start).tobytes()]})

        table = staged(packed.groupBy("block_id").applyInPandas(forward, "block_id long, ll binary, product binary, first binary"), "emissions")
        rows = sorted(table.drop("ll").collect(), key=lambda r: r["block_id"])  # K x K numbers a block
        entry, exits = decode.combine([np.frombuffer(r["product"]).reshape(k, k) for r in rows[1:]], np.frombuffer(rows[0]["first"]))
        edge = {r["block_id"]: (None if j == 0 else entry[j - 1], exits[j]) for j, r in enumerate(rows)}

        def back(points: pd.DataFrame, ems: pd.DataFrame) -> pd.DataFrame:
            points = points.sort_values("frame_id")
            b = int(points["block_id"].iloc[0])
            ll = np.frombuffer(ems["ll"].iloc[0]).reshape(-1, k)
            path = decode.block_backtrace(ll, trans, edge[b][0], start, edge[b][1])
            return pd.DataFrame({"block_id": b, "frame_id": points["frame_id"], "state": path.astype("int32"), "loglik": ll[np.arange(len(path)), path]})

        slim = packed.select("block_id", "frame_id")
        new = staged(slim.groupBy("block_id").cogroup(table.select("block_id", "ll").groupBy("block_id")).applyInPandas(back, "block_id long, frame_id long, state int, loglik double"), "labels")
        both = new.join(labels.select("frame_id", F.col("state").alias("was")), "frame_id").agg(F.avg((F.col("state") != F.col("was")).cast("double")).alias("c")).first()
        labels = new
        info["rounds"] += 1
        info["changed"].append(float(both["c"] or 0.0))
        used = sorted(r["state"] for r in labels.select("state").distinct().collect())
        if len(used) < k:  # fields that no frame uses any more go
            labels = _renumber(labels, used)
            thetas = [thetas[s] for s in used]
            k = len(used)
        elif both["c"] is not None and both["c"] <= tol:
            break
        fields = _to_fields(state_stats(packed, labels, thetas, basis, noise, dims), thetas, basis, noise)
    return labels, thetas, fields, info


def _best_amp(f: Field) -> np.ndarray:
    """Amplitudes that maximise the evidence of a field's own data, on a grid around the present ones."""
    out = f.amp.copy()
    for j in range(len(out)):
        best = (-np.inf, out[j])
        for s in np.linspace(-1.5, 1.5, 13):
            g = Field(f.basis, f.g, f.amp[j : j + 1] * np.exp(s), f.noise[j : j + 1])
            g.gram, g.proj, g.yy, g.n = f.gram, f.proj[:, j : j + 1], f.yy[j : j + 1], f.n
            best = max(best, (g.evidence(), float(g.amp[0])))
        out[j] = best[1]
    return out


def _renumber(labels: DataFrame, used: list[int]) -> DataFrame:
    m = F.create_map(*[F.lit(v) for k, s in enumerate(used) for v in (s, k)])
    return labels.withColumn("state", F.element_at(m, F.col("state")).cast("int"))


def transition_counts(labels: DataFrame, k: int) -> np.ndarray:
    """Steps inside blocks and from each block to the next, as a K x K array (an aggregate of at most K squared rows)."""
    w = W.partitionBy("block_id").orderBy("frame_id")
    inside = labels.select("state", F.lead("state").over(w).alias("j")).where("j is not null")
    ends = labels.groupBy("block_id").agg(F.max_by("state", "frame_id").alias("state"), F.min_by("state", "frame_id").alias("first"))
    edges = ends.select("state", F.col("block_id") + 1).toDF("state", "block_id").join(ends.select("block_id", F.col("first").alias("j")), "block_id").select("state", "j")
    rows = inside.union(edges).groupBy("state", "j").agg(F.count("*").alias("n")).collect()
    out = np.zeros((k, k))
    for r in rows:
        out[r["state"], r["j"]] = r["n"]
    return out


def oracle_visits(labels: DataFrame, bits: DataFrame, k: int) -> np.ndarray:
    """How often the oracle led to each state; a state was founded by it once at least."""
    rows = labels.join(bits.select("frame_id", "oracle"), "frame_id").groupBy("state").agg(F.sum("oracle").alias("m")).collect()
    out = np.ones(k)
    for r in rows:
        out[r["state"]] = max(r["m"] or 0, 1)
    return out


def fit(obs: DataFrame, cfg: FitConfig, packed: DataFrame | None = None, fits: DataFrame | None = None) -> FieldModel:
    """The full method on observations(frame_id, obs_id, x, y); packed and fits of an earlier run may be given again."""
    emission = cfg.emission2 or cfg.emission
    if emission == "exact":
        raise ValueError("exact fields serve the blocks only: name emission2, the density of the alternation and the model")
    clock: dict[str, float] = {}
    began = time.time()

    def lap(name: str) -> None:
        nonlocal began
        clock[name] = clock.get(name, 0.0) + time.time() - began
        began = time.time()

    if packed is None:
        packed = staged(pack(obs, cfg.m0), "packed")
    head = packed.agg(F.count("*").alias("t"), F.sum("n").alias("points"), F.countDistinct("block_id").alias("j")).first()
    one = packed.select("n", F.size("x").alias("sx"), F.size("y").alias("sy")).where("n > 0").first()
    dx, dy = one["sx"] // one["n"], one["sy"] // one["n"]
    blocks = int(head["j"])
    parts = max(1, min(blocks, int(packed.sparkSession.conf.get("spark.sql.shuffle.partitions")) * 4))
    # hash partitions by block stay known to the cache: later passes need no exchange of points
    packed = packed.repartition(parts, "block_id").persist()
    basis = Basis(cfg.knots, cfg.search.ells, cfg.search.kind)
    lap("pack")
    if fits is None:
        spread = packed if blocks >= 8 else packed.repartition(max(8, packed.sparkSession.sparkContext.defaultParallelism), "frame_id")
        fits = staged(fit_frame_gps(spread, (dx, dy), cfg.search), "fits")
    noise = np.array(cfg.noise or pooled_noise(fits, dy))
    pool = fits.agg(F.expr("mode(ell_id)").alias("g"), *[F.expr(f"percentile(amp[{j}], 0.5)").alias(f"a{j}") for j in range(dy)]).first()
    shared = (int(pool["g"]), tuple(float(pool[f"a{j}"]) for j in range(dy))) if pool["g"] is not None else (len(cfg.search.ells) // 2, (1.0,) * dy)
    lap("search")
    bc = BlockConfig(basis, noise, cfg.conc, (dx, dy), cfg.n0, cfg.emission, cfg.theta_policy, cfg.refine, cfg.keep_moves, cfg.sweeps, shared)
    done = staged(run_blocks(packed, fits, bc), "blocks")
    lap("blocks")
    comp = done.where("kind = 'field'").select("block_id", "local_state", "ell_id", "amp", "n_frames", "n_obs")
    sizes = comp.groupBy("block_id").agg(F.count("*").alias("k")).agg(F.max("k").alias("hi"), F.min("k").alias("lo"), F.sum("k").alias("all")).first()
    info: dict = {"components": int(sizes["all"]), "k_blocks": [int(sizes["lo"]), int(sizes["hi"])]}
    k_low, k_high = cfg.k_range or (int(sizes["hi"]), max(int(sizes["hi"]), int(sizes["all"]) - 1))
    local = done.where("kind = 'frame'").select("block_id", "frame_id", "local_state", "oracle")
    spark = packed.sparkSession
    if blocks == 1:
        mapping = comp.select("block_id", "local_state", F.col("local_state").alias("state"))
    elif int(sizes["all"]) * len(cfg.knots) * dy <= DRIVER_NUMBERS:
        rows = sorted(done.where("kind = 'field'").select("block_id", "local_state", "feature").collect(), key=lambda r: (r["block_id"], r["local_state"]))
        states, info["silhouette"] = merge_features(np.array([r["feature"] for r in rows]), k_low, k_high, cfg.seed)
        info["same_block_merges"] = len(rows) - len({(r["block_id"], int(s)) for r, s in zip(rows, states)})
        mapping = spark.createDataFrame([(r["block_id"], r["local_state"], int(s)) for r, s in zip(rows, states)], "block_id long, local_state int, state int")
    else:
        mapping, info["silhouette"] = merge_distributed(done.where("kind = 'field'"), k_low, k_high, cfg.seed)
    best = F.max_by(F.struct("ell_id", "amp"), F.struct("n_frames", F.negate("block_id"))).alias("theta")
    thetas = [(r["theta"]["ell_id"], np.array(r["theta"]["amp"])) for r in sorted(comp.join(mapping, ["block_id", "local_state"]).groupBy("state").agg(best).collect(), key=lambda r: r["state"])]
    labels = staged(local.join(mapping, ["block_id", "local_state"]), "merged")
    if cfg.guard and blocks > 1 and int(sizes["lo"]) == 1 and len(thetas) > 1:
        split = sum(f.evidence() for f in _to_fields(state_stats(packed, labels, thetas, basis, noise, (dx, dy)), thetas, basis, noise))
        single = labels.withColumn("state", F.lit(0))
        whole = _to_fields(state_stats(packed, single, thetas[:1], basis, noise, (dx, dy)), thetas[:1], basis, noise)[0].evidence()
        info["guard"] = [split, whole]
        if whole >= split:
            labels, thetas = single, thetas[:1]
    if cfg.guard and blocks > 1 and len(thetas) == int(sizes["all"]) - 1:
        # the least merge there is: by evidence, do its two components share a field at all?
        w = W.orderBy("block_id", "local_state")  # one row a component
        own = comp.select("block_id", "local_state", "ell_id", "amp", (F.row_number().over(w) - 1).alias("state")).persist()
        alone = [(r["ell_id"], np.array(r["amp"])) for r in sorted(own.collect(), key=lambda r: r["state"])]
        apart = staged(local.join(own.select("block_id", "local_state", "state"), ["block_id", "local_state"]), "apart")
        merged_ev = sum(f.evidence() for f in _to_fields(state_stats(packed, labels, thetas, basis, noise, (dx, dy)), thetas, basis, noise))
        apart_ev = sum(f.evidence() for f in _to_fields(state_stats(packed, apart, alone, basis, noise, (dx, dy)), alone, basis, noise))
        info["apart"] = [apart_ev, merged_ev]
        own.unpersist()
        if apart_ev > merged_ev:
            labels, thetas = apart, alone
    lap("merge")
    if cfg.polish:
        final, thetas, fields, more = polish(packed, labels.select("block_id", "frame_id", "state"), thetas, basis, noise, cfg.conc, (dx, dy), cfg.l_max, cfg.tol, emission, cfg.theta_policy == "reopt", local)
        info |= more
    else:
        final = labels.select("block_id", "frame_id", "state", F.lit(None).cast("double").alias("loglik"))
        fields = _to_fields(state_stats(packed, labels, thetas, basis, noise, (dx, dy)), thetas, basis, noise)
    k = len(thetas)
    trans = transition_counts(final, k)
    assigned = staged(local.join(final, ["block_id", "frame_id"]).select("block_id", "frame_id", "local_state", "oracle", "state", "loglik"), "assignments")
    lap("polish")
    clock["total"] = sum(clock.values())
    info |= {"frames": int(head["t"]), "points": int(head["points"] or 0), "noise": noise.tolist()}
    return FieldModel(basis, noise, cfg.conc, fields, trans, oracle_visits(final, local, k), emission, assigned, clock, info)


def tune_n0(obs: DataFrame, held_out: DataFrame, cfg: FitConfig, candidates: list[int]) -> tuple[int, dict[int, float]]:
    """n0 with the best log likelihood of held-out frames; the search over frames is made once."""
    from dataclasses import replace

    packed = staged(pack(obs, cfg.m0), "packed")
    test = staged(pack(held_out, cfg.m0), "held-out")
    one = packed.select("n", F.size("x").alias("sx"), F.size("y").alias("sy")).where("n > 0").first()
    fits = staged(fit_frame_gps(packed, (one["sx"] // one["n"], one["sy"] // one["n"]), cfg.search), "fits")
    scores = {n0: avg_loglik(fit(obs, replace(cfg, n0=n0), packed, fits), test) for n0 in candidates}
    return max(candidates, key=lambda n: (scores[n], -n)), scores


def avg_loglik(model: FieldModel, packed: DataFrame, per_point: bool = False) -> float:
    """Mean over frames of the log density under the decoded state (C7, C10); per point if asked."""
    rows = model.label(packed).join(packed.select("frame_id", "n"), "frame_id")
    r = rows.agg(F.sum("loglik").alias("s"), F.count("*").alias("t"), F.sum("n").alias("n")).first()
    return r["s"] / (r["n"] if per_point else r["t"])

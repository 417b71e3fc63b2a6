"""Streaming forms: event time, dedup, labels, pairs, and an online forward pass per zone.

A frame closes when the watermark passes its end; one greedy step then labels
it. Rows of closed frames are late and dropped by the watermark. Refinement is
a periodic batch over the closed frames.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from driftfields.operators.forward import frame_scores, make_frame, new_field, pick_kind
from driftfields.operators.gp import GpSearch, fit_frame
from driftfields.operators.ihmm import Concentrations, Counts, log0
from driftfields.operators.model import FieldModel
from driftfields.operators.sparse import Basis
from driftfields.operators.store import shared_root

#: Points of a frame from which a part is written to the state.
PART = 50_000
OUT = "zone string, frame_id long, state int, oracle int, is_new boolean, loglik double, n long"


@dataclass(frozen=True)
class OnlineSpec:
    knots: np.ndarray
    noise: tuple[float, ...]
    conc: Concentrations
    width: int  # of a frame, microseconds
    search: GpSearch = GpSearch()
    emission: str = "lowrank"


class OnlineBlock:
    """The forward pass of one zone, a frame at a time; small enough to live in a state store."""

    def __init__(self, spec: OnlineSpec):
        self.spec = spec
        self.counts, self.fields, self.last = Counts(), [], -1

    def step(self, frame_id: int, x: np.ndarray, y: np.ndarray) -> tuple[int, int, bool, float]:
        s = self.spec
        noise = np.array(s.noise)
        basis = self.fields[0].basis if self.fields else Basis(s.knots, s.search.ells, s.search.kind)
        g, amp = fit_frame(x, y, s.search)[:2] if len(x) >= s.search.n_min else (len(s.search.ells) // 2, np.ones(y.shape[1]))
        f = make_frame(basis, frame_id, x, y, g, amp, noise, s.emission)
        if self.last < 0:
            k, o, fresh, ll = self.counts.new_state(), 1, True, f.fresh
            self.counts.m[0] += 1
        else:
            plain, oracle, new = self.counts.step(self.last, s.conc)
            em = np.append(frame_scores(f, self.fields, pick_kind(s.emission, f.n)), f.fresh)
            k = int((np.append(log0(np.maximum(plain, oracle)), log0(new)) + em).argmax())
            ll, fresh, o = float(em[k]), k == self.counts.k, 1
            if fresh:
                self.counts.new_state()
            else:
                o = int(oracle[k] > plain[k])
            self.counts.record(self.last, k, bool(o))
        if fresh:
            self.fields.append(new_field(basis, f, noise, s.emission, None))
        self.fields[k].add(f)
        self.last = k
        return k, o, fresh, ll

    def dump(self) -> bytes:
        fields = [(f.g, f.amp, f.gram.astype(np.float64), f.proj, f.yy, f.n, f.frames) for f in self.fields]
        return pickle.dumps((self.counts.n, self.counts.m, self.counts.k, self.last, fields))

    @classmethod
    def load(cls, spec: OnlineSpec, data: bytes) -> OnlineBlock:
        out = cls(spec)
        n, m, k, out.last, fields = pickle.loads(data)
        out.counts.n, out.counts.m, out.counts.k = n, m, k
        from driftfields.operators.sparse import Field

        basis = Basis(spec.knots, spec.search.ells, spec.search.kind)
        for g, amp, gram, proj, yy, count, frames in fields:
            f = Field(basis, g, amp, np.array(spec.noise))
            f.gram, f.proj, f.yy, f.n, f.frames = gram, proj, yy, count, frames
            out.fields.append(f)
        return out


def with_event_time(df: DataFrame, ts: str, delay: str) -> DataFrame:
    """ts as TIMESTAMP (a watermark needs one with a zone) with a watermark."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def dedup(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicatesWithinWatermark(keys)


def stream_pairs(left: DataFrame, right: DataFrame, key: str, ts_left: str, ts_right: str, within: str) -> DataFrame:
    """Interval join of two streams with watermarks: right rows at most ``within`` after the left one."""
    a, b = left.alias("a"), right.alias("b")
    cond = (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col(f"b.{ts_right}") >= F.col(f"a.{ts_left}")) & (F.col(f"b.{ts_right}") <= F.col(f"a.{ts_left}") + F.expr(f"interval {within}"))
    return a.join(b, cond)


def stream_label(frames: DataFrame, model: FieldModel) -> DataFrame:
    """Labels of packed frames (batch or stream) by the broadcast model, each by itself."""
    ll = model.state_emissions(frames)
    return ll.select("frame_id", (F.array_position("ll", F.array_max("ll")) - 1).cast("int").alias("state"), F.array_max("ll").alias("loglik"))


def stream_outliers(points: DataFrame, model: FieldModel, cut: float) -> DataFrame:
    """points(state, x, y, ...) whose deviation from their field passes cut."""
    noise = F.array(*[F.lit(float(v)) for v in model.noise])
    p = model.predict_field(points)
    d = F.zip_with(F.zip_with("y", "pred_mean", lambda a, b: (a - b) * (a - b)), F.zip_with(noise, "pred_var", lambda a, b: a + b), lambda a, b: a / b)
    return p.withColumn("score", F.aggregate(d, F.lit(0.0), lambda s, v: s + v)).where(F.col("score") > cut)


def _joined(parts: list[tuple]) -> tuple:
    return parts[0] if len(parts) == 1 else tuple(np.concatenate(q) for q in zip(*parts))


def _close(block: OnlineBlock, buffer: dict[int, list], upto: int | None, zone: str) -> list[tuple]:
    """Steps over the buffered frames that end at or before upto (all if None)."""
    width, rows = block.spec.width, []
    for t in sorted(buffer):
        if upto is not None and (t + 1) * width > upto:
            break
        ids, x, y = _joined(buffer.pop(t))
        order = np.lexsort((*y.T[::-1], *x.T[::-1], ids))
        k, o, new, ll = block.step(t, x[order], y[order])
        rows.append((zone, t, k, o, new, ll, len(ids)))
    return rows


def _frame(rows: list[tuple]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=["zone", "frame_id", "state", "oracle", "is_new", "loglik", "n"])


def _buffer(buffer: dict[int, list], pdf: pd.DataFrame) -> None:
    """Adds the points of each frame as arrays of obs_id, x and y."""
    if not len(pdf):
        return
    ids, x, y = pdf["obs_id"].to_numpy(), np.stack(pdf["x"].to_numpy()), np.stack(pdf["y"].to_numpy())
    t = pdf["bucket"].to_numpy()
    order = np.argsort(t, kind="stable")
    frames, first = np.unique(t[order], return_index=True)
    for frame, rows in zip(frames.tolist(), np.split(order, first[1:])):
        buffer.setdefault(frame, []).append((ids[rows], x[rows], y[rows]))


def online_fit(stream: DataFrame, spec: OnlineSpec) -> DataFrame:
    """stream(zone, ts with watermark, bucket, obs_id, x, y) -> a row for each closed frame, by applyInPandasWithState."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        block, buffer = OnlineBlock(spec), {}
        if state.exists:
            data, held = state.get
            block, buffer = OnlineBlock.load(spec, data), pickle.loads(held)
        if not state.hasTimedOut:
            for pdf in batches:
                _buffer(buffer, pdf)
        mark = state.getCurrentWatermarkMs() * 1000
        rows = _close(block, buffer, mark, key[0]) if mark > 0 else []
        for t in buffer:
            buffer[t] = [_joined(buffer[t])]
        state.update((block.dump(), pickle.dumps(buffer)))
        if buffer:
            state.setTimeoutTimestamp(max(mark // 1000 + 1, (min(buffer) + 1) * spec.width // 1000))
        yield _frame(rows)

    return stream.groupBy("zone").applyInPandasWithState(run, OUT, "model binary, buffer binary", "append", GroupStateTimeout.EventTimeTimeout)


def online_processor(spec: OnlineSpec):
    """The same as a processor for transformWithStateInPandas (needs the RocksDB state store): model and points are separate states.

    A frame's points lie in parts that are written once; parts has their number.
    """
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class Online(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.handle = handle
            self.model = handle.getValueState("model", "data binary")
            self.parts = handle.getMapState("parts", "bucket long", "n long")
            self.points = handle.getMapState("points", "bucket long, part long", "data binary")

        def put(self, t: int, held: list[tuple]) -> None:
            n = 0
            if self.parts.containsKey((t,)):
                n = int(self.parts.getValue((t,))[0])
            else:
                self.handle.registerTimer((t + 1) * spec.width // 1000)
            self.points.updateValue((t, n), (pickle.dumps(_joined(held)),))
            self.parts.updateValue((t,), (n + 1,))

        def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
            held: dict[int, list] = {}
            for pdf in rows:
                _buffer(held, pdf)
                for t in [t for t, parts in held.items() if sum(len(q[0]) for q in parts) >= PART]:
                    self.put(t, held.pop(t))
            for t, parts in held.items():
                self.put(t, parts)
            yield _frame([])

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
            upto = expiredTimerInfo.getExpiryTimeInMs() * 1000
            block = OnlineBlock.load(spec, bytes(self.model.get()[0])) if self.model.exists() else OnlineBlock(spec)
            buffer = {}
            for (t,) in list(self.parts.keys()):
                if (t + 1) * spec.width <= upto:
                    n = int(self.parts.getValue((t,))[0])
                    buffer[int(t)] = [pickle.loads(self.points.getValue((t, p))[0]) for p in range(n)]
                    for p in range(n):
                        self.points.removeKey((t, p))
                    self.parts.removeKey((t,))
            rows = _close(block, buffer, None, key[0])
            self.model.update((block.dump(),))
            yield _frame(rows)

        def close(self) -> None:
            pass

    return Online()


def online_fit_stateful(stream: DataFrame, spec: OnlineSpec) -> DataFrame:
    return stream.groupBy("zone").transformWithStateInPandas(online_processor(spec), OUT, "Append", "EventTime")


def run_to_table(query: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now into Parquet in the shared folder; the table."""
    spark: SparkSession = query.sparkSession
    base = f"{shared_root(spark)}/stream-{name}-{uuid.uuid4().hex}"
    q = query.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(query.schema).parquet(f"{base}/out")

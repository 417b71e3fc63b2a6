"""Simulated frames as a Spark data source, batch and stream: format("driftsim")."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from driftfields.functions.portable import WAVES

SCHEMA = "frame_id bigint, obs_id bigint, x double, y double, state int"


class Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def frame_rows(t: int, n: int, noise: float, seed: int, dwell: int) -> Iterator[tuple]:
    state = int(np.random.default_rng([seed, (t - 1) // dwell]).integers(len(WAVES)))
    rng = np.random.default_rng([seed, 1_000_003, t])
    a, w, p = WAVES[state]
    for i, x in enumerate(rng.uniform(0, 1, n).tolist()):
        yield t, t * 1_000_000 + i, x, float(a * np.sin(2 * np.pi * w * x + p) + noise**0.5 * rng.standard_normal()), state


class Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.frames, self.n = int(options.get("frames", 100)), int(options.get("n", 50))
        self.noise, self.seed, self.dwell = float(options.get("noise", 1.0)), int(options.get("seed", 0)), int(options.get("dwell", 8))
        self.parts = int(options.get("parts", 8))

    def partitions(self):
        step = max(1, -(-self.frames // self.parts))
        return [Part(a, min(a + step - 1, self.frames)) for a in range(1, self.frames + 1, step)]

    def read(self, partition):
        for t in range(partition.first, partition.last + 1):
            yield from frame_rows(t, self.n, self.noise, self.seed, self.dwell)


class StreamReader(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.r = Reader(options)
        self.step = int(options.get("perbatch", 10))

    def initialOffset(self):
        return {"frame": 0}

    def read(self, start):
        end = min(start["frame"] + self.step, self.r.frames)
        return self.readBetweenOffsets(start, {"frame": end}), {"frame": end}

    def readBetweenOffsets(self, start, end):
        return iter([row for t in range(start["frame"] + 1, end["frame"] + 1) for row in frame_rows(t, self.r.n, self.r.noise, self.r.seed, self.r.dwell)])

    def commit(self, end):
        pass


class DriftSim(DataSource):
    @classmethod
    def name(cls):
        return "driftsim"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(self.options)

    def simpleStreamReader(self, schema):
        return StreamReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(DriftSim)

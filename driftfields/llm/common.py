"""Helpers shared by the corpus operators: word rules, hashing, sorted count runs, saved tables."""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession

#: Only used where the session names no shared folder (single-machine runs and tests).
LOCAL_CHECKPOINTS = "/tmp/checkpoints/driftfields"


def words(text: str | None) -> list[bytes]:
    """Maximal runs outside ``[\\x20\\x09-\\x0D]`` as UTF-8; bytes.split() has exactly this white space."""
    return (text or "").encode("utf-8", "surrogatepass").split()


def lower_words(text: str | None) -> list[bytes]:
    """As words(), A-Z lower-cased and no other letter (bytes.lower() is ASCII only)."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


class WordHashes(dict):
    """word -> 64-bit hash (as signed integer), remembered within a bound."""

    def __init__(self, most: int = 300_000):
        super().__init__()
        self.most = most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        h = xxhash.xxh3_64_intdigest(word)
        h = self[word] = h - (1 << 64) if h >> 63 else h
        return h

    def of(self, some: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, some), dtype=np.int64, count=len(some)).view(np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of uint64 values."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def checkpoint_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else (single machine only) a local one."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root and sc._jsc.sc().getCheckpointDir().isDefined():
        root = sc._jsc.sc().getCheckpointDir().get()
    if not root:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = LOCAL_CHECKPOINTS
    return root.rstrip("/")


_SAVED: list[str] = []


def saved(df: DataFrame, what: str, codec: str = "snappy") -> DataFrame:
    """df written as Parquet in the shared folder and read again: survives lost executors, cuts the lineage."""
    spark = df.sparkSession
    path = f"{checkpoint_root(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.option("compression", codec).parquet(path)
    _SAVED.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._saved_at = path
    return out


def _delete(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return bool(p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True))


def forget(*tables: DataFrame) -> None:
    """Delete tables of saved() that nothing will read again."""
    for t in tables:
        if t._saved_at in _SAVED:
            _SAVED.remove(t._saved_at)
        _delete(t.sparkSession, t._saved_at)


@contextmanager
def collecting() -> Iterator[list[str]]:
    """The paths that saved() writes inside and that are still there at the end."""
    before = set(_SAVED)
    mine: list[str] = []
    yield mine
    mine += [p for p in _SAVED if p not in before]


def release(spark: SparkSession, paths: list[str]) -> None:
    """Delete saved tables by path."""
    for p in paths:
        if p in _SAVED:
            _SAVED.remove(p)
            _delete(spark, p)


def clear_saved(spark: SparkSession) -> int:
    """Delete every table that saved() wrote in this process; call it when results are consumed."""
    n = 0
    while _SAVED:
        n += _delete(spark, _SAVED.pop())
    return n


def local_path(path: str) -> str | None:
    """The path as an operating-system path, or None if it is in another kind of store."""
    if path.startswith("file:"):
        return "/" + path[5:].lstrip("/")
    return path if re.match("/", path) else None


def pack_sorted(keys: np.ndarray) -> bytes:
    """Sorted uint64 keys as a first value and bit-packed gaps (one width per 256 keys)."""
    n = len(keys)
    if not n:
        return b""
    gaps = np.empty(n, np.uint64)
    gaps[0] = keys[0]
    gaps[1:] = keys[1:] - keys[:-1]
    raw = gaps.view(np.uint8).reshape(n, 8)  # little endian
    out, widths = [], bytearray()
    blocks = -(-n // 256)
    top = np.maximum.reduceat(gaps, np.arange(0, n, 256))
    width = np.zeros(blocks, np.int64)
    for b in range(1, 9):
        width[top >= np.uint64(1) << np.uint64(8 * (b - 1))] = b
    width[0] = 8
    each = np.repeat(width, 256)[:n]
    keep = np.arange(8)[None, :] < each[:, None]
    widths.extend(width.astype(np.uint8).tobytes())
    out.append(raw[keep].tobytes())
    return n.to_bytes(8, "little") + bytes(widths) + b"".join(out)


def unpack_sorted(data: bytes) -> np.ndarray:
    """The inverse of pack_sorted()."""
    if not data:
        return np.empty(0, np.uint64)
    n = int.from_bytes(data[:8], "little")
    blocks = -(-n // 256)
    width = np.frombuffer(data, np.uint8, blocks, 8).astype(np.int64)
    each = np.repeat(width, 256)[:n]
    raw = np.zeros((n, 8), np.uint8)
    raw[np.arange(8)[None, :] < each[:, None]] = np.frombuffer(data, np.uint8, -1, 8 + blocks)
    return np.cumsum(raw.reshape(-1).view(np.uint64), dtype=np.uint64)


def pack_counts(counts: np.ndarray) -> bytes:
    """Positive counts: one byte each, 255 standing for an entry of the list of large ones behind."""
    small = np.where(counts < 255, counts, 255).astype(np.uint8)
    return small.tobytes() + counts[counts >= 255].astype(np.int64).tobytes()


def unpack_counts(data: bytes, n: int) -> np.ndarray:
    out = np.frombuffer(data, np.uint8, n).astype(np.int64)
    big = np.frombuffer(data, np.uint8, -1, n).tobytes()
    out[out == 255] = np.frombuffer(big, np.int64)
    return out


def merged(keys: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, sorted, with their summed counts (1 each if none are given)."""
    if not len(keys):
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    if counts is None:
        keys = np.sort(keys)
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        return keys[first], np.diff(np.append(first, len(keys)))
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    return keys[first], np.add.reduceat(counts, first)


class Run:
    """A task's growing multiset of uint64 keys, kept as distinct sorted keys with counts."""

    def __init__(self, flush_at: int = 500_000):
        self.parts: list[np.ndarray] = []
        self.size, self.flush_at = 0, flush_at
        self.keys, self.counts = np.empty(0, np.uint64), np.empty(0, np.int64)

    def add(self, keys: np.ndarray) -> None:
        self.parts.append(keys)
        self.size += len(keys)
        if self.size >= self.flush_at:
            self.flush()

    def flush(self) -> None:
        if self.parts:
            k, c = merged(np.concatenate(self.parts))
            self.keys, self.counts = merged(np.concatenate((self.keys, k)), np.concatenate((self.counts, c))) if len(self.keys) else (k, c)
            self.parts, self.size = [], 0


RUN_SCHEMA = "shard int, keys binary, counts binary"


def run_batches(run: Run, bounds: np.ndarray) -> Iterator[pa.RecordBatch]:
    """The run cut at bounds (sorted lower limits of the shards but the first), a row for each shard that has keys."""
    run.flush()
    cut = np.concatenate(([0], np.searchsorted(run.keys, bounds), [len(run.keys)]))
    rows = [(s, pack_sorted(run.keys[a:b]), pack_counts(run.counts[a:b])) for s, (a, b) in enumerate(zip(cut[:-1], cut[1:])) if a < b]
    if rows:
        s, k, c = zip(*rows)
        yield pa.RecordBatch.from_arrays([pa.array(s, pa.int32()), pa.array(k, pa.binary()), pa.array(c, pa.binary())], ["shard", "keys", "counts"])


def merge_rows(keys: Iterable[bytes], counts: Iterable[bytes]) -> tuple[np.ndarray, np.ndarray]:
    ks = [unpack_sorted(k) for k in keys]
    cs = [unpack_counts(c, len(k)) for k, c in zip(ks, counts)]
    return merged(np.concatenate(ks), np.concatenate(cs)) if ks else merged(np.empty(0, np.uint64))


def column(batch: pa.RecordBatch, name: str) -> list:
    return batch.column(batch.schema.get_field_index(name)).to_pylist()


def texts_of(batch: pa.RecordBatch, name: str = "text") -> Iterator[str | None]:
    """The texts one at a time, without a list of all of them."""
    for x in batch.column(batch.schema.get_field_index(name)):
        yield x.as_py()


def thin(batches: Iterator[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """The batches in smaller ones, so that what is made from one stays small."""
    for b in batches:
        for k in range(0, b.num_rows, rows):
            yield b.slice(k, rows)


def shards_for(units: int, each: int, least: int = 1) -> int:
    return max(least, -(-units // each))

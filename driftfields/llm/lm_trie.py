"""N-gram language model in an Elias-Fano trie, trained and queried at scale.

Tokens: words outside ``[\\x20\\x09-\\x0D]`` with A-Z lower-cased, then one end.

Levels. Level 1 holds the sorted 64-bit hashes of the training words; a word's
rank is its id. Level k holds, for every (context node of level k-1, word id)
that occurs, the key ``node * (V + 2) + id`` in one monotone sequence: a
context's children are a contiguous range, found by the context's own number.
A node is its rank, which is the context number of the next level. Beside each
key lie two 16-bit logarithms: of its discounted relative frequency, and of the
weight that the next level gives to the order below after this node.

Smoothing: absolute discounts for counts 1, 2 and 3+ from counts of counts,
interpolated with the next lower order when a text is read, so that one look-up
a level gives all that the token and its successor need. The lowest order is
relative frequency, less the Good-Turing share n1/N, which is the probability of
an unknown token; probabilities of all known tokens and "unknown" add to one.

Texts are read once: tasks number their distinct words and keep texts as such
numbers, in chunks of a bounded vocabulary, whose words get their ids, counts
and weights in one look-up a chunk. Counting sends sorted distinct keys with
counts as packed runs to range shards. Shard limits follow the words' ids
(uniform, as ranks of hashes); contexts with more than a shard's share are split
inside, so a hot word's children spread. Shards are merged, written to the
shared folder and mapped by the scoring tasks, which look up a slice of a
million tokens at a time, each shard once a slice, and keep a bounded number of
shards open. No array of the corpus passes the driver; it sees one row of totals
per shard.

Null text: only the end. A very long text is one slice of its own, so its ids
must fit a task's memory. Every row is scored, repeated rows too; without
training rows every token is unknown with probability one. An empty table gives
no rows; null doc_ids are never trained on. Other columns are not read. Two words
with one 64-bit hash would count as one (chance below 1e-6 for a million words).
"""

from __future__ import annotations

import json
import uuid
from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftfields.llm import elias_fano
from driftfields.llm.common import Run, checkpoint_root, column, forget, lower_words, merge_rows, run_batches, saved, texts_of, thin
from driftfields.llm.shared_files import drop_arrays, make_folder, mapped, put_array

_U = np.uint64
#: Tokens of a shard of keys on average.
SHARD_KEYS = 2_000_000
STEP = 1 / 2048  # of a log10
#: 10 ** -(code * STEP)
_VALUE = 10.0 ** (-STEP * np.arange(1 << 16))
SLICE_TOKENS = 1_000_000
#: Distinct words of a chunk.
CHUNK_WORDS = 300_000
#: Keys that a counting task sorts at a time, and how many distinct ones it holds before it sends them on.
SORTED_KEYS, RUN_KEYS = 2_000_000, 1_000_000
#: Files that a task keeps mapped.
OPEN_FILES = 600
END = 0  # local number of a text's end


def _code(p: np.ndarray) -> np.ndarray:
    return np.clip(np.rint(-np.log10(p) / STEP), 0, 65535).astype(np.uint16)


def discounts(n: list[int]) -> list[float]:
    """For counts 1, 2 and 3 or more, from the numbers of keys that occur 1 to 4 times."""
    y = n[0] / (n[0] + 2 * n[1]) if n[0] else 0.5
    out = []
    for k in (1, 2, 3):
        d = k - (k + 1) * y * n[k] / n[k - 1] if n[k - 1] else k * 0.5
        out.append(min(max(d, 0.1 * k), k - 0.05))
    return out


def _write_keys(root: str, level: int, shard: int, keys: np.ndarray) -> None:
    """One file: the sizes of the Elias-Fano arrays, and these."""
    parts = [np.ascontiguousarray(x).view(_U) for x in elias_fano.build(keys).values()]
    put_array(root, f"{level}-{shard}-keys", np.concatenate([np.array([len(x) for x in parts], _U), *parts]))


def _keys(root: str, level: int, shard: int) -> elias_fano.EliasFano:
    a = mapped(root, f"{level}-{shard}-keys")
    n = len(elias_fano.ARRAYS)
    at = np.concatenate(([n], n + np.cumsum(a[:n].astype(np.int64))))
    arrays = [a[x:y] for x, y in zip(at[:-1], at[1:])]
    arrays[-1] = arrays[-1].view(np.int64)
    return elias_fano.EliasFano(dict(zip(elias_fano.ARRAYS, arrays)))


def _narrow(c: np.ndarray) -> np.ndarray:
    return c.astype(np.min_scalar_type(int(c.max(initial=0))))


class Trie:
    """The mapped levels of a model."""

    def __init__(self, root: str):
        self.root = root
        m = json.loads(bytes(mapped(root, "meta")))
        self.total, self.types, self.words, self.ends = m["total"], m["types"], m["words"], m["ends"]
        self.end, self.start, self.radix = self.words, self.words + 1, self.words + 2
        self.order, self.unknown = m["order"], m["unknown"]
        self.levels = {int(k): v for k, v in m["levels"].items()}
        self.limits = {k: np.array(v["bounds"], _U) for k, v in self.levels.items()}
        self.offsets = {k: np.array(v["offsets"], np.int64) for k, v in self.levels.items()}
        self.present = {k: set(v["present"]) for k, v in self.levels.items()}
        self._open: OrderedDict = OrderedDict()

    def _held(self, key: tuple, make):
        if key in self._open:
            self._open.move_to_end(key)
        else:
            if len(self._open) >= OPEN_FILES:
                self._open.popitem(last=False)
            self._open[key] = make()
        return self._open[key]

    def part(self, level: int, shard: int) -> elias_fano.EliasFano:
        """Keys of a shard."""
        return self._held((level, shard), lambda: _keys(self.root, level, shard))

    def beside(self, level: int, shard: int, what: str) -> np.ndarray:
        """count (level 1), own: codes of discounted frequencies, back: codes of the weights after the nodes."""
        return self._held((level, shard, what), lambda: mapped(self.root, f"{level}-{shard}-{what}"))

    def _by_shard(self, level: int, s: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        order = np.argsort(s.astype(np.uint16) if len(self.offsets[level]) < 1 << 16 else s, kind="stable")
        cut = np.flatnonzero(np.concatenate(([True], np.diff(s[order]) != 0, [True]))) if len(s) else np.zeros(1, int)
        for a, b in zip(cut[:-1], cut[1:]):
            k = int(s[order[a]])
            if k in self.present[level]:
                yield k, order[a:b]

    def word_ids(self, hashes: np.ndarray) -> np.ndarray:
        """Ids of words by hash, -1 for unknown ones."""
        ids = np.full(len(hashes), -1, np.int64)
        for s, rows in self._by_shard(1, np.searchsorted(self.limits[1], hashes, side="right")):
            at = self.part(1, s).find(hashes[rows])
            hit = at >= 0
            ids[rows[hit]] = at[hit] + self.offsets[1][s]
        return ids

    def _beside_words(self, ids: np.ndarray, what: str, out: np.ndarray) -> np.ndarray:
        rows = np.flatnonzero(ids >= 0)
        shard = np.searchsorted(self.offsets[1], ids[rows], side="right") - 1
        for s in np.unique(shard):
            own = rows[shard == s]
            out[own] = self.beside(1, int(s), what)[ids[own] - self.offsets[1][s]]
        return out

    def word_counts(self, ids: np.ndarray) -> np.ndarray:
        """Training counts of words and of the end."""
        out = self._beside_words(np.where(ids < self.words, ids, -1), "count", np.zeros(len(ids), np.int64))
        out[ids == self.end] = self.ends
        return out

    def word_weights(self, ids: np.ndarray) -> np.ndarray:
        """Weights of the lowest order after words (1 where nothing follows them)."""
        return _VALUE[self._beside_words(ids, "back", np.zeros(len(ids), np.int64))] if 2 in self.levels else np.ones(len(ids))

    def find(self, level: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(node or -1, discounted frequency, weight after the node) of keys."""
        node, own, back = np.full(len(keys), -1, np.int64), np.zeros(len(keys)), np.ones(len(keys))
        for s, rows in self._by_shard(level, np.searchsorted(self.limits[level], keys, side="right")):
            at = self.part(level, s).find(keys[rows])
            hit = np.flatnonzero(at >= 0)
            at, rows = at[hit], rows[hit]
            node[rows] = at + self.offsets[level][s]
            own[rows] = _VALUE[self.beside(level, s, "own")[at]]
            if level + 1 in self.levels:
                back[rows] = _VALUE[self.beside(level, s, "back")[at]]
        return node, own, back

    def unigram(self, counts: np.ndarray) -> np.ndarray:
        """Probability by training count."""
        return np.where(counts > 0, counts / max(self.total, 1) * (1 - self.unknown), self.unknown)


class Chunk:
    """Ids, counts, lowest probabilities and weights by the local numbers of a chunk's words."""

    def __init__(self, trie: Trie, name: str, scoring: bool):
        self.name = name
        self.ids = mapped(trie.root, f"ids-{name}").astype(np.int64)
        if scoring:
            self.counts = trie.word_counts(self.ids)
            self.low, self.weight = trie.unigram(self.counts), trie.word_weights(self.ids)


class Slice:
    """Some texts of a chunk: doc_ids, held_out, the local numbers of their tokens (ends included), where each text begins."""

    def __init__(self, chunk: Chunk, rows: list[tuple[pa.Array, pa.Array]], local: list[np.ndarray], lens: list[np.ndarray]):
        self.chunk = chunk
        self.doc, self.held = (pa.chunked_array([r[k] for r in rows]).combine_chunks() for k in (0, 1))
        words = np.concatenate(lens)
        ends = np.cumsum(words + 1)
        self.starts = ends - words - 1
        self.local = np.full(int(ends[-1]), END, np.int64)
        inner = np.ones(len(self.local), bool)
        inner[ends - 1] = False
        self.local[inner] = np.concatenate(local)

    def before(self, of: np.ndarray, first) -> np.ndarray:
        """The values of the tokens before, first for a text's first token."""
        out = np.empty_like(of)
        out[1:] = of[:-1]
        out[self.starts] = first
        return out


def slices(batches: Iterator[pa.RecordBatch], trie: Trie, scoring: bool) -> Iterator[Slice]:
    """Slices of about SLICE_TOKENS tokens of rows (chunk, doc_id, held_out, ids), each of one chunk."""
    chunk, rows, local, lens, n = None, [], [], [], 0
    for b in batches:
        col = lambda c, b=b: b.column(b.schema.get_field_index(c))
        names, lists = col("chunk").to_pylist(), col("ids")
        offsets = lists.offsets.to_numpy().astype(np.int64)
        values = lists.values.to_numpy()
        at = 0
        while at < len(names):
            # rows of one chunk, up to the end of a slice
            room = int(np.searchsorted(offsets, offsets[at] + max(SLICE_TOKENS - n, 1), side="left"))
            to = next((k for k in range(at + 1, len(names)) if names[k] != names[at]), len(names))
            to = max(at + 1, min(to, room))
            if chunk is None or chunk.name != names[at]:
                if n:
                    yield Slice(chunk, rows, local, lens)
                    rows, local, lens, n = [], [], [], 0
                chunk = Chunk(trie, names[at], scoring)
            rows.append((col("doc_id").slice(at, to - at), col("held_out").slice(at, to - at)))
            local.append(values[offsets[at] : offsets[to]])
            lens.append(np.diff(offsets[at : to + 1]))
            n += int(offsets[to] - offsets[at]) + to - at
            at = to
            if n >= SLICE_TOKENS:
                yield Slice(chunk, rows, local, lens)
                rows, local, lens, n = [], [], [], 0
    if n:
        yield Slice(chunk, rows, local, lens)


def contexts(trie: Trie, s: Slice, upto: int, p: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray | None]:
    """(context numbers of level upto + 1 before each token, probabilities by the levels up to upto).

    p: those of the lowest order; None leaves probabilities out.
    """
    ids = s.chunk.ids[s.local]
    ctx = s.before(ids, trie.start)
    weight = None
    if p is not None:
        weight = s.before(s.chunk.weight[s.local], trie.word_weights(np.array([trie.start]))[0])
    for level in range(2, upto + 1):
        ok = np.flatnonzero((ctx >= 0) & (ids >= 0))
        node, own, back = np.full(len(ids), -1, np.int64), np.zeros(len(ids)), np.ones(len(ids))
        node[ok], own[ok], back[ok] = trie.find(level, ctx[ok].astype(_U) * _U(trie.radix) + ids[ok].astype(_U))
        if p is not None:
            p = own + weight * p
            weight = s.before(back, 1.0)
        ctx = s.before(node, -1)
    return ctx, p


_TRIES: dict[str, Trie] = {}


def opened(root: str, stage: int = 0) -> Trie:
    """The model under root; stage keeps a model that has grown by a level apart."""
    key = f"{root}#{stage}"
    if key not in _TRIES:
        _TRIES.clear()
        _TRIES[key] = Trie(root)
    return _TRIES[key]


def _write_meta(root: str, meta: dict) -> None:
    put_array(root, "meta", np.frombuffer(json.dumps(meta).encode(), np.uint8))


class _Numbers(dict):
    """word -> local number, from 1 on."""

    def __missing__(self, word: bytes) -> int:
        k = self[word] = len(self) + 1
        return k


TOKENS = "chunk string, doc_id long, held_out boolean, ids array<int>, shard int, keys binary, counts binary"


def _read(docs: DataFrame, root: str, bounds: np.ndarray | None) -> DataFrame:
    """Texts as local numbers (chunk, doc_id, held_out, ids), the chunks' words written under root.

    bounds: also runs (shard, keys, counts) of the words of rows that are not held
    out, and their number of texts as a run of shard -1.
    """

    def doc_rows(name: str, b: pa.RecordBatch, flat: list, lens: list[int]) -> pa.RecordBatch:
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(lens))), pa.int32()), pa.array(np.concatenate(flat) if flat else np.empty(0, np.int32), pa.int32()))
        n = len(lens)
        cols = [pa.array([name] * n), b.column(b.schema.get_field_index("doc_id")), b.column(b.schema.get_field_index("held_out")), lists, pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary()), pa.nulls(n, pa.binary())]
        return pa.RecordBatch.from_arrays(cols, [x.split()[0] for x in TOKENS.split(", ")])

    def run_rows(b: pa.RecordBatch) -> pa.RecordBatch:
        n = b.num_rows
        cols = [pa.nulls(n, pa.string()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.bool_()), pa.nulls(n, pa.list_(pa.int32())), *(b.column(k) for k in range(3))]
        return pa.RecordBatch.from_arrays(cols, [x.split()[0] for x in TOKENS.split(", ")])

    def run(batches):
        task = TaskContext.get()
        # attempts may see rows in another order, so each has chunks of its own
        names = (f"{task.partitionId()}-{task.taskAttemptId()}-{k}" for k in range(1 << 62))
        name, numbers, times, ends = next(names), _Numbers(), np.zeros(1, np.int64), 0

        def close():
            hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, numbers), _U, len(numbers))
            put_array(root, f"words-{name}", hashes)
            if bounds is not None:
                n = np.zeros(len(numbers), np.int64)
                m = min(len(n), len(times) - 1)
                n[:m] = times[1 : m + 1]
                order = np.argsort(hashes)
                order = order[n[order] > 0]
                r = Run()
                r.keys, r.counts = hashes[order], n[order]
                yield from map(run_rows, run_batches(r, bounds))

        for b in thin(batches):
            held = column(b, "held_out")
            flat, lens = [], []
            for text in texts_of(b):
                w = lower_words(text)
                lens.append(len(w))
                flat.append(np.fromiter(map(numbers.__getitem__, w), np.int32, len(w)))
            if bounds is not None:
                seen = [x for x, h in zip(flat, held) if h is False]
                ends += len(seen)
                n = np.bincount(np.concatenate(seen), minlength=len(numbers) + 1) if seen else np.zeros(1, np.int64)
                if len(n) > len(times):
                    times = np.concatenate((times, np.zeros(len(n) - len(times), np.int64)))
                times[: len(n)] += n
            yield doc_rows(name, b, flat, lens)
            if len(numbers) >= CHUNK_WORDS:
                yield from close()
                name, numbers, times = next(names), _Numbers(), np.zeros(1, np.int64)
        yield from close()
        if bounds is not None:
            yield run_rows(pa.RecordBatch.from_arrays([pa.array([-1], pa.int32()), pa.array([b""], pa.binary()), pa.array([str(ends).encode()], pa.binary())], ["shard", "keys", "counts"]))

    return saved(docs.select("doc_id", "held_out", "text").mapInArrow(run, TOKENS), "lm-tokens", "zstd")


def _translate(read: DataFrame, root: str, stage: int) -> DataFrame:
    """Write ids and counts of the chunks' words; returns the rows of texts."""

    def run(batches):
        trie = opened(root, stage)
        for b in batches:
            for name in column(b, "chunk"):
                ids = np.concatenate(([trie.end], trie.word_ids(np.array(mapped(root, f"words-{name}")))))
                put_array(root, f"ids-{name}", ids.astype(np.int32) if trie.radix < 1 << 31 else ids)
                yield pa.RecordBatch.from_arrays([pa.array([name])], ["chunk"])

    rows = read.where("chunk is not null").select("chunk", "doc_id", "held_out", "ids")
    done = saved(rows.select("chunk").distinct().mapInArrow(run, "chunk string"), "lm-chunks")
    drop_arrays(root, [f"words-{r['chunk']}" for r in done.toLocalIterator()])  # names only, a few for each task
    forget(done)
    return rows


def tokens(docs: DataFrame, root: str) -> DataFrame:
    """The texts of docs(doc_id, held_out, text) as score() takes them, by the words of the model under root."""
    return _translate(_read(docs, root, None), root, 1000)


MERGED = "shard int, n long, total long, n1 long, n2 long, n3 long, n4 long"


def _totals(shard: int, c: np.ndarray) -> dict:
    return {"shard": [shard], "n": [len(c)], "total": [int(c.sum())], **{f"n{j}": [int((c == j).sum())] for j in (1, 2, 3, 4)}}


def train(docs: DataFrame, order: int = 3, shard_keys: int = SHARD_KEYS) -> tuple[str, DataFrame]:
    """Train on the rows of docs(doc_id, held_out, text) that are not held out.

    Returns the folder of the model and tokens() of all rows.
    """
    spark = docs.sparkSession
    root = f"{checkpoint_root(spark)}/lm-{uuid.uuid4().hex}"
    make_folder(root)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    word_bounds = np.array([(k << 64) // parts for k in range(1, parts)], _U)
    read = _read(docs, root, word_bounds)
    share = max(shard_keys, 1)

    def merge_words(pdf: pd.DataFrame) -> pd.DataFrame:
        s = int(pdf["shard"].iloc[0])
        if s < 0:
            return pd.DataFrame({**_totals(s, np.empty(0, np.int64)), "total": [sum(int(x) for x in pdf["counts"])]})
        k, c = merge_rows(pdf["keys"], pdf["counts"])
        _write_keys(root, 1, s, k)
        put_array(root, f"1-{s}-count", _narrow(c))
        return pd.DataFrame(_totals(s, c))

    vocab = saved(read.where("shard is not null").select("shard", "keys", "counts").groupBy("shard").applyInPandas(merge_words, MERGED), "lm-words")
    rows = {r["shard"]: r for r in vocab.collect()}
    ends = rows.pop(-1)["total"] if -1 in rows else 0
    sizes = [rows[s]["n"] if s in rows else 0 for s in range(parts)]
    words, total = sum(sizes), sum(r["total"] for r in rows.values()) + ends
    n1 = sum(r["n1"] for r in rows.values())
    # the end and the start of a text are contexts of a shard of their own, the last one
    offsets = [*np.concatenate(([0], np.cumsum(sizes)))[:-1].tolist(), words]
    meta = {
        "order": 1, "total": total, "words": words, "types": words + (ends > 0), "ends": ends,
        "unknown": min(0.5, max(n1, 1) / (total + 1)) if total else 1.0,
        "levels": {"1": {"bounds": word_bounds.tolist(), "offsets": offsets, "present": sorted(rows)}},
    }
    _write_meta(root, meta)
    # hot words: more than a shard's share
    hot = [(words + 1, ends)] if ends > share else []

    def hot_words(s: int):
        counts = mapped(root, f"1-{s}-count")
        at = np.flatnonzero(counts > share)
        yield from zip((at + offsets[s]).tolist(), counts[at].tolist())

    # at most total / share rows
    hot += _by_task(spark, [s for s, r in rows.items() if r["total"] > share], hot_words, "lm-hot1")
    forget(vocab)
    ids = _translate(read, root, 1)
    nodes = words + 2
    for level in range(2, order + 1):
        if not total:
            break
        n_shards = max(1, -(-total // share))
        bounds = {k * nodes // n_shards * (words + 2) for k in range(1, n_shards)}
        for ctx, c in hot:
            pieces = -(-c // share)
            bounds |= {ctx * (words + 2) + k * (words + 2) // pieces for k in range(pieces)} | {(ctx + 1) * (words + 2)}
        nodes, hot = _add_level(spark, root, ids, meta, level, np.array(sorted(b for b in bounds if b), _U), share)
        # lets Spark delete the shuffle files of counting, which nothing refers to any more
        spark.sparkContext._jvm.System.gc()
    return root, ids


def _by_task(spark: SparkSession, items: list, f, what: str) -> list[tuple[int, int]]:
    """The pairs of numbers that f yields for the items (one for each shard), a task for each of many of them."""
    if not items:
        return []

    def run(batches):
        for b in batches:
            for k in column(b, "id"):
                pairs = list(f(items[k]))
                yield pa.RecordBatch.from_arrays([pa.array([p[j] for p in pairs], pa.int64()) for j in (0, 1)], ["a", "b"])

    out = saved(spark.range(0, len(items), 1, min(len(items), 10_000)).mapInArrow(run, "a long, b long"), what)
    pairs = [(r["a"], r["b"]) for r in out.collect()]
    forget(out)
    return pairs


def _add_level(spark: SparkSession, root: str, ids_: DataFrame, meta: dict, level: int, bounds: np.ndarray, share: int) -> tuple[int, list]:
    """Count, smooth and write a level; returns the number of its nodes and its hot nodes."""
    radix = meta["words"] + 2

    def count(batches):
        trie, run = opened(root, level), Run(SORTED_KEYS)
        for s in slices(batches, trie, False):
            ctx = contexts(trie, s, level - 1)[0]
            ids = s.chunk.ids[s.local]
            ok = np.flatnonzero(ctx >= 0)
            run.add(ctx[ok].astype(_U) * _U(radix) + ids[ok].astype(_U))
            if len(run.keys) > RUN_KEYS:
                yield from run_batches(run, bounds)
                run = Run(SORTED_KEYS)
        yield from run_batches(run, bounds)

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        k, c = merge_rows(pdf["keys"], pdf["counts"])
        ctx = (k // _U(radix)).astype(np.int64)
        s = int(pdf["shard"].iloc[0])
        _write_keys(root, level, s, k)
        put_array(root, f"{level}-{s}-count", _narrow(c))
        # what the shard's first and last contexts, which may go on elsewhere, add: occurrences, keys by count
        edges = []
        for e in (int(ctx[0]), int(ctx[-1])):
            own = c[np.searchsorted(ctx, e) : np.searchsorted(ctx, e, side="right")]
            edges.append([e, int(own.sum()), *(int((np.minimum(own, 3) == j).sum()) for j in (1, 2, 3))])
        return pd.DataFrame({**_totals(s, c), "first": [edges[0]], "last": [edges[1]]})

    trained = ids_.where(~F.coalesce("held_out", F.lit(True)))
    runs = trained.mapInArrow(count, "shard int, keys binary, counts binary")
    merged_ = saved(runs.groupBy("shard").applyInPandas(merge, MERGED + ", first array<long>, last array<long>"), f"lm-level{level}")
    rows = sorted(merged_.collect(), key=lambda r: r["shard"])
    d = np.array(discounts([sum(r[f"n{j}"] for r in rows) for j in (1, 2, 3, 4)]))
    sizes = np.zeros(len(bounds) + 1, np.int64)
    split: dict[int, list[np.ndarray]] = {}
    for r in rows:
        sizes[r["shard"]] = r["n"]
        for e in {tuple(r["first"]), tuple(r["last"])}:
            split.setdefault(e[0], []).append(np.array(e[1:]))
    # contexts in several shards: occurrences and discounted mass of the whole
    whole = {c: sum(v) for c, v in split.items() if len(v) > 1}
    whole = {c: (float(v[0]), float(v[0] - d @ v[1:])) for c, v in whole.items()}
    offsets = np.concatenate(([0], np.cumsum(sizes)))[:-1].tolist()

    def write(s: int):
        keys, c = _keys(root, level, s).all(), mapped(root, f"{level}-{s}-count").astype(np.int64)
        ctx = (keys // _U(radix)).astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], ctx[1:] != ctx[:-1])))
        own = ctx[first]
        cut = c - d[np.minimum(c, 3) - 1]
        times, mass = np.add.reduceat(c, first).astype(float), np.add.reduceat(cut, first)
        for j in (0, len(own) - 1):
            times[j], mass[j] = whole.get(int(own[j]), (times[j], mass[j]))
        put_array(root, f"{level}-{s}-own", _code(cut / np.repeat(times, np.diff(np.append(first, len(ctx))))))
        weights = np.zeros(int(own[-1] - own[0]) + 1, np.uint16)
        weights[own - own[0]] = _code(np.clip(1 - mass / times, 1e-12, 1))
        put_array(root, f"{level}-{s}-weight", weights)
        hots = np.flatnonzero(c > share)
        yield from zip((hots + offsets[s]).tolist(), c[hots].tolist())

    shards = [r["shard"] for r in rows]
    hot = _by_task(spark, shards, write, f"lm-hot{level}")  # at most total / share rows
    drop_arrays(root, [f"{level}-{s}-count" for s in shards])
    forget(merged_)
    _weights_by_node(spark, root, meta, level, [(r["shard"], r["first"][0], r["last"][0]) for r in rows])
    meta["levels"][str(level)] = {"bounds": bounds.tolist(), "offsets": offsets, "present": shards, "n": int(sizes.sum())}
    drop_arrays(root, [f"{level}-{s}-weight" for s in shards])
    meta["order"] = level
    _write_meta(root, meta)
    return int(sizes.sum()), hot


def _weights_by_node(spark: SparkSession, root: str, meta: dict, level: int, pieces: list[tuple[int, int, int]]) -> None:
    """Write the weights that a level gives to its contexts beside the nodes of the level below, shard by shard.

    pieces: (shard, first context, last context) of the level.
    """
    below = meta["levels"][str(level - 1)]
    ends = [*below["offsets"][1:], meta["words"] + 2 if level == 2 else below["n"]]
    spans = [(k, lo, hi) for k, (lo, hi) in enumerate(zip(below["offsets"], ends)) if lo < hi]

    def write(span: tuple[int, int, int]):
        k, lo, hi = span
        out = np.zeros(hi - lo, np.uint16)
        for s, a, z in pieces:
            if a < hi and z >= lo:
                x, y = max(a, lo), min(z + 1, hi)
                own = mapped(root, f"{level}-{s}-weight")[x - a : y - a]
                # of a context in several shards all have the same weight; 0 stands for none
                out[x - lo : y - lo] = np.maximum(out[x - lo : y - lo], own)
        put_array(root, f"{level - 1}-{k}-back", out)
        yield k, hi - lo

    _by_task(spark, spans, write, "lm-backs")


def is_held_out(doc_id: str = "doc_id", folds: int = 10):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % folds == 0


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score(ids: DataFrame, root: str) -> DataFrame:
    """The rows of tokens(), scored by the model under root."""

    def run(batches):
        trie = opened(root, 99)
        for s in slices(batches, trie, True):
            counts = s.chunk.counts
            base = np.log10((counts + 0.1) / (trie.total + 0.1 * (trie.types + 1)))
            p = contexts(trie, s, trie.order, s.chunk.low[s.local])[1]
            add = lambda x, s=s: pa.array(np.add.reduceat(x, s.starts))
            n = len(s.starts)
            cols = [
                s.doc, s.held, pa.array(np.diff(np.append(s.starts, len(s.local)))), add((counts > 0).astype(np.int64)[s.local]),
                pa.array(np.full(n, trie.total, np.int64)), add(base[s.local]), add(np.log10(p)),
            ]
            out = pa.RecordBatch.from_arrays(cols, [x.split()[0] for x in SCORES.split(", ")])
            yield out

    return ids.mapInArrow(run, SCORES)


def train_and_score(docs: DataFrame, order: int = 3, shard_keys: int = SHARD_KEYS) -> DataFrame:
    """Train on the rows outside the held-out fold, score all rows."""
    root, ids = train(docs.select("doc_id", "text", is_held_out().alias("held_out")), order, shard_keys)
    return score(ids, root)

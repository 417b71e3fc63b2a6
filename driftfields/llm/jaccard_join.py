"""Exact similarity join of documents on word n-gram sets, and its components.

Two documents link when ``den * |A and B| >= num * |A or B|``. Sets are 64-bit
hashes of word n-grams (texts with fewer words: the whole sequence as one).

1. Equal sets collapse to one node, by a 128-bit digest of the set.
2. Size bands (upper edge = RATIO x lower edge) bound the difference of two
   linked sets by H. The hash range is cut into K > H parts, so K - H of them must
   agree in full: digests of parts are the tiles' keys. Empty parts give none,
   unless a set has K - H of them: then pairs of them do. A set also enters the
   next band's tiles if it is large enough to link into that band.
3. Tasks send at most two entries per key to range shards, which find the keys
   that different sets share; these go to the shared folder as sorted arrays.
4. A second pass over the texts keeps, of a set's keys in a band, the shared ones
   if they are as many as the agreeing parts that are not empty must be at least,
   and sends them with the set's sorted array and hashed bitmap.
5. Sets that share a key form a tile. Tiles with one least member are one bundle,
   and all members of a bundle are compared with that one first. Bundles whose
   members are then still in several components are compared in blocks: bit
   counts of bitmaps bound the overlap from above, and what remains is decided
   by exact intersection of the sorted arrays. First each set meets its nearest
   one by that bound; then the blocks walk all pairs of components still apart,
   leave out pairs that are joined meanwhile and send only the links that join.
   Members of a bundle's largest component do not meet each other again.
6. Components spread by least labels with pointer jumping.

Pairs left out are joined already, so components are exact; copies are never
expanded into pairs, and a block sends fewer links than it has sets.

Null and empty texts have no n-grams and link with nothing. Rows that share a
doc_id count as one document with several texts. An empty table gives no rows;
other columns are not read.
"""

from __future__ import annotations

import math
import uuid

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftfields.llm.common import WordHashes, checkpoint_root, column, forget, lower_words, mix, pack_sorted, saved, texts_of, thin, unpack_sorted
from driftfields.llm.shared_files import drop_folder, make_folder, mapped, put_array

_U = np.uint64
RATIO = 1.4
BLOCK = 1024
#: n-grams of a block
BLOCK_GRAMS = 1_000_000
FLUSH = 1_500_000
KEY_BITS = 56


class Bands:
    """Size bands and the number of parts in each."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den
        self.lower = [1]
        while self.lower[-1] < 1 << 40:
            self.lower.append(max(self.lower[-1] + 1, int(self.lower[-1] * RATIO)))
        self.edges: dict[int, np.ndarray] = {}
        self.counts: dict[int, tuple[int, int]] = {}

    def parts(self, band: int) -> tuple[int, int]:
        """(parts, how many of them agree at least) for linked sets of a band.

        Linked sets of size up to s differ in at most 2 s (den - num) / (den + num)
        places. Beyond one part more than that there are about twice as many as
        stay empty by chance, so that agreement on empty parts alone is rare.
        """
        if band not in self.counts:
            top = self.lower[band + 1] - 1
            least = max(1, self.lower[band] * self.num // self.den)
            differ = 2 * top * (self.den - self.num) // (self.den + self.num)
            k = differ + 1
            for _ in range(4):
                k = differ + 1 + min(math.ceil(2 * k * math.exp(-least / k)) + 1, differ + 1) if differ else 1
            self.counts[band] = k, k - differ
        return self.counts[band]

    def of(self, n: int) -> list[int]:
        b = int(np.searchsorted(self.lower, n, side="right")) - 1
        # may link with a larger set of size up to n * den / num
        return [b, b + 1] if n * self.den >= self.num * self.lower[b + 1] else [b]

    def cuts(self, k: int) -> np.ndarray:
        if k not in self.edges:
            if len(self.edges) > 512:
                self.edges.clear()
            self.edges[k] = np.array([(i << 64) // k for i in range(1, k)], _U)
        return self.edges[k]


def gram_set(text: str | None, n: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct n-gram hashes of a text."""
    h = hashes.of(lower_words(text))
    if not len(h):
        return h
    size = min(n, len(h))
    m = len(h) - size + 1
    s = np.full(m, (size * 0x9E3779B97F4A7C15) & (1 << 64) - 1, _U)
    for j in range(size):
        s = mix(s + h[j : j + m])
    return np.unique(s)


def digest(u: np.ndarray) -> tuple[int, int]:
    a, b = mix(u ^ _U(0x5851F42D4C957F2D)).sum(dtype=_U), mix(u ^ _U(0x14057B7EF767814F)).sum(dtype=_U)
    return int(a.view(np.int64)), int(b.view(np.int64))


def band_keys(u: np.ndarray, bands: Bands) -> list[tuple[np.ndarray, int]]:
    """For each band of a set, its keys and how many of them a linked set shares at least."""
    sums = np.concatenate((np.zeros(1, _U), np.cumsum(mix(u ^ _U(0x2545F4914F6CDD1D)), dtype=_U)))
    out = []
    for b in bands.of(len(u)):
        k, agree = bands.parts(b)
        at = np.concatenate(([0], np.searchsorted(u, bands.cuts(k)), [len(u)]))
        part = sums[at[1:]] - sums[at[:-1]]
        salt = np.arange(k, dtype=_U) * _U(0xD1342543DE82EF95) + _U((b + 1) * 0xAF251AF3B0F025B5 & (1 << 64) - 1)
        empty = at[1:] == at[:-1]
        keys = mix(mix(part) + salt)[~empty] >> _U(64 - KEY_BITS)
        void = int(empty.sum())
        # sets that agree on empty parts alone agree on this many; two of them make a key
        if void >= agree:
            e = salt[empty]
            i, j = np.triu_indices(len(e), 1) if agree > 1 else (np.arange(len(e)),) * 2
            keys = np.concatenate((keys, mix(mix(e[i]) + e[j] + _U(1)) >> _U(64 - KEY_BITS)))
        out.append((keys, max(1, agree - void)))
    return out


def tile_keys(u: np.ndarray, bands: Bands) -> np.ndarray:
    return np.concatenate([k for k, _ in band_keys(u, bands)])


def bitmap(u: np.ndarray) -> np.ndarray:
    """Bits of the n-grams, twice as many as there are at least; a power of two, so that wider ones fold."""
    width = max(64, 1 << (2 * len(u) - 1).bit_length())
    bits = np.zeros(width, np.uint8)
    bits[(mix(u) & _U(width - 1)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").view(_U)


def fold(words: np.ndarray, to: int) -> np.ndarray:
    """A bitmap of fewer words: the upper half is laid over the lower one."""
    while len(words) > to:
        half = len(words) // 2
        words = words[:half] | words[half:]
    return words


def linked(a: np.ndarray, b: np.ndarray, num: int, den: int) -> bool:
    if len(a) > len(b):
        a, b = b, a
    both = int(np.count_nonzero(b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a))
    return den * both >= num * (len(a) + len(b) - both)


def most_shared(a: np.ndarray, na: np.ndarray, b: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """An upper bound of the overlap.

    A bit of A that B lacks stands for an n-gram of A that B lacks, so
    |A and B| <= |A| - count(A & ~B), and likewise for B.
    """
    return np.minimum(na - np.bitwise_count(a & ~b).sum(axis=-1, dtype=np.int64), nb - np.bitwise_count(b & ~a).sum(axis=-1, dtype=np.int64))


def may_link(a: np.ndarray, na: np.ndarray, b: np.ndarray, nb: np.ndarray, num: int, den: int) -> np.ndarray:
    """True unless the bitmaps (rows) show that too few n-grams can be shared."""
    most = most_shared(a, na, b, nb)
    return den * most >= num * (na + nb - most)


class _Pairs:
    """(key, set) entries of a task: equal ones once, and of a key the first and the last set."""

    def __init__(self):
        self.k: list[np.ndarray] = []
        self.d: list[np.ndarray] = []
        self.size = 0

    def add(self, keys: np.ndarray, d1: int) -> None:
        self.k.append(keys)
        self.d.append(np.full(len(keys), d1, np.int64))
        self.size += len(keys)
        if self.size > FLUSH and len(self.k) > 1:
            k, d = self.reduced()
            self.k, self.d = [k], [d]
            self.size = 0

    def reduced(self) -> tuple[np.ndarray, np.ndarray]:
        if not self.k:
            return np.empty(0, _U), np.empty(0, np.int64)
        k, d = np.concatenate(self.k), np.concatenate(self.d)
        order = np.lexsort((d, k))
        k, d = k[order], d[order]
        first = np.concatenate(([True], k[1:] != k[:-1]))
        last = np.concatenate((first[1:], [True]))
        differ = np.concatenate(([True], (k[1:] != k[:-1]) | (d[1:] != d[:-1])))
        # the last entry of a key counts only if its set is not the key's first one
        run = np.cumsum(first) - 1
        other = last & (d != d[np.flatnonzero(first)][run])
        keep = (first | other) & (differ | other)
        return k[keep], d[keep]


def _first_pass(docs: DataFrame, n: int, bands: Bands, shards: int) -> DataFrame:
    """shard, keys, sets: the tile keys of a task's texts, with the sets that hold them."""
    bounds = np.array([(i << KEY_BITS) // shards for i in range(1, shards)], _U)

    def run(batches):
        hashes, pairs = WordHashes(), _Pairs()
        for b in batches:
            for text in texts_of(b):
                u = gram_set(text, n, hashes)
                if len(u):
                    pairs.add(tile_keys(u, bands), digest(u)[0])
        k, d = pairs.reduced()
        cut = np.concatenate(([0], np.searchsorted(k, bounds), [len(k)]))
        rows = [(s, pack_sorted(k[x:y]), d[x:y].tobytes()) for s, (x, y) in enumerate(zip(cut[:-1], cut[1:])) if x < y]
        if rows:
            s, keys, sets = zip(*rows)
            yield pa.RecordBatch.from_arrays([pa.array(s, pa.int32()), pa.array(keys, pa.binary()), pa.array(sets, pa.binary())], ["shard", "keys", "sets"])

    return docs.select("text").mapInArrow(run, "shard int, keys binary, sets binary")


def _shared_keys(found: DataFrame, root: str) -> dict[int, int]:
    """Write the keys that different sets share, by shard; returns their numbers."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ks = [unpack_sorted(x) for x in pdf["keys"]]
        k, d = np.concatenate(ks), np.concatenate([np.frombuffer(x, np.int64) for x in pdf["sets"]])
        order = np.argsort(k, kind="stable")
        k, d = k[order], d[order]
        first = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
        shared = k[first][np.minimum.reduceat(d, first) != np.maximum.reduceat(d, first)]
        s = int(pdf["shard"].iloc[0])
        put_array(root, f"keys-{s}", shared)
        return pd.DataFrame({"shard": [s], "n": [len(shared)]})

    rows = found.groupBy("shard").applyInPandas(run, "shard int, n long")
    return {r["shard"]: r["n"] for r in saved(rows, "join-shards").collect()}


class _Shared:
    """Search in the arrays of shared keys, for many keys at once."""

    def __init__(self, root: str, bounds: np.ndarray, sizes: dict[int, int]):
        self.root, self.bounds, self.sizes = root, bounds, sizes
        self.maps: dict[int, np.ndarray] = {}

    def has(self, keys: np.ndarray) -> np.ndarray:
        order = np.argsort(keys)
        some = keys[order]
        cut = np.concatenate(([0], np.searchsorted(some, self.bounds), [len(some)]))
        hit = np.zeros(len(keys), bool)
        for k in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
            if self.sizes.get(k):
                if k not in self.maps:
                    self.maps[k] = mapped(self.root, f"keys-{k}")
                own, at = self.maps[k], slice(cut[k], cut[k + 1])
                hit[order[at]] = own[np.minimum(np.searchsorted(own, some[at]), len(own) - 1)] == some[at]
        return hit


def _second_pass(docs: DataFrame, n: int, bands: Bands, shards: int, root: str, sizes: dict[int, int]) -> DataFrame:
    """Three kinds of rows: every document (doc_id, n, d1, d2), members of shared keys (key, d1, d2), and once
    per set and task its arrays (doc_id, n, d1, d2, grams, bits)."""
    bounds = np.array([(i << KEY_BITS) // shards for i in range(1, shards)], _U)

    def out(cols):
        kinds = (pa.int64(),) * 5 + (pa.binary(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], ["key", "doc_id", "n", "d1", "d2", "grams", "bits"])

    def tied(new: list, search: _Shared):
        """The rows of new sets (doc_id, digest, array) that share enough keys."""
        found = [(doc, d, u, keys, need) for doc, d, u in new for keys, need in band_keys(u, bands)]
        if not found:
            return
        lens = np.array([len(x[3]) for x in found])
        hit = search.has(np.concatenate([x[3] for x in found]))
        at = np.concatenate(([0], np.cumsum(lens)))
        enough = np.add.reduceat(hit, at[:-1]) >= np.array([x[4] for x in found])
        cols: tuple[list, ...] = ([], [], [], [], [], [], [])
        held, last = 0, None
        for k in np.flatnonzero(enough).tolist():
            doc, d, u, keys, _ = found[k]
            for key in np.unique(keys[hit[at[k] : at[k + 1]]]).astype(np.int64).tolist():
                for c, x in zip(cols, (key, None, None, d[0], d[1], None, None)):
                    c.append(x)
            if last is not u:
                for c, x in zip(cols, (None, doc, len(u), d[0], d[1], u.tobytes(), bitmap(u).tobytes())):
                    c.append(x)
                held, last = held + 10 * len(u), u
            if held > 8_000_000:
                yield out(cols)
                cols, held = ([], [], [], [], [], [], []), 0
        if cols[0]:
            yield out(cols)

    def run(batches):
        hashes, seen, search = WordHashes(), set(), _Shared(root, bounds, sizes)
        for b in thin(batches, 500):
            cols: tuple[list, ...] = ([], [], [], [], [], [], [])
            new, held = [], 0
            for doc, text in zip(column(b, "doc_id"), texts_of(b)):
                u = gram_set(text, n, hashes)
                d = digest(u)
                for c, x in zip(cols, (None, doc, len(u), d[0], d[1], None, None)):
                    c.append(x)
                if len(u) and d not in seen:
                    if len(seen) < 200_000:
                        seen.add(d)
                    new.append((doc, d, u))
                    held += len(u)
                    if held > 1_000_000:
                        yield from tied(new, search)
                        new, held = [], 0
            yield out(cols)
            yield from tied(new, search)

    return docs.select("doc_id", "text").mapInArrow(run, "key long, doc_id long, n long, d1 long, d2 long, grams binary, bits binary")


def _decided(pairs: DataFrame, sets: DataFrame, what: str, keep) -> DataFrame:
    """The pairs (a, b) whose two rows of sets(node, n, <what>) pass keep(n, x, m, y)."""
    right = sets.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col(what).alias("xb"))
    left = sets.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col(what).alias("xa"))

    def run(batches):
        for batch in batches:
            col = lambda c: batch.column(batch.schema.get_field_index(c))
            a, b, na, nb = (column(batch, c) for c in ("a", "b", "na", "nb"))
            ok = [k for k, (x, y) in enumerate(zip(col("xa"), col("xb"))) if keep(na[k], np.frombuffer(x.as_py(), _U), nb[k], np.frombuffer(y.as_py(), _U))]
            yield pa.RecordBatch.from_arrays([pa.array([a[k] for k in ok], pa.int64()), pa.array([b[k] for k in ok], pa.int64())], ["a", "b"])

    return pairs.join(right, "b").join(left, "a").select("a", "b", "na", "nb", "xa", "xb").mapInArrow(run, "a long, b long")


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) that link: bitmaps first, so that few pairs carry arrays."""

    def by_bits(n, p, m, q):
        to = min(len(p), len(q))
        return bool(may_link(fold(p, to), np.int64(n), fold(q, to), np.int64(m), num, den))

    close = saved(_decided(pairs, sets, "bits", by_bits), "join-close")
    links = saved(_decided(close, sets, "grams", lambda n, x, m, y: linked(x, y, num, den)).distinct(), "join-links")
    forget(close)
    return links


def components(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """nodes(node), edges(a, b) -> (node, comp), comp being the least node that paths reach."""
    both = saved(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "join-edges")
    labels = saved(nodes.join(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")), "node", "left").select("node", F.least("node", "low").alias("comp")), "join-labels")
    old = labels
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), F.col("comp").alias("c")), "b").groupBy(F.col("a").alias("node")).agg(F.min("c").alias("c"))
        lower = labels.join(near, "node", "left").select("node", F.col("comp").alias("was"), F.least("comp", "c").alias("comp"))
        # few components point on, so adaptive execution broadcasts them as a rule and a hot one is not dealt
        jump = labels.where("node <> comp").select(F.col("node").alias("comp"), F.col("comp").alias("root"))
        jump = jump.join(lower.select("comp").distinct(), "comp", "left_semi")
        new = saved(lower.join(jump, "comp", "left").select("node", "was", F.least("comp", "root").alias("comp")), "join-labels")
        labels = new.select("node", "comp")
        forget(old)
        old = new
        if not new.where("was <> comp").limit(1).count():
            forget(both)
            return labels


class _Block:
    """Some sets of a bundle: node, comp, n, own (its block), bitmaps and, if given, sorted arrays."""

    def __init__(self, rows: pd.DataFrame):
        self.node, self.n, self.own = (rows[c].to_numpy() for c in ("node", "n", "own"))
        self.comp = np.unique(rows["comp"], return_inverse=True)[1]
        bits = [np.frombuffer(x, _U) for x in rows["bits"]]
        to = min(map(len, bits))
        self.bits = np.stack([fold(x, to) for x in bits])
        self.grams = [np.frombuffer(x, _U) for x in rows["grams"]] if "grams" in rows else []

    def candidates(self, i: int, start: int, across: bool, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
        """Places from start on that may link with i and lie in other components, and bounds of their similarity."""
        n = self.n
        j = start + np.flatnonzero((self.comp[start:] != self.comp[i]) & (den * np.minimum(n[start:], n[i]) >= num * np.maximum(n[start:], n[i])))
        if across:
            j = j[self.own[j] != self.own[i]]
        if not len(j):
            return j, np.empty(0)
        most = most_shared(self.bits[i], n[i], self.bits[j], n[j])
        ok = den * most >= num * (n[i] + n[j] - most)
        j, most = j[ok], most[ok]
        return j, most / (n[i] + n[j] - most)

    def nearest(self, across: bool, num: int, den: int):
        """(node, other, bound): of each set the one in another component that may be the most similar."""
        for i in range(len(self.n)):
            j, bound = self.candidates(i, 0, across, num, den)
            if len(j):
                k = int(np.argmax(bound))
                yield int(self.node[i]), int(self.node[j[k]]), float(bound[k])

    def joining(self, across: bool, num: int, den: int):
        """(node, other): links that join components, one fewer than are joined."""
        for i in range(len(self.n)):
            j, bound = self.candidates(i, i + 1, across, num, den)
            for k in j[np.argsort(-bound, kind="stable")].tolist():
                if self.comp[k] != self.comp[i] and linked(self.grams[i], self.grams[k], num, den):
                    self.comp[self.comp == self.comp[k]] = self.comp[i]
                    yield int(self.node[i]), int(self.node[k])


def _blocks(open_: DataFrame, tasks: int) -> DataFrame:
    """open_(center, node, comp, n, ...) with own, ti, tj and grp: each pair of sets in different components meets.

    Sets of a bundle's largest component lie in blocks below 0, the others in
    blocks from 0 on; the former are copied to the latter's blocks only.
    """
    per = open_.groupBy("center", "comp").agg(F.count("*").alias("c"), F.sum("n").alias("w"))
    big = F.max_by(F.struct("comp", "c", "w"), F.struct("c", F.negate("comp")))
    cut = lambda c, w: F.ceil(F.greatest(c / BLOCK, w / BLOCK_GRAMS)).cast("int")
    sides = per.groupBy("center").agg(big.alias("b"), F.sum("c").alias("c"), F.sum("w").alias("w"))
    sides = sides.select("center", F.col("b.comp").alias("most"), cut(F.col("b.c"), F.col("b.w")).alias("low"), cut(F.col("c") - F.col("b.c"), F.col("w") - F.col("b.w")).alias("high"))
    rows = open_.join(sides.where("high > 0"), "center")
    major = F.col("comp") == F.col("most")
    rows = rows.withColumn("own", F.when(major, -1 - F.pmod(F.xxhash64("node"), F.col("low"))).otherwise(F.pmod(F.xxhash64("node"), F.col("high"))).cast("int"))
    all_high = F.sequence(F.lit(0), F.col("high") - 1)
    rows = rows.withColumn("other", F.explode(F.when(major, all_high).otherwise(F.concat(F.sequence(-F.col("low"), F.lit(-1)), all_high))))
    rows = rows.withColumn("ti", F.least("own", "other")).withColumn("tj", F.greatest("own", "other"))
    # many small bundles share a group; a pair of blocks stays whole
    return rows.withColumn("grp", F.pmod(F.xxhash64("center", "ti", "tj"), F.lit(tasks)).cast("int")).drop("other", "most", "low", "high")


def _near_pairs(open_: DataFrame, num: int, den: int, tasks: int) -> DataFrame:
    """(a, b): of each node of open_ the pair with its nearest one by the bitmaps' bound."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        best: dict[int, tuple[float, int]] = {}
        for (_, ti, tj), rows in pdf.groupby(["center", "ti", "tj"], sort=False):
            for a, b, bound in _Block(rows).nearest(ti != tj, num, den):
                best[a] = max(best.get(a, (0.0, 0)), (bound, -b))
        return pd.DataFrame([(a, -b, bound) for a, (bound, b) in best.items()], columns=["node", "other", "bound"]).astype({"node": "int64", "other": "int64", "bound": "float64"})

    rows = _blocks(open_, tasks).groupBy("grp").applyInPandas(run, "node long, other long, bound double")
    near = rows.groupBy("node").agg(F.max_by("other", F.struct("bound", F.negate("other"))).alias("other"))
    return near.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct()


def _joining_links(open_: DataFrame, num: int, den: int, tasks: int) -> DataFrame:
    """(a, b): links that join components of open_, decided by the sorted arrays."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = [p for (_, ti, tj), rows in pdf.groupby(["center", "ti", "tj"], sort=False) for p in _Block(rows).joining(ti != tj, num, den)]
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return _blocks(open_, tasks).groupBy("grp").applyInPandas(run, "a long, b long")


def join_components(docs: DataFrame, shingle: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_shingles, component_id."""
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    bands = Bands(num, den)
    root = f"{checkpoint_root(spark)}/join-{uuid.uuid4().hex}"
    make_folder(root)
    sizes = _shared_keys(_first_pass(docs, shingle, bands, parts), root)
    second = saved(_second_pass(docs, shingle, bands, parts, root, sizes), "join-second")
    drop_folder(root)
    rows = second.where("key is null and bits is null").select("doc_id", "n", "d1", "d2")
    arrays = second.where("bits is not null")
    # a set is named by one document that sent its arrays; these move once and stay dealt by that name
    named = saved(arrays.groupBy("d1", "d2").agg(F.min("doc_id").alias("node")), "join-named")
    name = named.select("node", F.col("d1").alias("e1"), F.col("d2").alias("e2")).hint("merge")
    same = (F.col("d1").bitwiseXOR(F.col("e1")) == 0) & (F.col("d2").bitwiseXOR(F.col("e2")) == 0)
    sets = arrays.join(name, (F.col("doc_id") == F.col("node")) & same).select("node", "n", "grams", "bits").persist()
    members = saved(second.where("key is not null").select("key", "d1", "d2").distinct().join(named, ["d1", "d2"]).select("key", "node").distinct(), "join-members")
    tiles = members.groupBy("key").agg(F.min("node").alias("center"), F.count("*").alias("m")).where("m > 1")
    bundles = saved(members.join(tiles, "key").select("center", "node").distinct(), "join-bundles")
    stars = bundles.where("node <> center").select(F.col("center").alias("a"), F.col("node").alias("b"))
    links = _verified(stars, sets, num, den)
    nodes = named.select("node").distinct()
    labels = components(links, nodes)

    def open_(*what: str) -> DataFrame:
        """Bundles in several components (pairs with the center are decided), with the columns what of their sets."""
        wide = bundles.where("node <> center").join(labels, "node")
        mixed = wide.groupBy("center").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("center")
        return wide.join(mixed, "center", "left_semi").join(sets.select("node", "n", *what), "node")

    for nearest in (True, False):
        if nearest:
            near = saved(_near_pairs(open_("bits"), num, den, parts).join(stars, ["a", "b"], "left_anti"), "join-near")
            extra = saved(_decided(near, sets, "grams", lambda n, x, m, y: linked(x, y, num, den)), "join-links")
            forget(near)
        else:
            extra = saved(_joining_links(open_("bits", "grams"), num, den, parts), "join-links")
        if extra.limit(1).count():
            old, links = links, saved(links.union(extra), "join-links")
            forget(old)
            labels = components(links, nodes)
        forget(extra)
    reps = rows.where("n > 0").groupBy("d1", "d2").agg(F.min("doc_id").alias("low"))
    classes = reps.join(named.join(labels, "node").select("d1", "d2", "comp"), ["d1", "d2"], "left")
    least = classes.where("comp is not null").groupBy("comp").agg(F.min("low").alias("least"))
    classes = saved(classes.join(least, "comp", "left").select("d1", "d2", F.coalesce("least", "low").alias("component_id")), "join-classes")
    sets.unpersist()
    forget(named, members, bundles, links)
    full = rows.where("n > 0").join(classes, ["d1", "d2"]).select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    return full.union(rows.where("n = 0").select("doc_id", "n", "doc_id"))

"""Quality rules: repetition and length counts, and perplexity bands of an n-gram model.

The model is a modified Kneser-Ney model of characters inside words, one for
each language, counted with Spark over all texts: tasks count distinct words,
cut them into n-grams (``order`` characters, padded before the word's start,
with the word's end as a symbol) and send counted n-grams; lower orders are
distinct continuations of the next higher one. It is stored as arrays sorted by
n-gram hash, in the shared folder, mapped by the scoring tasks.

A document's score is its mean negative log10 probability per word (perplexity:
ten to that power). A
language's band is median -/+ ``width`` robust deviations (1.4826 x median
absolute deviation, ``least`` at least), exact, from a histogram of scores
rounded to 1/1000. Documents outside the band are rejected, and so are short
ones and ones whose words are mostly repeated windows.

Null text: no words, so base_failed. Null and empty languages are languages of
their own; names of any length do, files are named by their hash. Texts of any
length are counted whole, a batch of 500 rows at a time. Every row has a verdict,
repeated rows the same; an empty table gives no rows. doc_id may be null, it is
not read. Other columns pass through, own columns are replaced.
"""

from __future__ import annotations

import hashlib
import uuid
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftfields.llm.common import WordHashes, checkpoint_root, collecting, column, mix, release, saved, texts_of, thin, words
from driftfields.llm.shared_files import drop_folder, make_folder, mapped, put_array

_U = np.uint64
ORDER = 4
WIDTH, LEAST = 8.0, 0.05
EDGE = "\x20"  # cannot be in a word
STEP = 1000
SPACES = "\t\n\x0b\x0c\r "
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
OWN = {"n_words": "long", "word_chars": "long", "n_symbols": "long", "n_dup_lines": "long", "n_repeat_words": "long", "base_failed": "boolean", "perplexity_score": "double"}


def lang_key() -> Column:
    """The language, null apart from empty."""
    return F.coalesce(F.concat(F.lit("="), F.col("lang")), F.lit(""))


def key_of(lang: str | None) -> str:
    return "" if lang is None else f"={lang}"


def file_key(key: str) -> str:
    return hashlib.blake2b(key.encode("utf-8", "surrogatepass"), digest_size=16).hexdigest()


def base_counts(text: str | None, hashes: WordHashes) -> tuple[list[bytes], int, int, int, int]:
    """(words, word_chars, n_symbols, n_dup_lines, n_repeat_words)."""
    t = text or ""
    w = words(t)
    chars = len(t) - sum(map(t.count, SPACES))
    symbols = sum(map(t.count, SYMBOLS))
    lines = [x for x in t.split("\n") if x.strip(SPACES)]
    repeat = 0
    if len(w) >= 3:
        h = hashes.of(w)
        g = mix(mix(mix(h[:-2]) + h[1:-1]) + h[2:])
        order = np.argsort(g, kind="stable")
        same = g[order[1:]] == g[order[:-1]]
        if same.any():
            at = np.zeros(len(w), bool)
            twice = np.concatenate((order[1:][same], order[:-1][same]))
            for j in range(3):
                at[twice + j] = True
            repeat = int(at.sum())
    return w, chars, symbols, len(lines) - len(set(lines)), repeat


def failed(n_words: int, repeat: int) -> bool:
    return n_words < MIN_WORDS or 100 * repeat > 50 * n_words


# n-grams as hashes of their characters, the last one first
def gram_hashes(codes: np.ndarray, order: int) -> list[np.ndarray]:
    """For k = 1..order, hashes of the k symbols that end at each place (places before k - 1 are void)."""
    out, total = [], np.zeros(len(codes), _U)
    for j in range(order):
        moved = np.zeros(len(codes), _U)
        moved[j:] = codes[: len(codes) - j]
        total = total + mix(moved + _U((j + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
        out.append(mix(total))
    return out


def padded_codes(some: list[str], order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points of all words, each with order - 1 edges before it and one behind; rows that are predicted; their words."""
    pad = EDGE * (order - 1)
    codes = np.frombuffer("".join(f"{pad}{w}{EDGE}" for w in some).encode("utf-32-le", "surrogatepass"), np.uint32).astype(_U)
    lens = np.array([len(w) + order for w in some])
    starts = np.concatenate(([0], np.cumsum(lens)))[:-1]
    inside = np.ones(len(codes), bool)
    for j in range(order - 1):
        inside[starts + j] = False
    rows = np.flatnonzero(inside)
    owner = np.repeat(np.arange(len(some)), lens - order + 1)
    return codes, rows, owner


def count_grams(docs: DataFrame, order: int) -> DataFrame:
    """lang, gram, n over all words of all texts."""

    def flush(counts: dict) -> pa.RecordBatch:
        langs, grams, ns = [], [], []
        for lang, c in counts.items():
            for g, n in c.items():
                langs.append(lang)
                grams.append(g)
                ns.append(n)
        return pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(grams, pa.string()), pa.array(ns, pa.int64())], ["lang", "gram", "n"])

    def cut(found: dict, grams: dict) -> None:
        for lang, c in found.items():
            own = grams.setdefault(lang, Counter())
            some = [w.decode("utf-8", "surrogatepass") for w in c]
            weight = np.fromiter(c.values(), np.int64, len(c))
            for k in range(0, len(some), 20_000):
                codes, rows, owner = padded_codes(some[k : k + 20_000], order)
                h = gram_hashes(codes, order)[-1][rows]
                _, first, back = np.unique(h, return_index=True, return_inverse=True)
                n = np.bincount(back, weight[k : k + 20_000][owner]).astype(np.int64)
                text = codes.astype(np.uint32)
                for at, m in zip(rows[first].tolist(), n.tolist()):
                    own[text[at - order + 1 : at + 1].tobytes().decode("utf-32-le", "surrogatepass")] += m
            c.clear()

    def run(batches):
        found: dict[str, Counter] = {}
        grams: dict[str, Counter] = {}
        for b in batches:
            for lang, text in zip(column(b, "lang"), texts_of(b)):
                found.setdefault(lang, Counter()).update(words(text))
            if sum(map(len, found.values())) > 200_000:
                cut(found, grams)
            if sum(map(len, grams.values())) > 500_000:
                yield flush(grams)
                grams = {}
        cut(found, grams)
        yield flush(grams)

    rows = docs.select(lang_key().alias("lang"), "text")
    sliced = lambda batches: run(thin(batches))
    return rows.mapInArrow(sliced, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def kneser_ney(grams: DataFrame, order: int) -> list[DataFrame]:
    """For each order from 1 up: lang, gram, p, and back (the weight of the order below after this context)."""
    counts = [grams]
    for _ in range(order - 1):
        counts.insert(0, saved(counts[0].groupBy("lang", F.expr("substring(gram, 2)").alias("gram")).agg(F.count("*").alias("n")), "kn-counts"))
    out: list[DataFrame] = []
    for k, level in enumerate(counts, 1):
        ns = level.groupBy("lang").agg(*[F.sum(F.when(F.col("n") == j, 1.0).otherwise(0.0)).alias(f"n{j}") for j in (1, 2, 3, 4)])
        y = F.when(F.col("n1") > 0, F.col("n1") / (F.col("n1") + 2 * F.col("n2"))).otherwise(0.5)

        def discount(j: int, y=y):
            d = F.when(F.col(f"n{j}") > 0, j - (j + 1) * y * F.col(f"n{j + 1}") / F.col(f"n{j}")).otherwise(0.5 * j)
            return F.least(F.greatest(d, F.lit(0.1 * j)), F.lit(j - 0.05)).alias(f"d{j}")

        # one row a language
        ds = ns.select("lang", *[discount(j) for j in (1, 2, 3)])
        d = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        rows = level.join(ds, "lang").select("lang", "gram", "n", d.alias("d"), F.expr(f"substring(gram, 1, {k - 1})").alias("context"))
        sums = rows.groupBy("lang", "context").agg(F.sum("n").alias("total"), F.sum("d").alias("mass"), F.count("*").alias("kinds"))
        rows = rows.join(sums, ["lang", "context"])
        own = (F.col("n") - F.col("d")) / F.col("total")
        if k == 1:
            # the mass of unseen symbols is shared by all known ones and one unknown
            made = rows.select("lang", "gram", "context", (own + F.col("mass") / F.col("total") / (F.col("kinds") + 1)).alias("p"), (F.col("mass") / F.col("total") / (F.col("kinds") + 1)).alias("back"))
        else:
            lower = out[-1].select("lang", F.col("gram").alias("tail"), F.col("p").alias("low"))
            made = rows.withColumn("tail", F.expr("substring(gram, 2)")).join(lower, ["lang", "tail"]).select("lang", "gram", "context", (own + F.col("mass") / F.col("total") * F.col("low")).alias("p"), (F.col("mass") / F.col("total")).alias("back"))
        out.append(saved(made, "kn-order"))
    return out


class Model:
    """Sorted hash arrays of one language and their search."""

    def __init__(self, root: str, lang: str | None, order: int):
        key = file_key(key_of(lang))
        self.order = order
        self.grams = [(mapped(root, f"{key}-p{k}-hash"), mapped(root, f"{key}-p{k}-value")) for k in range(1, order + 1)]
        self.contexts = [(mapped(root, f"{key}-b{k}-hash"), mapped(root, f"{key}-b{k}-value")) for k in range(1, order + 1)]

    @staticmethod
    def look(table: tuple[np.ndarray, np.ndarray], h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        keys, values = table
        at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
        return keys[at] == h, values[at]

    def score(self, some: list[str]) -> np.ndarray:
        """Summed -log10 probability of each word, its end included."""
        codes, rows, owner = padded_codes(some, self.order)
        hs = gram_hashes(codes, self.order)
        p = np.zeros(len(rows))
        left = np.arange(len(rows))
        for k in range(self.order, 0, -1):
            at = rows[left]
            hit, value = self.look(self.grams[k - 1], hs[k - 1][at])
            p[left[hit]] += value[hit]
            left = left[~hit]
            if not len(left):
                break
            # context of k - 1 symbols before the place
            if k == 1:
                p[left] += self.contexts[0][1][0]
            else:
                seen, back = self.look(self.contexts[k - 1], hs[k - 2][rows[left] - 1])
                p[left[seen]] += back[seen]
        return -np.bincount(owner, p, len(some))


def store(levels: list[DataFrame], root: str) -> None:
    """Write each language's orders as sorted arrays."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        lang, k = pdf["lang"].iloc[0], int(pdf["k"].iloc[0])
        key = file_key(lang)
        for kind, col, value, size in (("p", "gram", "p", k), ("b", "context", "back", k - 1)):
            part = pdf if kind == "p" else pdf.drop_duplicates("context")
            codes = np.frombuffer("".join(part[col]).encode("utf-32-le", "surrogatepass"), np.uint32).astype(_U)
            h = gram_hashes(codes, size)[-1][size - 1 :: size] if size else np.zeros(1, _U)
            order = np.argsort(h)
            put_array(root, f"{key}-{kind}{k}-hash", h[order])
            put_array(root, f"{key}-{kind}{k}-value", np.log10(np.maximum(part[value].to_numpy(), 1e-12))[order])
        return pd.DataFrame({"lang": [lang], "k": [k], "n": [len(pdf)]})

    rows = None
    for k, level in enumerate(levels, 1):
        level = level.withColumn("k", F.lit(k))
        rows = level if rows is None else rows.unionByName(level)
    saved(rows.groupBy("lang", "k").applyInPandas(run, "lang string, k int, n long"), "kn-stored")


def measure(docs: DataFrame, root: str, order: int, keep_text: bool = True) -> DataFrame:
    """docs(text, lang, ...) with the columns OWN, and without text if that is not wanted."""
    kept = docs.drop(*OWN, "lower", "upper", "kept", "perplexity")
    names = [c for c in kept.columns if keep_text or c != "text"]
    schema = T.StructType([*kept.select(*names).schema.fields, *T._parse_datatype_string(", ".join(f"{k} {v}" for k, v in OWN.items())).fields])

    def run(batches):
        hashes = WordHashes()
        models: dict[str | None, Model] = {}
        known: dict[str | None, dict] = {}
        for b in thin(batches, 500):
            out: list[list] = [[] for _ in OWN]
            ws: list[list[bytes]] = []
            langs = column(b, "lang")
            for text in texts_of(b):
                w, chars, symbols, dup, repeat = base_counts(text, hashes)
                ws.append(w)
                for col, x in zip(out, (len(w), chars, symbols, dup, repeat, failed(len(w), repeat))):
                    col.append(x)
            for lang in set(langs):
                own = known.setdefault(lang, {})
                if len(own) > 300_000:
                    own.clear()
                new = list({x for w, la in zip(ws, langs) if la == lang for x in w if x not in own})
                if new:
                    if lang not in models:
                        models[lang] = Model(root, lang, order)
                    for k in range(0, len(new), 20_000):
                        part = new[k : k + 20_000]
                        own.update(zip(part, models[lang].score([x.decode("utf-8", "surrogatepass") for x in part]).tolist()))
            for w, lang in zip(ws, langs):
                out[6].append(round(sum(map(known[lang].__getitem__, w)) / len(w), 9) if w else None)
            kinds = [pa.int64()] * 5 + [pa.bool_(), pa.float64()]
            own_cols = [b.column(b.schema.get_field_index(c)) for c in names]
            yield pa.RecordBatch.from_arrays([*own_cols, *[pa.array(c, k) for c, k in zip(out, kinds)]], [*names, *OWN])

    return kept.mapInArrow(run, schema)


def bands(measured: DataFrame, width: float = WIDTH, least: float = LEAST) -> DataFrame:
    """lang -> lower, upper: from a histogram, so one row a language and bin moves."""
    bins = measured.where("perplexity_score is not null").groupBy(lang_key().alias("_lang"), F.round(F.col("perplexity_score") * STEP).alias("bin")).agg(F.count("*").alias("n"))
    bins = saved(bins, "quality-bins")
    middle = bins.groupBy("_lang").agg(F.expr("percentile(bin, 0.5, n)").alias("middle"))
    spread = bins.join(middle, "_lang").groupBy("_lang").agg(F.first("middle").alias("middle"), F.expr("percentile(abs(bin - middle), 0.5, n)").alias("mad"))
    half = F.greatest(1.4826 * F.col("mad"), F.lit(least * STEP)) * width
    return spread.select("_lang", ((F.col("middle") - half) / STEP).alias("lower"), ((F.col("middle") + half) / STEP).alias("upper"))


def judge(docs: DataFrame, order: int = ORDER, width: float = WIDTH, least: float = LEAST, keep_text: bool = True) -> DataFrame:
    """docs(doc_id, text, lang, ...) with OWN and kept."""
    root = f"{checkpoint_root(docs.sparkSession)}/kn-{uuid.uuid4().hex}"
    make_folder(root)
    with collecting() as tables:
        grams = saved(count_grams(docs, order), "kn-grams")
        store(kneser_ney(grams, order), root)
    release(docs.sparkSession, tables)
    rows = saved(measure(docs, root, order, keep_text), "quality-rows")
    drop_folder(root)
    # as many rows as languages: adaptive execution broadcasts it, or splits a hot language
    limits = saved(bands(rows, width, least), "quality-bands")
    limits = F.broadcast(limits) if limits.limit(10_001).count() <= 10_000 else limits
    inside = F.col("perplexity_score").between(F.col("lower"), F.col("upper"))
    out = rows.join(limits, lang_key() == F.col("_lang"), "left").drop("kept", "perplexity", "_lang").withColumn("perplexity", F.pow(F.lit(10.0), "perplexity_score"))
    return out.withColumn("kept", ~F.col("base_failed") & F.coalesce(inside, F.lit(False)))

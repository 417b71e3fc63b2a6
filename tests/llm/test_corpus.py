"""Corpus-wide operators and the pipeline against brute force."""

import collections
import itertools
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.conftest import MID, SMALL

from driftfields.llm import jaccard_join, line_dedup, lm_trie, quality_rules, registry, sharding, source_mixing
from driftfields.llm.common import clear_saved, pack_counts, pack_sorted, unpack_counts, unpack_sorted

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts, source="s", lang="en"):
    return spark.createDataFrame([(k, t, lang, source, len(t or "")) for k, t in enumerate(texts)], DOCS)


def all_docs(spark, sf=SMALL):
    return {r.doc_id: r for r in registry.table(spark, sf, "documents").collect()}


def test_packing_of_runs():
    rng = np.random.default_rng(0)
    for n in (0, 1, 255, 256, 257, 5000):
        k = np.sort(rng.integers(0, 2**63, n, dtype=np.uint64))
        c = rng.integers(1, 600, n)
        assert (unpack_sorted(pack_sorted(k)) == k).all() and (unpack_counts(pack_counts(c), n) == c).all()


# line dedup
def brute_lines(docs):
    seen, out = {}, {}
    for k in sorted(docs):
        kept = []
        for c in line_dedup.chunks_of(docs[k] or ""):
            t = "\n".join(c)
            if line_dedup.multi(c) and t in seen:
                continue
            seen[t] = k
            kept.append(t)
        out[k] = "\n".join(kept)
    return out


PASSAGE = [f"line {k} of a shared passage with some words" for k in range(14)]


def test_line_dedup_equals_brute_force(spark):
    rng = random.Random(1)
    own = lambda k: [f"own {k} {j} {rng.random()}" for j in range(rng.randint(0, 6))]
    texts = ["\n".join(own(k) + PASSAGE + own(k)) for k in range(6)] + ["", "one line", "a\n\n\n\n\n", "\n" * 9, "\n".join(["same"] * 300), "x\ny\nz"] * 2
    docs = documents(spark, texts).withColumn("removed_chunks", F.lit("clash"))
    got = {r.doc_id: r for r in line_dedup.dedup_lines(docs).collect()}
    assert {k: r.text for k, r in got.items()} == brute_lines(dict(enumerate(texts)))
    # all but the passage's edges go from later documents
    assert all(sum(x in got[k].text for x in PASSAGE) <= 6 for k in range(1, 6)) and all(x in got[0].text for x in PASSAGE)


def test_line_dedup_nulls_repeated_rows_and_empty(spark):
    rows = [(1, "a b\nc d\ne f\ng h", "en", "s", 1)] * 2 + [(2, None, None, None, None)]
    df = spark.createDataFrame(rows, DOCS)
    got = sorted((r.doc_id, r.text) for r in line_dedup.dedup_lines(df).collect())
    assert got == [(1, rows[0][1]), (1, rows[0][1]), (2, "")]
    assert line_dedup.dedup_lines(df.limit(0)).count() == 0


def test_op3_query(spark):
    docs = {k: r.text for k, r in all_docs(spark).items()}
    assert {r.doc_id: r.text for r in registry.op3_line_dedup(spark, SMALL).collect()} == brute_lines(docs)


def test_line_dedup_finds_short_passages_inside_longer_texts(spark):
    rng = random.Random(3)
    line = lambda n: " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))
    own = lambda: [line(rng.choice([3, 8, 20, 30])) for _ in range(rng.randint(4, 9))]
    texts, planted = [], []
    for n_lines in (1, 2, 3, 4, 5):
        for _ in range(12):
            sizes = [51 // n_lines + 1 + rng.randint(0, 6) for _ in range(n_lines)]
            passage = [line(n) for n in sizes]
            planted.append((len(texts) + 1, passage))
            texts += ["\n".join(own() + passage + own()) for _ in range(2)]
    got = {r.doc_id: r.text.split("\n") for r in line_dedup.dedup_lines(documents(spark, texts)).collect()}
    assert all(x not in got[k] and x in got[k - 1] for k, passage in planted for x in passage)
    # nothing else goes
    assert all(got[k] == [x for x in texts[k].split("\n") if x not in passage] for k, passage in planted)
    assert all(got[k - 1] == texts[k - 1].split("\n") for k, _ in planted)
    # short lines between long ones go, short lines at the edge may stay
    mixed = [line(30), line(4), line(5), line(40)]
    got = line_dedup.dedup_lines(documents(spark, ["\n".join(own() + mixed + own()) for _ in range(2)])).orderBy("doc_id").collect()
    assert not any(x in got[1].text for x in mixed)


# language model
def brute_lm(docs, order):
    train = [docs[k].encode().lower().split() + [None] for k in sorted(docs) if zlib.crc32(str(k).encode()) % 10]
    uni = collections.Counter(w for t in train for w in t)
    total = sum(uni.values())
    grams = [collections.Counter() for _ in range(order + 1)]
    for t in train:
        x = ["<s>"] + t
        for i in range(1, len(x)):
            for k in range(2, order + 1):
                if i - k + 1 >= 0:
                    grams[k][tuple(x[i - k + 1 : i + 1])] += 1
    ds = [lm_trie.discounts([sum(v == j for v in g.values()) for j in (1, 2, 3, 4)]) for g in grams]
    kids = collections.defaultdict(list)
    for k in range(2, order + 1):
        for g, c in grams[k].items():
            kids[k, g[:-1]].append(c)
    n1 = sum(v == 1 and w is not None for w, v in uni.items())
    unk = min(0.5, max(n1, 1) / (total + 1)) if total else 1.0

    def prob(ctx, w):
        p = uni[w] / total * (1 - unk) if uni[w] else unk
        for k in range(2, order + 1):
            cs = kids.get((k, tuple(ctx[-(k - 1) :]))) if len(ctx) >= k - 1 else None
            if not cs:
                break
            cut = lambda c, k=k: c - ds[k][min(c, 3) - 1]
            c = grams[k].get((*ctx[-(k - 1) :], w), 0)
            p = (cut(c) if c else 0) / sum(cs) + max(1e-12, 1 - sum(map(cut, cs)) / sum(cs)) * p
        return p

    return uni, total, prob


@pytest.mark.parametrize("order, shard", [(2, 4000), (3, 3000)])
def test_lm_equals_brute_force(spark, order, shard):
    docs = {k: r.text for k, r in all_docs(spark).items()}
    uni, total, prob = brute_lm(docs, order)
    got = lm_trie.train_and_score(registry.table(spark, SMALL, "documents"), order, shard).collect()
    assert len(got) == len(docs)
    for r in got[:60]:
        t = docs[r.doc_id].encode().lower().split() + [None]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(t), sum(uni[w] > 0 for w in t), total)
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 10 == 0)
        assert r.base_score == pytest.approx(sum(math.log10((uni[w] + 0.1) / (total + 0.1 * (len(uni) + 1))) for w in t))
        x = ["<s>", *t]
        assert r.score == pytest.approx(sum(math.log10(prob(x[max(0, i - order + 1) : i], x[i])) for i in range(1, len(x))), abs=len(t) * lm_trie.STEP)
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    # known continuations and the unknown word share one
    ctx = ["<s>", b"the"]
    assert sum(prob(ctx, w) for w in uni) + prob(ctx, b"\x00never") == pytest.approx(1)


def test_op4_query_is_a_trigram_model(spark):
    docs = {k: r.text for k, r in all_docs(spark).items()}
    _, _, prob = brute_lm(docs, 3)
    for r in registry.op4_lm_scoring(spark, SMALL).collect()[:40]:
        x = ["<s>", *docs[r.doc_id].encode().lower().split(), None]
        assert r.score == pytest.approx(sum(math.log10(prob(x[max(0, i - 2) : i], x[i])) for i in range(1, len(x))), abs=r.n_tokens * lm_trie.STEP)


def test_lm_of_order_five_equals_brute_force(spark):
    rng = random.Random(5)
    docs = {k: " ".join(rng.choice("abcd") for _ in range(rng.randint(1, 40))) for k in range(80)}
    _, _, prob = brute_lm(docs, 5)
    for r in lm_trie.train_and_score(documents(spark, list(docs.values())), 5, 300).collect():
        x = ["<s>", *docs[r.doc_id].encode().split(), None]
        assert r.score == pytest.approx(sum(math.log10(prob(x[max(0, i - 4) : i], x[i])) for i in range(1, len(x))), abs=r.n_tokens * lm_trie.STEP)


def test_lm_scores_other_texts_like_its_own(spark):
    """The words of texts read later get the ids, counts and weights of the model."""
    rng = random.Random(8)
    docs = documents(spark, [" ".join(f"w{rng.randrange(60)}" for _ in range(rng.randint(0, 90))) for _ in range(50)])
    docs = docs.select("doc_id", "text", lm_trie.is_held_out().alias("held_out"))
    root, ids = lm_trie.train(docs, 3, 200)
    own = {r.doc_id: r for r in lm_trie.score(ids, root).collect()}
    again = {r.doc_id: r for r in lm_trie.score(lm_trie.tokens(docs.repartition(3), root), root).collect()}
    assert len(own) == 50 and own == again


def test_lm_chunks_and_slices_do_not_change_scores(spark):
    import pyarrow as pa

    docs = documents(spark, [" ".join(f"w{k * j % 97}" for j in range(k)) for k in range(60)]).select("doc_id", "text", lm_trie.is_held_out().alias("held_out"))
    root, ids = lm_trie.train(docs, 3, 300)
    want = {r.doc_id: r.score for r in lm_trie.score(ids, root).collect()}
    batch = pa.Table.from_pandas(ids.toPandas()).cast(pa.schema([("chunk", pa.string()), ("doc_id", pa.int64()), ("held_out", pa.bool_()), ("ids", pa.list_(pa.int32()))])).combine_chunks().to_batches()
    trie = lm_trie.Trie(root)
    for tokens in (1, 50, 10**6):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(lm_trie, "SLICE_TOKENS", tokens)
            m.setattr(lm_trie, "OPEN_FILES", 3)
            got = {}
            for s in lm_trie.slices(iter(batch), trie, True):
                p = lm_trie.contexts(trie, s, 3, s.chunk.low[s.local])[1]
                got |= dict(zip(s.doc.to_pylist(), np.add.reduceat(np.log10(p), s.starts).tolist()))
        assert got == pytest.approx(want)


def test_lm_edges(spark):
    rows = {r.doc_id: r for r in lm_trie.train_and_score(documents(spark, [None, "", "A a a", "b" * 50, "a\x0bb c"] * 3)).collect()}
    assert len(rows) == 15 and rows[0].n_tokens == 1 and rows[2].n_tokens == 4 and rows[4].n_tokens == 3
    assert all(math.isfinite(r.score) and r.score <= 0 for r in rows.values())
    assert lm_trie.train_and_score(documents(spark, ["a"]).limit(0)).count() == 0
    only = lm_trie.train_and_score(documents(spark, ["a b"]).withColumn("doc_id", F.lit(next(k for k in range(99) if zlib.crc32(str(k).encode()) % 10 == 0)).cast("long"))).first()
    assert only.held_out and only.train_tokens == 0 and only.score == 0


# mixing
def test_mixing_equals_brute_force(spark):
    docs = all_docs(spark)
    size = collections.Counter()
    for r in docs.values():
        size[r.source] += len(r.text.encode())
    weights = {"src0": 5.0, "src1": 0.0}
    every = sum(weights.get(s, 1.0) for s in size)

    def count(doc, source):
        import hashlib

        u = (int(hashlib.md5(f"mix:{doc}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
        rate = weights.get(source, 1.0) / every * 2.0 * sum(size.values()) / size[source]
        k, p = 0, math.exp(-rate)
        c = p
        while c <= u:
            k += 1
            p *= rate / k
            c += p
        return k

    got = collections.Counter(r.doc_id for r in source_mixing.mix_sources(registry.table(spark, SMALL, "documents"), weights, epochs=2.0).collect())
    assert got == +collections.Counter({k: count(k, r.source) for k, r in docs.items()})


def test_mixing_edges(spark):
    rows = [(k, "t" * (k % 3), "en", [None, "a", "b"][k % 3], 1) for k in range(60)] + [(1, "t", "en", "a", 1)]
    df = spark.createDataFrame(rows, DOCS).withColumn("copy", F.lit("x"))
    out = source_mixing.mix_sources(df).collect()
    assert {r.source for r in out} <= {None, "a", "b"} and len(out) > 20
    by = collections.Counter((r.doc_id, r.source) for r in out)
    twice = [n for (d, s), n in by.items() if d == 1]
    assert not twice or twice[0] % 2 == 0
    assert source_mixing.mix_sources(df.limit(0)).count() == 0


def test_mixing_of_sources_without_bytes_and_of_high_rates(spark):
    big = [(k, "t" * 50_000, "en", "big", 1) for k in range(40)]
    df = spark.createDataFrame([*big, (100, "", "en", "none", 0), (101, None, "en", "none", 0), (200, "x" * 400, "en", "small", 1), (None, "y", "en", "big", 1)], DOCS)
    got = collections.Counter((r.doc_id, r.source) for r in source_mixing.mix_sources(df).collect())
    # 2 MB over 400 bytes, half of it: a mean of 2,500
    assert 2500 - 8 * 50 < got[200, "small"] < 2500 + 8 * 50
    assert sum(n for (_, s), n in got.items() if s == "none") <= 20
    rates = spark.createDataFrame([("a", 2500.3), ("b", 0.0), ("c", 3.5), ("d", 500.0)], "source string, rate double")
    for r in source_mixing.poisson_tables(rates).join(rates, "source").collect():
        c, p = 0.0, []
        for k in range(r.start + len(r.cdf)):
            c += math.exp(-r.rate + (k * math.log(r.rate) if r.rate else 0 if k == 0 else -math.inf) - math.lgamma(k + 1))
            p.append(c)
        assert r.cdf == pytest.approx(p[r.start :], abs=1e-9) and (r.start == 0 or p[r.start - 1] < 1e-20)


# quality
def brute_base(t):
    w = [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", t) if x]
    where = collections.defaultdict(list)
    for i in range(len(w) - 2):
        where[tuple(w[i : i + 3])].append(i)
    rep = {i + j for at in where.values() if len(at) > 1 for i in at for j in range(3)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if line.strip("\t\n\x0b\x0c\r "):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len(rep)


def test_base_counts(spark):
    rng = random.Random(2)
    for t in ["", "a b c a b c", "a a a a", "x y z\n\n x\nx", "#<|>$ \r\x0b a"] + ["".join(rng.choice("ab #\n\t*é ") for _ in range(200)) for _ in range(50)]:
        w, *rest = quality_rules.base_counts(t, quality_rules.WordHashes())
        assert (len(w), *rest) == brute_base(t)


def test_op7_query_and_bands(spark):
    docs = all_docs(spark)
    rows = registry.op7_quality_rules(spark, SMALL).collect()
    assert len(rows) == 200
    for r in rows:
        n, chars, symbols, dup, rep = brute_base(docs[r.doc_id].text)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, rep)
        assert r.base_failed == (n < 50 or 100 * rep > 50 * n)
        assert r.kept == (not r.base_failed and r.lower <= r.perplexity_score <= r.upper)


def test_quality_keeps_clean_documents(spark):
    got = registry.op7_quality_rules(spark, MID).join(registry.table(spark, MID, "labels"), "doc_id")
    clean = got.where("quality = 1 and not base_failed").agg(F.avg(F.col("kept").cast("int"))).first()[0]
    junk = got.where("quality = 0").agg(F.avg(F.col("kept").cast("int"))).first()[0]
    assert clean >= 0.99 and junk <= 0.5


def test_kneser_ney_against_brute_force(spark):
    texts = ["abab abba ba", "ab ba b", "aab"]
    order = 3
    words = collections.Counter(w for t in texts for w in t.split())
    top = collections.Counter()
    for w, n in words.items():
        s = "  " + w + " "
        for i in range(2, len(s)):
            top[s[i - 2 : i + 1]] += n
    levels = [top]
    for _ in range(order - 1):
        levels.insert(0, collections.Counter(g[1:] for g in levels[0]))

    def prob(g):
        k = len(g)
        c = levels[k - 1]
        ns = [sum(v == j for v in c.values()) for j in (1, 2, 3, 4)]
        y = ns[0] / (ns[0] + 2 * ns[1]) if ns[0] else 0.5
        d = [min(max(j - (j + 1) * y * ns[j] / ns[j - 1] if ns[j - 1] else 0.5 * j, 0.1 * j), j - 0.05) for j in (1, 2, 3)]
        same = {x: v for x, v in c.items() if x[:-1] == g[:-1]}
        cut = {x: d[min(v, 3) - 1] for x, v in same.items()}
        total = sum(same.values())
        if k == 1:
            return (c.get(g, 0) - cut.get(g, 0)) / total + sum(cut.values()) / total / (len(same) + 1)
        if not total:
            return prob(g[1:])
        return (same.get(g, 0) - cut.get(g, 0)) / total + sum(cut.values()) / total * prob(g[1:])

    df = documents(spark, texts)
    got = {}
    for level in quality_rules.kneser_ney(quality_rules.count_grams(df, order), order):
        got |= {r.gram: r.p for r in level.collect()}
    for level in levels:
        for g in level:
            assert got[g] == pytest.approx(prob(g))
    root = f"{quality_rules.checkpoint_root(spark)}/kn-test-{random.random()}"
    quality_rules.make_folder(root)
    quality_rules.store(quality_rules.kneser_ney(quality_rules.count_grams(df, order), order), root)
    m = quality_rules.Model(root, "en", order)
    for w in ("ab", "bbb", "cab", "abababab"):
        s = "  " + w + " "
        assert m.score([w])[0] == pytest.approx(-sum(math.log10(prob(s[i - 2 : i + 1])) for i in range(2, len(s))), abs=1e-9)


def test_quality_edges(spark):
    rows = [(1, None, None, None, None), (2, "", "xx", "s", 0), (3, "w" * 5000 + " é　", None, "s", 1)]
    df = spark.createDataFrame(rows, DOCS).withColumn("kept", F.lit(5)).withColumn("n_words", F.lit("x"))
    got = {r.doc_id: r for r in quality_rules.judge(df).collect()}
    assert len(got) == 3 and all(r.base_failed and not r.kept for r in got.values()) and got[3].n_words == 2
    assert quality_rules.judge(df.limit(0)).count() == 0


def test_quality_languages_of_any_name(spark):
    text = " ".join(f"word{k} and more" for k in range(60))
    langs = [None, "", "x" * 400, "a/b", "="]
    rows = [(None if k == 3 else k, text, langs[k % 5], "s", 1) for k in range(20)] + [(30, "zz" * 40_000, "", "s", 1)]
    got = quality_rules.judge(spark.createDataFrame(rows, DOCS).withColumn("lower", F.lit("x")).withColumn("perplexity", F.lit(1))).collect()
    assert len(got) == 21
    # the junk word of '' is unknown to the model of null
    by = {r.lang: r.perplexity_score for r in got if r.doc_id != 30}
    assert by[None] == by["a/b"] != by[""] and all(r.perplexity == pytest.approx(10**r.perplexity_score) for r in got)


# join
def brute_join(docs, shingle, num, den):
    sets = {}
    for k, t in docs.items():
        w = (t or "").encode().lower().split()
        sets[k] = frozenset(tuple(w[i : i + shingle]) for i in range(len(w) - shingle + 1)) if len(w) >= shingle else frozenset([tuple(w)] if w else [])
    parent = {k: k for k in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and den * both >= num * (len(sets[a]) + len(sets[b]) - both):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    return {k: (len(s), find(k)) for k, s in sets.items()}


@pytest.mark.parametrize("shingle, num", [(3, 90), (5, 80)])
def test_join_equals_brute_force_near_the_threshold(spark, shingle, num):
    rng = random.Random(num)
    texts = ["", " ", "a", "a b", "A B", "a b c", None]
    for n in (8, 12, 20, 40, 90, 300):
        base = [f"w{rng.randint(0, 400)}" for _ in range(n)]
        for _ in range(9):  # chains of small changes, around the threshold
            texts.append(" ".join(base))
            for _ in range(max(1, n // 60)):
                base[rng.randrange(len(base))] = f"w{rng.randint(0, 400)}"
            if rng.random() < 0.4:
                base.append(f"w{rng.randint(0, 400)}")
    rng.shuffle(texts)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join_components(documents(spark, texts), shingle, num).collect()}
    want = brute_join(dict(enumerate(texts)), shingle, num, 100)
    assert got == want and len({c for _, c in want.values()}) < len(texts) - 10


def test_join_of_many_copies_and_blocks(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK", 8)
    rng = random.Random(0)
    base = [f"w{k}" for k in range(60)]
    texts = [" ".join(base)] * 40
    for k in range(60):
        v = base.copy()
        v[rng.randrange(60)] = f"z{k}"
        texts.append(" ".join(v))
    for _ in range(20):
        v = base[:50] + [f"y{rng.random()}" for _ in range(10)]
        texts.append(" ".join(v))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join_components(documents(spark, texts)).collect()}
    assert got == brute_join(dict(enumerate(texts)), 3, 90, 100)


def test_join_of_copies_around_the_threshold_sends_few_links(spark, monkeypatch):
    """Near copies of one text that is not in the table's first place: most pairs just fail, all link through it."""
    monkeypatch.setattr(jaccard_join, "BLOCK", 16)
    rng = random.Random(4)
    base = [f"w{k}" for k in range(200)]

    def near(k):
        v = base.copy()
        for at in rng.sample(range(0, 200, 4), 4):
            v[at] = f"z{k}-{at}"
        return " ".join(v)

    texts = [near(k) for k in range(70)] + [" ".join(base)] + [" ".join(base[:150] + [f"q{k}-{j}" for j in range(50)]) for k in range(30)]
    want = brute_join(dict(enumerate(texts)), 3, 80, 100)
    sent = []
    real = jaccard_join._joining_links
    monkeypatch.setattr(jaccard_join, "_joining_links", lambda *a: sent.append(real(*a).count()) or real(*a))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join_components(documents(spark, texts), 3, 80).collect()}
    assert got == want and sum(sent) < len(texts)
    assert collections.Counter(c for _, c in want.values()).most_common(1)[0][1] == 71


def test_bitmaps_never_lose_a_link():
    rng = np.random.default_rng(0)
    for _ in range(200):
        u = np.unique(rng.integers(0, 2**63, rng.integers(1, 300), dtype=np.uint64))
        v = np.unique(np.concatenate((u[rng.random(len(u)) < 0.97], rng.integers(0, 2**63, rng.integers(0, 12), dtype=np.uint64))))
        if len(v) and jaccard_join.linked(u, v, 90, 100):
            p, q = jaccard_join.bitmap(u), jaccard_join.bitmap(v)
            to = min(len(p), len(q))
            assert jaccard_join.may_link(jaccard_join.fold(p, to), np.int64(len(u)), jaccard_join.fold(q, to), np.int64(len(v)), 90, 100)
            b = jaccard_join.Bands(90, 100)
            assert set(jaccard_join.tile_keys(u, b)) & set(jaccard_join.tile_keys(v, b))


def test_join_empty_and_op8(spark):
    assert jaccard_join.join_components(documents(spark, ["a"]).limit(0)).count() == 0
    docs = {k: r.text for k, r in all_docs(spark).items()}
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in registry.op8_ngram_join(spark, SMALL).collect()} == brute_join(docs, 3, 90, 100)


# sharding
def test_differencing_keeps_sums_and_is_tight():
    rng = random.Random(0)
    sizes = [rng.randint(1, 1000) for _ in range(400)]
    members, sums = sharding.difference([[s] for s in sizes], 7)
    assert sorted(k for m in members for k, _ in m) == list(range(400))
    assert [sum(sizes[k] for k, _ in m) for m in members] == sums
    greedy = [0] * 7
    for s in sorted(sizes, reverse=True):
        greedy[greedy.index(min(greedy))] += s
    assert max(sums) - min(sums) <= max(greedy) - min(greedy) + 2
    assert sharding.difference([], 3) == ([], []) and max(sharding.difference([[8], [7], [6], [5], [4]], 2)[1]) == 16


def test_sharding_query_and_levels(spark, monkeypatch):
    monkeypatch.setattr(sharding, "BUCKET_GROUPS", 10)
    monkeypatch.setattr(sharding, "FAN_IN", 3)
    monkeypatch.setattr(sharding, "CHUNK_ROWS", 2)
    docs = all_docs(spark)
    rows = registry.op9_sharding(spark, SMALL).collect()
    assert len(rows) == len(docs)
    load, where, slots = collections.Counter(), {}, collections.defaultdict(list)
    for r in rows:
        t = docs[r.doc_id].text
        assert r.size == len(t.encode()) + 8 and r.text_crc32 == zlib.crc32(t.encode()) and r.law == "bytes" and r.grown_shard is None
        load[r.shard] += r.size
        assert where.setdefault(t, r.shard) == r.shard
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(load) <= set(range(24))
    biggest = max(collections.Counter({t: sum(len(x.text.encode()) + 8 for x in docs.values() if x.text == t) for t in where}).values())
    # tiny buckets in many levels: looser than one pass over all groups
    assert max(load.values()) <= max(1.5 * sum(load.values()) / 24, 1.02 * biggest)


def test_sharding_edges(spark):
    df = documents(spark, [None, "", "a", "a", "b" * 9000])
    rows = sharding.shard(df.union(df), 3).collect()
    assert len(rows) == 10 and sorted(r.size for r in rows)[:4] == [8] * 4
    assert len({r.shard for r in rows if r.size == 9008}) == 1
    assert sharding.shard(df.limit(0)).count() == 0


# pipeline
def test_pipeline_stage_by_stage(spark):
    import sentencepiece

    import corpus_pipeline as C

    lib = sentencepiece.SentencePieceProcessor(model_file=registry.sentencepiece_codec.DEFAULT_MODEL)
    docs = registry.table(spark, SMALL, "documents")
    kept = C.quality(spark, docs, SMALL).cache()
    judged = {r.doc_id: r.kept for r in registry.op7_quality_rules(spark, SMALL).collect()}
    assert {r.doc_id for r in kept.collect()} == {k for k, v in judged.items() if v} and kept.columns == C.COLUMNS
    cut = C.lines(spark, kept, SMALL).cache()
    want = brute_lines({r.doc_id: r.text for r in kept.collect()})
    got = {r.doc_id: r.text for r in cut.collect()}
    assert all(got[k] == want[k] for k in got) and all(not want[k].split() for k in set(want) - set(got)) and cut.columns == C.COLUMNS
    one = C.near_duplicates(spark, cut, SMALL).cache()
    groups = brute_join(got, 5, 80, 100)
    assert {r.doc_id for r in one.collect()} == {k for k, (_, c) in groups.items() if k == c} and one.columns == C.COLUMNS
    mixed = C.mixing(spark, one, SMALL).cache()
    assert {r.doc_id for r in mixed.collect()} <= {r.doc_id for r in one.collect()} and mixed.columns == C.COLUMNS
    final = C.encoding(spark, mixed, SMALL).collect()
    assert collections.Counter(r.doc_id for r in final) == collections.Counter(r.doc_id for r in mixed.collect())
    assert all(r.ids == lib.encode(got[r.doc_id]) and r.round_trip for r in final)
    whole = C.run(spark, SMALL).collect()
    assert collections.Counter((r.doc_id, tuple(r.ids)) for r in whole) == collections.Counter((r.doc_id, tuple(r.ids)) for r in final)


def test_pipeline_edges(spark):
    import corpus_pipeline as C

    text = "\n".join(f"line {k} has some words of its own in it" for k in range(30))
    rows = [(1, text, "en", "a", 1), (1, text, "en", "a", 1), (2, text + " more", None, None, None), (None, text.upper(), "en", "a", 1), (3, None, "en", "b", 0), (4, "", "", "b", 0), (5, "w " * 30_000, "en", "a", 1)]
    odd = spark.createDataFrame(rows, DOCS).withColumn("kept", F.lit(1)).withColumn("copy", F.lit("x")).withColumn("component_id", F.lit(2))
    for docs in (odd, odd.limit(0)):
        for name, step in C.STAGES:
            out = step(spark, docs, SMALL)
            got = out.collect()
            assert name == "sentencepiece" or out.columns == C.COLUMNS
            assert docs is odd or not got
    kept = {r.doc_id for r in C.near_duplicates(spark, odd, SMALL).collect()}
    assert {3, 4, 5, 1} <= kept and 2 not in kept
    assert sum(r.round_trip for r in C.encoding(spark, odd, SMALL).collect()) == len(rows)


def test_queries_with_sql(spark):
    import duckdb

    import verify_local

    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    for name, sql in registry.SQL.items():
        df = registry.QUERIES[name](spark, SMALL)
        cur = con.execute(sql)
        cols = [d[0] for d in cur.description]
        assert verify_local.canon([tuple(r) for r in df.collect()], df.columns) == verify_local.canon(cur.fetchall(), cols)


def test_saved_tables_can_be_cleared(spark):
    assert clear_saved(spark) > 0 and clear_saved(spark) == 0

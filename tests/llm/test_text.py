"""Piece codec, counts, chat format and transport streams against the public library and brute force."""

import hashlib
import os
import random
import struct
import zlib
from array import array

import pytest
import sentencepiece
from pyspark.sql import functions as F
from tests.conftest import SMALL

from driftfields.llm import chat_format, elias_fano, pieces, registry, sentencepiece_codec, token_counts, ts_media
from driftfields.llm.sentencepiece_codec import DEFAULT_MODEL, load_bytes

ODD = ["", " ", "  a  b ", "a" * 500, "漢字 ▁x", "\x00\x01 😀😀", "x\n\n\ty\r z", "☃☃ñ☃", "the " * 300]


def varint(n):
    out = b""
    while n > 127:
        out += bytes([n & 127 | 128])
        n >>= 7
    return out + bytes([n])


def field(tag, value):
    if isinstance(value, int):
        return varint(tag << 3) + varint(value)
    return varint(tag << 3 | 2) + varint(len(value)) + value


def model_bytes(vocabulary, kind=1, byte_fallback=False):
    """A model file: (piece, score, type) rows."""
    out = b"".join(field(1, field(1, p.encode()) + varint(2 << 3 | 5) + struct.pack("<f", s) + field(3, k)) for p, s, k in vocabulary)
    out += field(2, field(3, kind) + field(35, int(byte_fallback)))
    return out + field(3, field(1, b"identity") + field(3, 1) + field(4, 0) + field(5, 1))


def as_unigram(raw):
    """The public vocabulary as a unigram model, its two placeholder scores softened so that 32-bit sums stay exact."""
    m = pieces.PieceModel.parse(raw)
    return model_bytes([(p, max(s, -40000.0), k) for p, s, k in zip(m.pieces, m.scores, m.kinds)], 1, True)


@pytest.fixture(scope="module")
def raw():
    return load_bytes(DEFAULT_MODEL)


@pytest.fixture(scope="module")
def texts(spark):
    rng = random.Random(5)
    real = [r.text for r in registry.table(spark, SMALL, "documents").select("text").limit(60).collect()]
    return ODD + real + ["".join(rng.choice("abcde \n.thineroa0123漢é☃") for _ in range(200)) for _ in range(60)]


def test_merge_ids_equal_the_library(raw, texts):
    m, lib = pieces.PieceModel.parse(raw).prepare(), sentencepiece.SentencePieceProcessor(model_proto=raw)
    encoder = pieces.Encoder(m)
    for t in texts:
        want = lib.encode(t)
        assert pieces.encode(m, t) == want and pieces.encode(m, t, chunk=7) == want
        assert array("i", encoder.ids(t)).tolist() == array("i", pieces.Encoder(m, 1).ids(t)).tolist() == want
        assert pieces.decode(m, want) == lib.decode(want)


def test_unigram_ids_and_counts_equal_the_library(raw, texts):
    proto = as_unigram(raw)
    m, lib = pieces.PieceModel.parse(proto).prepare(), sentencepiece.SentencePieceProcessor(model_proto=proto)
    for t in texts:
        want = lib.encode(t)
        assert pieces.encode(m, t) == want
        assert token_counts.count_text(m, t) == pieces.best_count(m, m.surface(t))[0] == len(want)


SMALL_VOCAB = [("<unk>", 0.0, 2), ("▁", -3.0, 1), ("a", -1.0, 1), ("b", -2.0, 1), ("ab", -3.0, 1), ("▁a", -4.0, 1), ("aab", -4.0, 1), ("bb", -4.0, 1), ("<x>", 0.0, 4), ("a▁b", -5.5, 1)]


@pytest.mark.parametrize("text", ["ab", "aab abb", "a b", "ba<x>ab", "zzz ab qq", "a b a b", "zqa"])
def test_ties_unknown_and_user_pieces_as_the_library(text):
    proto = model_bytes(SMALL_VOCAB)
    m, lib = pieces.PieceModel.parse(proto).prepare(), sentencepiece.SentencePieceProcessor(model_proto=proto)
    assert m.forced is None  # a piece crosses a space mark
    assert pieces.encode(m, text) == lib.encode(text)
    assert pieces.best_count(m, m.surface(text))[0] == len(lib.encode(text))


def as_given(raw):
    """The public vocabulary as a unigram model, with its own scores."""
    m = pieces.PieceModel.parse(raw)
    proto = model_bytes(list(zip(m.pieces, m.scores, m.kinds)), 1, True)
    return pieces.PieceModel.parse(proto).prepare(), sentencepiece.SentencePieceProcessor(model_proto=proto)


def test_counts_equal_the_library_with_scores_as_given(raw, texts):
    m, lib = as_given(raw)
    known, forgetful = token_counts.Counts(m), token_counts.Counts(m)
    assert known.step == 64 and not known.plain
    joined = [" ".join(t or "" for t in texts), "  ".join(t or "" for t in texts[:40]), "\n é the\n".join(t or "" for t in texts[:40])]
    for t in [*texts, *joined, None, "", " ", "\n", "x" * 700, " " + "the" * 400]:
        forgetful.sure.clear()
        forgetful.ranges.clear()
        want = len(lib.encode(t or ""))
        assert known.text(t) == known.text(t) == forgetful.text(t) == pieces.best_count(m, m.surface(t))[0] == want
    assert known.sure and any(len(x) > 1 for x in known.ranges.values())  # words whose count depends on the words before


def test_counts_equal_the_library_on_random_vocabularies():
    rng = random.Random(3)
    for _ in range(200):
        scale, rows = rng.choice([1, 30, 1e3, 5e4, 1.1e5, 1e6, 1e9]), {}
        for _ in range(rng.randint(3, 14)):
            s = -rng.random() * scale * rng.choice([1, 1, 1e-3, 1e-5])
            rows["".join(rng.choice("abcd") for _ in range(rng.randint(1, 4)))] = rng.choice([s, float(round(s)), s, -1e9])
        proto = model_bytes([("<unk>", 0.0, 2), *((p, s, 1) for p, s in rows.items())])
        m, lib = pieces.PieceModel.parse(proto).prepare(), sentencepiece.SentencePieceProcessor(model_proto=proto)
        for _ in range(5):
            t = "".join(rng.choice("abcde ") for _ in range(rng.randint(1, 60)))
            assert pieces.best_count(m, m.surface(t))[0] == len(lib.encode(t)), (rows, t)


def test_window_stays_bounded(raw):
    m = pieces.PieceModel.parse(raw).prepare()
    w = pieces.Window(m)
    t = "thinereron" * 20000
    early = sum(1 for _ in w.feed(t))
    assert early > 0.99 * (early + len(list(w.finish()))) and w.widest <= 40 * m.longest


def test_ids_become_final_inside_the_query_texts(spark, raw):
    m = pieces.PieceModel.parse(raw).prepare()
    texts = [r.text for r in registry.table(spark, SMALL, "documents").select("text").collect()]
    nothing_remembered = pieces.Encoder(m, 0)
    n = sum(len(nothing_remembered.ids(t)) // 4 for t in texts)
    assert nothing_remembered.early > 0.98 * n and nothing_remembered.widest <= 40 * m.longest
    remembering = pieces.Encoder(m)
    assert [remembering.ids(t) for t in texts] == [nothing_remembered.ids(t) for t in texts]


def test_window_waits_while_a_piece_can_grow(raw):
    m = pieces.PieceModel.parse(model_bytes(SMALL_VOCAB)).prepare()
    w = pieces.Window(m)
    w.advance("▁a")
    assert w.pairs("▁") == []  # "a▁b" may still begin at the a, "▁a" has another path
    w.advance("b")
    assert [s for _, s in w.pairs("z")] == ["▁", "ab"]  # of equal paths the longest last piece, as in the library
    assert w.early == 2 and w.pairs(final=True) == []


def test_codec_on_rows(spark):
    df = spark.createDataFrame([(1, t, 7) for t in ODD] + [(2, None, 7)], "doc_id long, text string, ids int")
    got = sentencepiece_codec.decode(sentencepiece_codec.encode(df)).collect()
    assert len(got) == len(ODD) + 1 and all(r.decoded == (r.text or "").replace("▁", " ") for r in got)
    both = sentencepiece_codec.encode(df, decoded_col="decoded").collect()
    assert sorted(map(str, both)) == sorted(map(str, got))
    assert sentencepiece_codec.encode(df.limit(0)).count() == 0
    n = token_counts.count_tokens(df.withColumnRenamed("ids", "n_pieces")).collect()
    assert {r.n_pieces for r in n if not r.text} == {0}


def test_op1_and_op10_queries(spark, raw):
    lib = sentencepiece.SentencePieceProcessor(model_proto=raw)
    docs = {r.doc_id: r.text for r in registry.table(spark, SMALL, "documents").collect()}
    for r in registry.op1_sentencepiece(spark, SMALL).collect():
        assert r.ids == lib.encode(docs[r.doc_id]) and r.round_trip and r.n_ids == len(r.ids)
    _, lib = as_given(raw)
    counts = registry.op10_token_counts(spark, SMALL).collect()
    assert len(counts) == len(docs)
    for r in counts:
        assert r.n_pieces == len(lib.encode(docs[r.doc_id]))


# chat
CHATS = [(1, 0, "system", "s"), (1, 1, "user", "a <|im_end|> \\ <\\|x"), (1, 2, "assistant", "<|im_start|>assistant ok"), (2, 0, "assistant", "early"), (3, 0, "user", None), (3, 1, None, "x"), (4, 0, "user", "q"), (5, 0, "us\\er\n<|", "t\n\n<"), (6, 0, "user", ""), (6, 1, "assistant", ""), (7, 1, "user", "dup"), (7, 1, "user", "dup")]


def test_chat_round_trip_and_machine(spark):
    df = spark.createDataFrame(CHATS, "conv_id long, turn long, role string, text string").withColumn("segments", F.lit(1))
    made = chat_format.format_chats(df)
    rows = {r.conv_id: r for r in made.select("*", chat_format.parse_chats(F.col("formatted")).alias("turns"), chat_format.loss_texts(F.col("formatted"), F.col("loss_spans")).alias("loss")).collect()}
    want: dict = {}
    for c, _, role, text in CHATS:
        want.setdefault(c, []).append((role or "", text or ""))
    for c, turns in want.items():
        r = rows[c]
        assert [(t.role, t.text) for t in r.turns] == turns and r.n_turns == len(turns)
        assert r.loss == [t for role, t in turns if role == "assistant"]
        assert r.formatted == "".join(s.text for s in r.segments)
        assert r.formatted.count("<|im_start|>") == len(turns) == r.formatted.count("<|im_end|>")
    assert {c: (r.valid, r.bad_turn) for c, r in rows.items()} == {1: (True, None), 2: (False, 0), 3: (False, 1), 4: (False, 1), 5: (False, 0), 6: (True, None), 7: (False, 1)}
    assert chat_format.format_chats(df.limit(0)).count() == 0


def test_chat_plan_is_native(spark):
    p = registry.op2_chat_format(spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in p and "Arrow" not in p and "Pandas" not in p


def test_op2_probe(spark):
    r = registry.op2_chat_format(spark, SMALL).where("conv_id = -1").first()
    assert r.loss_chars == len(registry.LINE) and r.loss_sha256 == hashlib.sha256(registry.LINE.encode()).hexdigest() and r.valid


# transport streams
@pytest.mark.parametrize("n", [0, 1, 191, 192, 193, 15360, 15361, 200_000])
def test_stream_round_trip(n):
    payload = os.urandom(ts_media.padded("x" * n)[1].__len__())
    ts = ts_media.mux(payload)
    s = ts_media.demux(ts)
    assert s.payload == payload and len(ts) % 188 == 0 and (s.jumps, s.repeats, s.damaged) == (0, 0, 0)
    assert s.programs == {1: ts_media.PMT_PID} and s.streams == {ts_media.DATA_PID: 6}
    assert [p for p, *_ in s.index] == [k * ts_media.PTS_STEP for k in range(len(s.index))]
    assert ts_media.seek(ts, s.index[-1][0]) == max(at for _, at, key in s.index if key)


def test_stream_faults_are_seen():
    ts = ts_media.mux(os.urandom(192 * 400))
    k = 188 * 30
    assert ts_media.demux(ts[:k] + ts[k + 188 :]).jumps == 1
    twice = ts_media.demux(ts[: k + 188] + ts[k:])
    assert twice.repeats == 1 and twice.payload == ts_media.demux(ts).payload
    broken = bytearray(ts)
    broken[10] ^= 1
    assert ts_media.demux(bytes(broken)).damaged >= 1
    assert ts_media.demux(b"").payload == b"" and ts_media.demux(ts[:-5]).damaged >= 1


def test_media_query_columns(spark):
    df = spark.createDataFrame([(1, "é" * 100), (2, None), (3, ""), (4, "é" * 100)], "doc_id long, text string").withColumn("media", F.lit(1))
    rows = {r.doc_id: r for r in ts_media.store(df).collect()}
    for r in rows.values():
        n, payload = ts_media.padded("é" * 100 if r.doc_id in (1, 4) else "")
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert r.media_sha256 == hashlib.sha256(r.media).hexdigest() and r.media_bytes == len(r.media)
    assert rows[1].media_sha256 == rows[4].media_sha256 and rows[2].payload_bytes == 192
    assert registry.op6_transport_streams(spark, SMALL).count() == 200 and ts_media.store(df.limit(0)).count() == 0


def test_elias_fano():
    import numpy as np

    rng = np.random.default_rng(0)
    for n, top in [(0, 10), (1, 1), (5, 6), (900, 1000), (3000, 2**60), (300, 2**64 - 1)]:
        k = np.unique(rng.integers(0, top, n, dtype=np.uint64))
        k = np.unique(np.concatenate((k, np.arange(top // 2, top // 2 + n, dtype=np.uint64))))  # a dense stretch
        e = elias_fano.EliasFano(elias_fano.build(k))
        assert (e.find(k) == np.arange(len(k))).all() and (not len(k) or (e.at(np.arange(len(k))) == k).all())
        q = rng.integers(0, top, 500, dtype=np.uint64)
        at = {int(v): i for i, v in enumerate(k)}
        assert e.find(q).tolist() == [at.get(int(v), -1) for v in q]

"""Removal of repeated passages as content-defined chunks of lines.

A text is cut into lines at "\\n". A line of ``LONG`` words or more is a chunk of
its own, wherever it stands. Between long lines, shorter ones form chunks of two
lines or more that end where a line's hash is less than that of the line before
and not more than that of the line behind (``max_lines`` at most); that depends
on the line before and the two behind. Of a repeated passage, all long lines go
and all chunks of short lines between them; what can stay is short lines at its
edges and single short lines between long ones. A passage of over 50 words in at
most five lines has a long line. Long lines, and chunks of several lines with a
word, that occur more than once in the corpus are compared byte by byte, and of
equal ones only the first, by (doc_id, position), stays.

Three narrow tables carry this: chunk hashes (counted with map-side combine);
texts of chunks whose hash repeats, joined to their documents by key; and the
positions to cut. A hot passage is one counted key; joins on it can be split by
the skew handling of adaptive execution.

Null text counts as empty, a null doc_id joins with nothing, so its text stays
whole; texts of any length are cut whole. A text of which nothing is left is ''. Rows with
equal (doc_id, text) are one document and all are kept alike; an empty table
gives no rows. Other columns pass through; own columns n_chunks and
removed_chunks are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftfields.llm.common import forget, saved, texts_of, thin

MAX_LINES = 64
#: 51 words in five lines leave one line of 11 words at least.
LONG = 11


def is_long(line: str) -> bool:
    return len(line.split(None, LONG - 1)) >= LONG


def chunks_of(text: str, max_lines: int = MAX_LINES) -> list[list[str]]:
    """The text's lines, cut into chunks.

    A cut depends on four lines around it at most, so inside equal passages all
    cuts are equal. Only what is longer than max_lines without a cut (runs of
    equal short lines) is cut further from its start on.
    """
    lines = text.split("\n")
    n = len(lines)
    long = np.fromiter(map(is_long, lines), bool, n)
    end = np.zeros(n, bool)
    end[long] = True
    end[:-1] |= long[1:]
    end[-1] = True
    if n > 3:
        short = ~long
        near = short[:-3] & short[1:-2] & short[2:-1] & short[3:]
        if near.any():
            h = np.zeros(n, np.uint64)
            for k in np.flatnonzero(short).tolist():
                h[k] = xxhash.xxh3_64_intdigest(lines[k].encode("utf-8", "surrogatepass"))
            end[1:-2] |= near & (h[:-3] > h[1:-2]) & (h[1:-2] <= h[2:-1])
    out, at = [], 0
    for e in (np.flatnonzero(end) + 1).tolist():
        while e - at > max_lines:
            out.append(lines[at : at + max_lines])
            at += max_lines
        out.append(lines[at:e])
        at = e
    return out


def multi(chunk: list[str]) -> bool:
    """Several lines with a word, or a long line."""
    return any(x.split() for x in chunk) if len(chunk) > 1 else is_long(chunk[0])


def _hash(chunk: str) -> int:
    h = xxhash.xxh3_64_intdigest(chunk.encode("utf-8", "surrogatepass"))
    return h - (1 << 64) if h >> 63 else h


def dedup_lines(docs: DataFrame, max_lines: int = MAX_LINES) -> DataFrame:
    """docs(doc_id, text, ...) with repeated chunks cut out of text; adds n_chunks and removed_chunks."""
    cut = lambda text: chunks_of(text or "", max_lines)
    docs = docs.drop("n_chunks", "removed_chunks").withColumn("_key", F.xxhash64("text"))
    rest = [c for c in docs.columns if c != "_key"]
    narrow = docs.select("doc_id", "_key", "text")

    def hashes(batches):
        for b in thin(batches):
            ids, keys = b.column(0).to_pylist(), b.column(1).to_pylist()
            out: tuple[list, ...] = ([], [], [], [])
            for i, k, text in zip(ids, keys, texts_of(b)):
                for pos, c in enumerate(cut(text)):
                    if multi(c):
                        for col, x in zip(out, (i, k, pos, _hash("\n".join(c)))):
                            col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int32()), pa.array(out[3], pa.int64())], ["doc_id", "_key", "pos", "h"])

    found = saved(narrow.mapInArrow(hashes, "doc_id long, _key long, pos int, h long"), "line-chunks")
    repeated = found.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    wanted = found.join(repeated, "h", "left_semi").groupBy("doc_id", "_key").agg(F.collect_set("pos").alias("at"))
    candidates = narrow.join(wanted, ["doc_id", "_key"])

    def read(batches):
        for b in thin(batches):
            ids, keys, at = b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(b.schema.get_field_index("at")).to_pylist()
            out: tuple[list, ...] = ([], [], [], [], [])
            for i, k, pos, text in zip(ids, keys, at, texts_of(b)):
                own = cut(text)
                for p in pos:
                    c = "\n".join(own[p])
                    for col, x in zip(out, (i, k, p, _hash(c), c)):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int32()), pa.array(out[3], pa.int64()), pa.array(out[4], pa.string())], ["doc_id", "_key", "pos", "h", "chunk"])

    members = saved(candidates.mapInArrow(read, "doc_id long, _key long, pos int, h long, chunk string"), "line-members")
    forget(found)
    place = F.struct("doc_id", "pos", "_key")
    first = members.groupBy("h", "chunk").agg(F.min(place).alias("first"))
    drop = members.join(first, ["h", "chunk"]).where(place != F.col("first")).groupBy("doc_id", "_key").agg(F.collect_set("pos").alias("_at"))
    schema = T.StructType([*(T.StructField("text", T.StringType()) if f.name == "text" else f for f in docs.schema.fields if f.name != "_key"), T.StructField("n_chunks", T.LongType()), T.StructField("removed_chunks", T.LongType())])

    def keep(batches):
        for b in thin(batches):
            at = b.column(b.schema.get_field_index("_at")).to_pylist()
            texts, n, gone = [], [], []
            for pos, text in zip(at, texts_of(b)):
                own = cut(text)
                bad = set(pos or ())
                texts.append("\n".join("\n".join(c) for p, c in enumerate(own) if p not in bad) if bad else text or "")
                n.append(len(own))
                gone.append(len(bad))
            cols = [pa.array(texts, pa.string()) if c == "text" else b.column(b.schema.get_field_index(c)) for c in rest]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(n, pa.int64()), pa.array(gone, pa.int64())], [*rest, "n_chunks", "removed_chunks"])

    return docs.join(drop, ["doc_id", "_key"], "left").select(*rest, "_at").mapInArrow(keep, schema)

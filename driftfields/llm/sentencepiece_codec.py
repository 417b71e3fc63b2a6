"""SentencePiece encoding and decoding by a streaming best-path window.

encode(docs, model) adds ``ids`` (array<int>), decode(df, model) adds the text
read back from ids. Null and empty texts have no ids and decode to ''. Every
row is kept, repeated rows too; other columns pass through untouched. A text
with U+2581 decodes to a space there, as in the public library.

Each text is one stream through a window. Where no piece crosses into a space
mark, all paths meet at a word's end and its ids become final there; words
repeat, so a path that the window found from such a boundary to the next is
remembered (within a bound). Texts of any length are encoded whole; an empty
table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from driftfields.llm import pieces as P
from driftfields.llm.common import texts_of, thin

DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MODEL_LIMIT = 64 << 20
REMEMBERED = 300_000
LONG_PART = 256


def load_bytes(path: str) -> bytes:
    """A model file, which goes to every executor and so has a size limit."""
    with open(path, "rb") as f:
        data = f.read(MODEL_LIMIT + 1)
    if len(data) > MODEL_LIMIT:
        raise ValueError(f"{path} is larger than {MODEL_LIMIT} bytes")
    return data


_MODELS: dict = {}


def prepared(data: bytes, kind: int | None) -> P.PieceModel:
    key = (hash(data), kind)
    if key not in _MODELS:
        _MODELS[key] = P.PieceModel.parse(data).prepare(kind)
    return _MODELS[key]


def merge_unknown(model: P.PieceModel, ids: np.ndarray) -> np.ndarray:
    """Unknown runs that a cut between parts has split count as one piece."""
    if model.byte_fallback or len(ids) < 2:
        return ids
    return ids[np.concatenate(([True], (ids[1:] != model.unk) | (ids[:-1] != model.unk)))]


class _Decoder:
    """Ids to text: byte pieces joined as UTF-8, space marks as spaces, the added first space taken off."""

    def __init__(self, m: P.PieceModel):
        self.first = m.dummy_prefix
        self.raw = [b"" if k == P.CONTROL else " ⁇ ".encode() if k == P.UNKNOWN else bytes([int(p[3:5], 16)]) if k == P.BYTE else p.replace(P.SPACE, " ").encode() for p, k in zip(m.pieces, m.kinds)]

    def text(self, ids: list[int]) -> str:
        t = b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace")
        return t[1:] if self.first and t.startswith(" ") else t


def encode(docs: DataFrame, model_path: str = DEFAULT_MODEL, text_col: str = "text", out_col: str = "ids", kind: int | None = None, decoded_col: str | None = None) -> DataFrame:
    """docs with the ids of each text, and with the text read back from them if decoded_col is named.

    Own columns of these names are replaced.
    """
    data = docs.sparkSession.sparkContext.broadcast(load_bytes(model_path))
    own = [out_col] + ([decoded_col] if decoded_col else [])
    kept = docs.drop(*own)
    schema = T.StructType([*kept.schema.fields, T.StructField(out_col, T.ArrayType(T.IntegerType(), False), False), *([T.StructField(decoded_col, T.StringType(), False)] if decoded_col else [])])

    def run(batches):
        model = prepared(data.value, kind)
        encoder, back = P.Encoder(model, REMEMBERED, LONG_PART), _Decoder(model)
        for b in thin(batches, 500):
            flat, ends, texts = [], [0], []
            for text in texts_of(b, text_col):
                part = encoder.ids(text)
                if not model.byte_fallback:
                    part = merge_unknown(model, np.frombuffer(part, np.int32)).tobytes()
                flat.append(part)
                ends.append(ends[-1] + len(part) // 4)
                if decoded_col:
                    texts.append(back.text(np.frombuffer(part, np.int32).tolist()))
            values = pa.Array.from_buffers(pa.int32(), ends[-1], [None, pa.py_buffer(b"".join(flat))])
            made = [pa.ListArray.from_arrays(pa.array(ends, pa.int32()), values)] + [pa.array(texts, pa.string())] * bool(decoded_col)
            yield pa.RecordBatch.from_arrays([*b.columns, *made], [*b.schema.names, *own])

    return kept.mapInArrow(run, schema)


def decode(df: DataFrame, model_path: str = DEFAULT_MODEL, ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """df with the text of its ids; null ids decode to ''."""
    data = df.sparkSession.sparkContext.broadcast(load_bytes(model_path))
    kept = df.drop(out_col)
    schema = T.StructType([*kept.schema.fields, T.StructField(out_col, T.StringType(), False)])

    def run(batches):
        back = _Decoder(prepared(data.value, None))
        for b in thin(batches):
            lists = b.column(b.schema.get_field_index(ids_col))
            out = [back.text(x.values.to_numpy(zero_copy_only=False).tolist() if x.is_valid else []) for x in lists]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.string())], [*b.schema.names, out_col])

    return kept.mapInArrow(run, schema)


__all__ = ["DEFAULT_MODEL", "decode", "encode", "load_bytes"]

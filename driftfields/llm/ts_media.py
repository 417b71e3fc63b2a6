"""MPEG transport streams: a byte payload as elementary packets of one program, and the way back.

Writing: a program association table, a program map table and one private
elementary stream (type 0x06). The payload is cut into elementary packets of
``PES_PAYLOAD`` bytes, each with a presentation time stamp (90 kHz, ``PTS_STEP``
apart, modulo 2**33) and carried in 188-byte packets; the first packet of every
``RAP_EVERY``-th elementary packet is marked as a random-access point and
carries the program clock. Short last packets are filled by adaptation fields.
Tables are repeated before every random-access point.

Reading: the tables are parsed from the bytes (check sums verified), continuity
counters are checked per stream, elementary packets are put together again and
their stamps kept. Lost, repeated or damaged packets are counted, not hidden.

Null text: empty. The payload is the UTF-8 text filled with spaces up to a
positive multiple of 192 bytes, so an empty text has 192. Each row is one
stream; repeated rows give equal streams; an empty table gives no rows. Other
columns are not read.
"""

from __future__ import annotations

import hashlib
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from driftfields.llm.common import column, texts_of

PACKET, SYNC = 188, 0x47
PAT_PID, PMT_PID, DATA_PID = 0x0000, 0x1000, 0x0100
PROGRAM = 1
PES_PAYLOAD = 192 * 80
PTS_STEP = 3600
RAP_EVERY = 12
PAD = 192


def crc_table() -> list[int]:
    """Check sums of PSI sections: polynomial 0x04C11DB7, most significant bit first."""
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = (c << 1 ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        out.append(c)
    return out


_CRC = crc_table()


def psi_crc(data: bytes) -> int:
    c = 0xFFFFFFFF
    for b in data:
        c = (c << 8 & 0xFFFFFFFF) ^ _CRC[c >> 24 ^ b]
    return c


def _section(table: int, ident: int, body: bytes) -> bytes:
    head = bytes([table]) + (0xB000 | len(body) + 9).to_bytes(2, "big") + ident.to_bytes(2, "big") + b"\xc1\x00\x00"
    return head + body + psi_crc(head + body).to_bytes(4, "big")


PAT = _section(0x00, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big"))
PMT = _section(0x02, PROGRAM, (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00" + b"\x06" + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00")


def _table_packet(pid: int, section: bytes, count: int) -> bytes:
    return (bytes([SYNC, 0x40 | pid >> 8, pid & 255, 0x10 | count & 15, 0]) + section).ljust(PACKET, b"\xff")


def _stamp(pts: int) -> bytes:
    return bytes([0x21 | pts >> 29 & 0x0E, pts >> 22 & 255, 0x01 | pts >> 14 & 0xFE, pts >> 7 & 255, 0x01 | pts << 1 & 0xFE])


def _pcr(pts: int) -> bytes:
    return (pts << 15 | 0x7E00).to_bytes(6, "big")


def mux(payload: bytes) -> bytes:
    """The transport stream of a payload."""
    out, count, tables = [], 0, 0
    for k, at in enumerate(range(0, len(payload), PES_PAYLOAD)):
        part = payload[at : at + PES_PAYLOAD]
        pts = k * PTS_STEP & (1 << 33) - 1
        pes = b"\x00\x00\x01\xbd" + (len(part) + 8).to_bytes(2, "big") + b"\x84\x80\x05" + _stamp(pts) + part
        key = k % RAP_EVERY == 0
        if key:
            out += [_table_packet(PAT_PID, PAT, tables), _table_packet(PMT_PID, PMT, tables)]
            tables += 1
        first = 176 if key else 184
        body = pes[first:]
        # the first packet: flags and clock when it is a random-access point
        start, field_ = pes[:first], b"\x07\x50" + _pcr(pts) if key else b""
        room = 184 - len(field_) - len(start)
        if room or key:
            if not field_:
                field_ = bytes([room - 1]) + (b"\x00" if room > 1 else b"")
                field_ = field_.ljust(room, b"\xff")
            else:
                field_ = (bytes([7 + room]) + field_[1:]).ljust(8 + room, b"\xff")
        out.append(bytes([SYNC, 0x40 | DATA_PID >> 8, DATA_PID & 255, (0x30 if field_ else 0x10) | count & 15]) + field_ + start)
        count += 1
        full = len(body) // 184
        if full:
            block = np.empty((full, PACKET), np.uint8)
            block[:, 0], block[:, 1], block[:, 2] = SYNC, DATA_PID >> 8, DATA_PID & 255
            block[:, 3] = 0x10 | (np.arange(count, count + full) & 15)
            block[:, 4:] = np.frombuffer(body, np.uint8, full * 184).reshape(full, 184)
            out.append(block.tobytes())
            count += full
        rest = body[full * 184 :]
        if rest:
            room = 184 - len(rest)
            fill = (bytes([room - 1]) + (b"\x00" if room > 1 else b"")).ljust(room, b"\xff")
            out.append(bytes([SYNC, DATA_PID >> 8, DATA_PID & 255, 0x30 | count & 15]) + fill + rest)
            count += 1
    return b"".join(out)


@dataclass
class Stream:
    """What demux() found: payload of the first program's first stream, and (stamp, byte offset, is key) per elementary packet."""

    payload: bytes = b""
    index: list[tuple[int, int, bool]] = field(default_factory=list)
    packets: int = 0
    programs: dict[int, int] = field(default_factory=dict)
    streams: dict[int, int] = field(default_factory=dict)
    jumps: int = 0
    repeats: int = 0
    damaged: int = 0


def _sections(data: np.ndarray, at: np.ndarray, out: Stream, table: int) -> list[bytes]:
    """The sections, check sums verified, of one table identifier that begin in the packets at these rows."""
    found = []
    for row in data[at]:
        p = row.tobytes()
        if not p[1] & 0x40 or p[3] & 0x30 == 0x20:
            continue
        k = 4 + (1 + p[4] if p[3] & 0x20 else 0)
        k += 1 + p[k]
        n = 3 + ((p[k + 1] & 15) << 8 | p[k + 2])
        s = p[k : k + n]
        if len(s) < n or psi_crc(s):
            out.damaged += 1
        elif s[0] == table:
            found.append(s)
    return list(dict.fromkeys(found))


def demux(ts: bytes) -> Stream:
    """Read a transport stream from its bytes."""
    out = Stream(packets=len(ts) // PACKET)
    data = np.frombuffer(ts, np.uint8, out.packets * PACKET).reshape(-1, PACKET)
    bad = (data[:, 0] != SYNC) | (data[:, 1] & 0x80 != 0)
    out.damaged = int(bad.sum()) + (len(ts) % PACKET > 0)
    data = data[~bad]
    pid = (data[:, 1].astype(np.int32) & 31) << 8 | data[:, 2]
    for s in _sections(data, np.flatnonzero(pid == PAT_PID), out, 0x00):
        for k in range(8, len(s) - 4, 4):
            out.programs[s[k] << 8 | s[k + 1]] = (s[k + 2] & 31) << 8 | s[k + 3]
    for program in out.programs.values():
        for s in _sections(data, np.flatnonzero(pid == program), out, 0x02):
            k = 12 + ((s[10] & 15) << 8 | s[11])
            while k < len(s) - 4:
                out.streams[(s[k + 1] & 31) << 8 | s[k + 2]] = s[k]
                k += 5 + ((s[k + 3] & 15) << 8 | s[k + 4])
    if not out.streams:
        return out
    own = data[pid == next(iter(out.streams))]
    own = own[own[:, 3] & 0x10 != 0]
    if not len(own):
        return out
    step = (own[1:, 3].astype(np.int16) - own[:-1, 3]) & 15
    same = np.concatenate(([False], (step == 0) & (own[1:, 4:] == own[:-1, 4:]).all(axis=1))) if (step == 0).any() else np.zeros(len(own), bool)
    out.repeats = int(same.sum())
    own = own[~same]
    out.jumps = int((((own[1:, 3].astype(np.int16) - own[:-1, 3]) & 15) != 1).sum())
    field_len = np.where(own[:, 3] & 0x20, own[:, 4].astype(np.int64) + 1, 0)
    key = (own[:, 3] & 0x20 != 0) & (field_len > 1) & (own[:, 5] & 0x40 != 0)
    starts = np.flatnonzero(own[:, 1] & 0x40)
    parts, size = [], 0
    for a, b in zip(starts, np.append(starts[1:], len(own))):
        rows, lens = own[a:b], field_len[a:b]
        inner = slice(1, len(rows) - (lens[-1] > 0 and len(rows) > 1))
        plain = rows[inner][:, 4:].tobytes() if not lens[inner].any() else b"".join(r[4 + n :].tobytes() for r, n in zip(rows[inner], lens[inner]))
        pes = rows[0, 4 + lens[0] :].tobytes() + plain + (rows[-1, 4 + lens[-1] :].tobytes() if lens[-1] > 0 and len(rows) > 1 else b"")
        want = pes[4] << 8 | pes[5]
        if pes[:3] != b"\x00\x00\x01" or len(pes) - 6 != want:
            out.damaged += 1
            continue
        h, body = pes[9:14], pes[9 + pes[8] :]
        pts = (h[0] >> 1 & 7) << 30 | h[1] << 22 | h[2] >> 1 << 15 | h[3] << 7 | h[4] >> 1
        out.index.append((pts, size, bool(key[a])))
        parts.append(body)
        size += len(body)
    out.payload = b"".join(parts)
    return out


def seek(ts: bytes, pts: int) -> int:
    """Byte offset in the payload of the last random-access point whose stamp is not after pts (0 if none)."""
    return max((at for p, at, key in demux(ts).index if key and p <= pts), default=0)


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    want = max(PAD, -(-len(raw) // PAD) * PAD)
    return len(raw), raw.ljust(want, b" ")


SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, media binary"


def store(docs: DataFrame, keep_media: bool = True) -> DataFrame:
    """docs(doc_id, text) -> the stream of each text (column media, if kept) and what reading it back gives."""
    schema = SCHEMA if keep_media else SCHEMA.rpartition(",")[0]

    def run(batches):
        for b in batches:
            rows = []
            for doc, text in zip(column(b, "doc_id"), texts_of(b)):
                n, payload = padded(text)
                ts = mux(payload)
                s = demux(ts)
                keys = sum(k for *_, k in s.index)
                feature = f"programs={len(s.programs)};streams={len(s.streams)};packets={s.packets};pes={len(s.index)};first_pts={s.index[0][0]};last_pts={s.index[-1][0]};random_access={keys};jumps={s.jumps};repeats={s.repeats};damaged={s.damaged}"
                row = (doc, n, len(s.payload), hashlib.sha256(s.payload).hexdigest(), zlib.crc32(s.payload[-16:]), len(ts), hashlib.sha256(ts).hexdigest(), feature, ts)
                rows.append(row if keep_media else row[:-1])
                if len(rows) >= 200:
                    yield _batch(rows, keep_media)
                    rows = []
            if rows:
                yield _batch(rows, keep_media)

    return docs.select("doc_id", "text").mapInArrow(run, schema)


def _batch(rows: list[tuple], keep_media: bool) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "media"]
    cols = list(zip(*rows))
    n = 9 if keep_media else 8
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds[:n])], names[:n])

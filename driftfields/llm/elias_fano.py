"""Monotone sequences of uint64 in about 2 + log2(universe / length) bits a value, with batch search.

Values are split: low bits are packed, high parts are unary in a bit vector that
begins with a zero (a value's bit stands one behind its high part plus its
index). Zeros of that vector are counted per 64-bit word, so the run of values
that share a high part is found by one search over these counts and one look-up
inside a word; its length is the number of ones that follow.
"""

from __future__ import annotations

import numpy as np

_U = np.uint64
# place of the r-th one of a byte
_ONE_AT = np.full((256, 8), 8, np.uint64)
for _b in range(256):
    _z = [k for k in range(8) if _b >> k & 1]
    _ONE_AT[_b, : len(_z)] = _z
_EACH = _U(0x0101010101010101)
_HIGH = _U(0x8080808080808080)

ARRAYS = ("head", "low", "upper", "zeros")


def build(values: np.ndarray) -> dict[str, np.ndarray]:
    """values: sorted, distinct or not."""
    n = len(values)
    first = int(values[0]) if n else 0
    span = int(values[-1]) - first + 1 if n else 1
    width = max(0, (span // max(n, 1)).bit_length() - 1)
    v = values - _U(first)
    high = (v >> _U(width)).astype(np.int64)
    bits = n + (int(high[-1]) if n else 0) + 2
    unary = np.zeros((-(-bits // 64) + 2) * 64, np.uint8)
    unary[high + np.arange(1, n + 1)] = 1
    upper = np.packbits(unary, bitorder="little").view(_U)
    low = np.zeros(-(-n * width // 64) + 2, _U)
    if width and n:
        part = v & _U((1 << width) - 1)
        p = np.arange(n, dtype=np.int64) * width
        word, off = p >> 6, (p & 63).astype(_U)
        # every word but the padding is where some value begins
        first_in = np.flatnonzero(np.concatenate(([True], word[1:] != word[:-1])))
        low[: len(first_in)] = np.bitwise_or.reduceat(part << off, first_in)
        over = np.flatnonzero((p & 63) + width > 64)
        low[word[over] + 1] |= part[over] >> (_U(64) - off[over])
    ones = np.bitwise_count(upper).astype(np.int64)
    zeros = np.concatenate(([0], np.cumsum(64 - ones)))[:-1]
    return {"head": np.array([first, n, width, span], _U), "low": low, "upper": upper, "zeros": zeros}


class EliasFano:
    def __init__(self, arrays: dict[str, np.ndarray]):
        self.first, self.n, self.width, self.span = (int(x) for x in arrays["head"])
        self.low, self.upper, self.zeros = (arrays[k] for k in ARRAYS[1:])
        self.mask = _U((1 << self.width) - 1)

    def low_of(self, i: np.ndarray) -> np.ndarray:
        if not self.width:
            return np.zeros(len(i), _U)
        p = i * self.width
        word, off = p >> 6, (p & 63).astype(_U)
        return (self.low[word] >> off | self.low[word + 1] << (_U(64) - off)) & self.mask

    def _zero(self, k: np.ndarray) -> np.ndarray:
        """Place of the k-th zero (from 0) of the upper bits."""
        word = np.searchsorted(self.zeros, k, side="right") - 1
        rest = (k - self.zeros[word]).astype(_U)
        x = ~self.upper[word]
        # ones of x up to and with each byte, side by side
        s = x - (x >> _U(1) & _U(0x5555555555555555))
        s = (s & _U(0x3333333333333333)) + (s >> _U(2) & _U(0x3333333333333333))
        s = ((s + (s >> _U(4))) & _U(0x0F0F0F0F0F0F0F0F)) * _EACH
        eighth = np.bitwise_count((rest * _EACH | _HIGH) - s & _HIGH).astype(_U) << _U(3)
        rest -= (s << _U(8)) >> eighth & _U(255)
        byte = x >> eighth & _U(255)
        return word * 64 + (eighth + _ONE_AT[byte, rest]).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key, -1 where it is missing."""
        out = np.full(len(keys), -1, np.int64)
        if not self.n or not len(keys):
            return out
        v = keys - _U(self.first)  # keys below wrap round and are too large
        inside = np.flatnonzero(v < _U(self.span))
        v = v[inside]
        high = (v >> _U(self.width)).astype(np.int64)
        want = v & self.mask
        zero = self._zero(high)
        lo = zero - high
        word, off = zero + 1 >> 6, (zero + 1 & 63).astype(_U)
        behind = ~(self.upper[word] >> off | self.upper[word + 1] << (_U(64) - off))
        run = np.bitwise_count((behind & (~behind + _U(1))) - _U(1)).astype(np.int64)
        far = np.flatnonzero(run == 64)
        if len(far):
            run[far] = self._zero(high[far] + 1) - zero[far] - 1
        top = lo + run
        # values that share a high part are a short run as a rule, a long one where keys are dense
        hi = top.copy()
        live = np.flatnonzero(run > 0)
        while len(live):
            mid = (lo[live] + hi[live]) >> 1
            less = self.low_of(mid) < want[live]
            lo[live[less]] = mid[less] + 1
            hi[live[~less]] = mid[~less]
            live = live[lo[live] < hi[live]]
        found = np.flatnonzero(lo < top)
        found = found[self.low_of(lo[found]) == want[found]]
        out[inside[found]] = lo[found]
        return out

    def at(self, i: np.ndarray) -> np.ndarray:
        """Values by index."""
        ones = np.arange(len(self.zeros), dtype=np.int64) * 64 - self.zeros
        word = np.searchsorted(ones, i, side="right") - 1
        rest = i - ones[word]
        bits = np.unpackbits(np.ascontiguousarray(self.upper[word]).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        place = word * 64 + (np.cumsum(bits, axis=1) <= rest[:, None]).sum(axis=1)
        return ((place - i - 1).astype(_U) << _U(self.width) | self.low_of(i)) + _U(self.first)

    def all(self) -> np.ndarray:
        """Every value, in order."""
        i = np.arange(self.n, dtype=np.int64)
        place = np.flatnonzero(np.unpackbits(np.ascontiguousarray(self.upper).view(np.uint8), bitorder="little"))[: self.n]
        return ((place - i - 1).astype(_U) << _U(self.width) | self.low_of(i)) + _U(self.first)

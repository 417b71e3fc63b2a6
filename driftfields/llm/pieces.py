"""Piece vocabularies (SentencePiece model files) and windowed best-path segmentation.

A model file is read directly; nothing is trained. Two path rules share one
streaming window:

- unigram models: the path with the largest sum of scores. For an end, starts
  are tried from the left and a later one must be strictly better, so of equal
  paths the one with the longest last piece stays; an unknown character costs
  the least score less 10.
- merge (BPE) models: the path whose every neighbouring pair of pieces keeps
  its boundary under the merge order. Each prefix has exactly one such path, so
  the same backpointer window gives the ids of greedy merging without a queue.

The window's sums are exact doubles. Counts add as the public library does, in
32-bit floats: starts are tried from the left, sums are rounded and compared,
and where a start's score lies beyond FAR, later scores count from it. The bonus
of user-defined pieces is the documented one; installed versions of the library
choose otherwise in a few close cases (the given vocabulary has no such pieces).
"""

from __future__ import annotations

import re
import struct
from array import array
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import ahocorasick

NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2
SPACE = "▁"
UNKNOWN_COST = 10.0
#: Fixed value: the score beyond which the public library counts scores anew (found by trying small vocabularies).
FAR = 100_000.0


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(field number, value) of a protocol-buffer message."""
    at, end = 0, len(data)

    def varint(at: int) -> tuple[int, int]:
        out = shift = 0
        while True:
            b = data[at]
            at += 1
            out |= (b & 127) << shift
            shift += 7
            if b < 128:
                return out, at

    while at < end:
        key, at = varint(at)
        kind = key & 7
        if kind == 0:
            value, at = varint(at)
        elif kind == 2:
            n, at = varint(at)
            value, at = data[at : at + n], at + n
        else:
            n = 4 if kind == 5 else 8
            value, at = data[at : at + n], at + n
        yield key >> 3, value


@dataclass
class PieceModel:
    pieces: list[str] = field(default_factory=list)
    scores: list[float] = field(default_factory=list)
    kinds: list[int] = field(default_factory=list)
    kind: int = UNIGRAM
    byte_fallback: bool = False
    dummy_prefix: bool = True
    squeeze_spaces: bool = True
    escape_spaces: bool = True

    @classmethod
    def parse(cls, data: bytes) -> PieceModel:
        m = cls()
        for tag, value in _fields(data):
            if tag == 1:
                x = dict(_fields(value))
                m.pieces.append(x.get(1, b"").decode())
                m.scores.append(struct.unpack("<f", x[2])[0] if 2 in x else 0.0)
                m.kinds.append(x.get(3, NORMAL))
            elif tag == 2:
                x = dict(_fields(value))
                m.kind, m.byte_fallback = x.get(3, UNIGRAM), bool(x.get(35, 0))
            elif tag == 3:
                x = dict(_fields(value))
                if x.get(2):
                    raise ValueError("models with a character map for normalisation are not supported")
                m.dummy_prefix, m.squeeze_spaces, m.escape_spaces = (bool(x.get(k, 1)) for k in (3, 4, 5))
        if m.kind not in (UNIGRAM, BPE) or UNUSED in m.kinds and m.kind == BPE:
            raise ValueError("only unigram models and merge models without unused pieces are supported")
        return m

    def __post_init__(self):
        self._ready = False

    def prepare(self, kind: int | None = None) -> PieceModel:
        """Build the matcher; kind reads the vocabulary by another rule than the file's."""
        if kind:
            self.kind = kind
        self.unk = self.kinds.index(UNKNOWN)
        self.byte_ids = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, self.kinds)) if k == BYTE}
        plain = [s for s, k in zip(self.scores, self.kinds) if k == NORMAL]
        low, high = (min(plain), max(plain)) if plain else (0.0, 0.0)
        self.unk_score = single(low - UNKNOWN_COST)
        self.matcher = ahocorasick.Automaton()
        self.score_of: dict[int, float] = {}
        self.id_of: dict[str, int] = {}
        inner, breaks = False, set()
        for i, (p, s, k) in enumerate(zip(self.pieces, self.scores, self.kinds)):
            if k in (NORMAL, USER):
                self.id_of[p] = i
                self.score_of[i] = s if k == NORMAL else single(len(p.encode()) * high) - 0.1
                self.matcher.add_word(p, (len(p), i, self.score_of[i]))
                inner |= SPACE in p.lstrip(SPACE)
                if "\n" in p and len(p) > 1:
                    breaks.add("\n")
        self.matcher.make_automaton()
        self.longest = max(map(len, self.id_of), default=1)
        self.pairs = {p[k : k + 2] for p in self.id_of for k in range(len(p) - 1)}
        #: No piece crosses from a letter into a space mark, nor a line end: paths always meet there.
        self.forced = None if inner or breaks else re.compile(f"{SPACE}+[^{SPACE}\n]*|[^{SPACE}\n]+|\n")
        #: characters that are pieces, so that no unknown one stands between
        self.letters = {p for p in self.id_of if len(p) == 1}
        self.fits: dict[int, bool] = {}
        if self.kind == BPE:
            self._spines()
        self._ready = True
        return self

    # merge models: how a piece's outer symbols grow
    def _spines(self) -> None:
        rank = {p: -self.scores[i] for p, i in self.id_of.items()}
        self.rank = rank
        inf = float("inf")
        self.right: dict[int, list[tuple[str, float]]] = {}
        self.left: dict[int, list[tuple[str, float]]] = {}
        for p, i in self.id_of.items():
            parts, lefts, rights = list(p), [], []
            while len(parts) > 1:
                best = min((rank[parts[k] + parts[k + 1]], k) for k in range(len(parts) - 1) if parts[k] + parts[k + 1] in rank) if any(parts[k] + parts[k + 1] in rank for k in range(len(parts) - 1)) else None
                if best is None:
                    break
                r, k = best
                if k == 0:
                    lefts.append((parts[0], r))
                if k == len(parts) - 2:
                    rights.append((parts[-1], r))
                parts[k : k + 2] = [parts[k] + parts[k + 1]]
            if len(parts) == 1:  # others are never made by merging
                self.left[i], self.right[i] = [*lefts, (p, inf)], [*rights, (p, inf)]

    def keeps_boundary(self, a: int, b: int) -> bool:
        """True if merging never joins across a|b."""
        ra, lb, rank = self.right[a], self.left[b], self.rank
        i = j = 0
        while True:
            (x, rx), (y, ly) = ra[i], lb[j]
            r = rank.get(x + y)
            if r is not None and r < rx and r <= ly:
                return False
            if rx <= ly:
                if i == len(ra) - 1:
                    return True
                i += 1
            else:
                j += 1

    def surface(self, text: str | None) -> str:
        """The text as the pieces see it."""
        t = text or ""
        if self.squeeze_spaces:
            t = re.sub(" +", " ", t.strip(" "))
        if t and self.dummy_prefix:
            t = " " + t
        return t.replace(" ", SPACE) if self.escape_spaces else t

    def segments(self, text: str | None) -> list[str]:
        t = self.surface(text)
        return self.forced.findall(t) if self.forced and self.escape_spaces else [t] if t else []


class Window:
    """Best paths to the positions of a stream; only what may still change is kept.

    last[p] and size[p] are the id (below 0: unknown) and the length of the last
    piece of the best path to position p of the window. Survivors are the end and
    the positions from which a piece can still grow past it. When their back paths
    all pass one boundary, everything before it is final and leaves the window.
    """

    def __init__(self, model: PieceModel):
        self.m = model
        self.text = ""
        self.last, self.size = [-1], [0]
        self.best = [0.0]  # unigram models
        self.widest = self.early = 0
        self.check_at = 4 * model.longest

    def advance(self, part: str) -> None:
        """Extend the best paths by some characters; nothing becomes final."""
        m, last, size = self.m, self.last, self.size
        off, head, shift = len(self.text), "", 1
        if off and m.longest > 1:
            head = self.text[-(m.longest - 1) :]
            shift = off - len(head) + 1
        self.text += part
        last += [-1] * len(part)
        size += [1] * len(part)
        hits = m.matcher.iter(head + part)  # by end, longest first
        if m.kind == BPE:
            fits, right = m.fits, m.right
            for e, (n, i, _) in hits:
                e += shift
                if last[e] < 0:  # places before this part come out as they did
                    before = last[e - n]
                    if before >= 0:
                        ok = fits.get(before << 32 | i)
                        if ok is None:
                            if len(fits) > 300_000:
                                fits.clear()
                            ok = fits[before << 32 | i] = i in right and m.keeps_boundary(before, i)
                        if not ok:
                            continue
                    elif i not in right:
                        continue
                    last[e] = i
                    size[e] = n
        else:
            best = self.best
            best.extend([float("-inf")] * len(part))
            odd = [] if m.letters.issuperset(part) else [off + k + 1 for k, c in enumerate(part) if c not in m.letters]
            odd.append(len(last))  # ends of characters without a piece, tried after all pieces that end there
            k = 0
            for e, (n, i, s) in hits:
                e += shift
                while odd[k] < e:
                    self._unknown(odd[k])
                    k += 1
                if e > off:
                    v = best[e - n] + s
                    if v > best[e]:
                        best[e], last[e], size[e] = v, i, n
            for e in odd[k:-1]:
                self._unknown(e)
        if len(last) > self.widest:
            self.widest = len(last)

    def _unknown(self, e: int) -> None:
        v = self.best[e - 1] + self.m.unk_score
        if v > self.best[e]:
            self.best[e], self.last[e], self.size[e] = v, -1, 1

    def meet(self, follow: str = "") -> int:
        """The boundary where all survivors' paths meet; follow is the next character, if known."""
        end, text = len(self.text), self.text
        if follow and text[-1:] + follow not in self.m.pairs:
            return end  # no piece grows past the end
        tail, match = text + follow, self.m.matcher.match
        alive = {p for p in range(max(0, end - self.m.longest + 1), end) if match(tail[p:])}
        alive.add(end)
        while len(alive) > 1:
            p = max(alive)
            alive.discard(p)
            alive.add(p - self.size[p])
        return alive.pop()

    def settle(self, follow: str = "", final: bool = False) -> list[int]:
        """The ends of the pieces up to the meeting boundary, or to the end; drop() takes them out."""
        ends, p, size = [], len(self.text) if final else self.meet(follow), self.size
        while p > 0:
            ends.append(p)
            p -= size[p]
        ends.reverse()
        return ends

    def drop(self, n: int, pieces: int, final: bool) -> None:
        if n:
            self.text = self.text[n:]
            del self.last[:n], self.size[:n]
            if self.m.kind == UNIGRAM:
                del self.best[:n]
            if not final:
                self.early += pieces
        self.check_at = max(4 * self.m.longest, 2 * len(self.last))

    def pairs(self, follow: str = "", final: bool = False) -> list[tuple[int, str]]:
        """(id, text) of the pieces that are final now."""
        ends, last, size, text, unk = self.settle(follow, final), self.last, self.size, self.text, self.m.unk
        out = [(last[p] if last[p] >= 0 else unk, text[p - size[p] : p]) for p in ends]
        self.drop(ends[-1] if ends else 0, len(ends), final)
        return out

    def ids(self, follow: str = "", final: bool = False) -> list[int]:
        """Ids of the pieces that are final now."""
        ends, last = self.settle(follow, final), self.last
        out = [last[p] for p in ends]
        if -1 in out:
            return to_ids(self.m, self.pairs(follow, final))
        self.drop(ends[-1] if ends else 0, len(ends), final)
        return out

    def feed(self, text: str) -> Iterator[tuple[int, str]]:
        """Consume characters; yield (id, text) of pieces as they become final."""
        step = 4 * self.m.longest
        for k in range(0, len(text), step):
            self.advance(text[k : k + step])
            if len(self.last) > self.check_at:
                yield from self.pairs(text[k + step : k + step + 1])

    def finish(self) -> Iterator[tuple[int, str]]:
        yield from self.pairs(final=True)


def path(model: PieceModel, parts: Iterable[str]) -> Iterator[tuple[int, str]]:
    """(id, text) of the best path over a stream of text parts."""
    w = Window(model)
    for part in parts:
        yield from w.feed(part)
    yield from w.finish()


def to_ids(model: PieceModel, found: Iterable[tuple[int, str]]) -> list[int]:
    """Ids as the public library gives them: unknown characters as bytes, or neighbouring ones as one unknown piece."""
    out: list[int] = []
    for i, s in found:
        if i == model.unk and model.byte_fallback:
            out += [model.byte_ids[b] for b in s.encode("utf-8", "surrogatepass")]
        elif i != model.unk or not out or out[-1] != model.unk:
            out.append(i)
    return out


def single(x: float) -> float:
    """The nearest 32-bit float."""
    return struct.unpack("<f", struct.pack("<f", x))[0]


def short_count(m: PieceModel, text: str, base: float = 0.0) -> tuple[int, float, list]:
    """best_count() over a text no longer than a window, and the (end, score) of the pieces at its start."""
    n = len(text)
    starts: list[list] = [[] for _ in range(n + 1)]
    for e, (length, _, s) in m.matcher.iter(text):
        starts[e + 1 - length].append((e + 1, s))
    score, count = array("f", bytes(4 * n + 4)), [-1] * (n + 1)
    score[0], count[0] = base, 0
    top, odd = 0, not m.letters.issuperset(text)
    for p in range(n):
        v = score[p]
        if v > FAR or v < -FAR:
            for e in range(p + 1, top + 1):
                if count[e] >= 0:
                    score[e] -= v
            v = 0.0
        k = count[p] + 1
        for e, s in starts[p]:
            s += v
            if count[e] < 0 or s > score[e] and single(s) > score[e]:
                score[e], count[e] = s, k
                if e > top:
                    top = e
        if odd and text[p] not in m.letters:
            s = single(v + m.unk_score)
            if count[p + 1] < 0 or s > score[p + 1]:
                score[p + 1], count[p + 1] = s, k - 1 + len(text[p].encode("utf-8", "surrogatepass"))
                top = max(top, p + 1)
    return count[n], score[n], starts[0]


class Encoder:
    """Ids of whole texts: one window a text, fed span by span.

    Where the window is empty, a span whose path it found before is taken from
    memory (within a bound); a span is remembered if the window was empty before
    it and all survivors met at its end. Spans are words if no piece crosses
    into a space mark, else stretches of the text, and nothing is remembered.
    """

    def __init__(self, model: PieceModel, remembered: int = 300_000, longest_span: int = 256):
        self.m, self.remembered, self.longest_span = model, remembered, longest_span
        self.known: dict[str, bytes] = {}
        self.early = self.widest = 0

    def ids(self, text: str | None) -> bytes:
        """32-bit ids, one after another."""
        m, known, out = self.m, self.known, []
        spans = m.segments(text)
        w, words, fresh, final = Window(m), bool(m.forced), True, len(spans) - 1
        for k, span in enumerate(spans):
            if fresh:
                part = known.get(span)
                if part is not None:
                    out.append(part)
                    continue
                if words:
                    w.last[0] = -1  # no merge reaches back over a word's start
            short = len(span) <= self.longest_span
            if short:
                w.advance(span)
                found = []
            else:
                found = to_ids(m, w.feed(span))
            found += w.ids(spans[k + 1][0] if k < final else "", k == final)
            part = array("i", found).tobytes()
            out.append(part)
            empty = len(w.last) == 1
            if fresh and words and empty and short and self.remembered:
                if len(known) >= self.remembered:
                    known.clear()
                known[span] = part
            fresh = empty
        self.early += w.early
        self.widest = max(self.widest, w.widest)
        return b"".join(out)


def encode(model: PieceModel, text: str | None, chunk: int = 1 << 16) -> list[int]:
    t = model.surface(text)
    return to_ids(model, path(model, (t[k : k + chunk] for k in range(0, len(t), chunk))))


def decode(model: PieceModel, ids: Iterable[int]) -> str:
    """The text of ids: byte pieces joined as UTF-8, space marks as spaces, the added first space taken off."""
    out = bytearray()
    for i in ids:
        k = model.kinds[i]
        if k == BYTE:
            out.append(int(model.pieces[i][3:5], 16))
        elif k == UNKNOWN:
            out += " ⁇ ".encode()
        elif k != CONTROL:
            out += model.pieces[i].replace(SPACE, " ").encode()
    text = out.decode("utf-8", "replace")
    return text[1:] if model.dummy_prefix and text.startswith(" ") else text


def best_count(model: PieceModel, text: str, base: float = 0.0) -> tuple[int, float]:
    """(number of ids, score) of the best unigram path over text from a score of base.

    Scores are 32-bit floats and starts are tried from the left, as in the public
    library; where a start's score lies beyond FAR, the scores of later ends count
    from it. The automaton gives matches by end; a start is tried when all of its
    are known, and only ``longest`` places behind and ahead are kept, in rings.
    """
    size = model.longest + 1
    score, count, flag = array("f", bytes(4 * size)), [-1] * size, [False] * size  # flag: the last piece is an unknown run
    score[0], count[0] = base, 0
    starts: list[list] = [[] for _ in range(size)]
    ends = model.matcher.iter(text)
    hit = next(ends, None)
    for at, letter in enumerate(text):
        while hit is not None and hit[0] < at + model.longest:
            length, _, s = hit[1]
            starts[(hit[0] + 1 - length) % size].append(((hit[0] + 1) % size, s))
            hit = next(ends, None)
        p = at % size
        v, k = score[p], count[p]
        if v > FAR or v < -FAR:
            for e in range(size):
                if e != p and count[e] >= 0:
                    score[e] -= v
            v = 0.0
        for e, s in starts[p]:
            s += v
            if count[e] < 0 or s > score[e] and single(s) > score[e]:
                score[e], count[e], flag[e] = s, k + 1, False
        if letter not in model.letters:
            e, s = (p + 1) % size, single(v + model.unk_score)
            if count[e] < 0 or s > score[e]:
                extra = len(letter.encode("utf-8", "surrogatepass")) if model.byte_fallback else 0 if flag[p] else 1
                score[e], count[e], flag[e] = s, k + extra, True
        starts[p].clear()
        count[p] = -1
    end = len(text) % size
    return (count[end], score[end]) if text else (0, base)

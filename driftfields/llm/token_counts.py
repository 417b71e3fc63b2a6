"""Token counts without ids: matches from an Aho-Corasick automaton, (score, count) of the best path to each place.

The vocabulary is read as a unigram model whatever the file's own rule is; sums
and ties go as in the public library (pieces.py), with the scores as given. A
text without pieces, null or empty, counts 0; texts of any length are counted
whole, in a ring; every row is kept, repeated rows too; an empty table gives no
rows; other columns pass through, an own column of the result's name is replaced.

Where no piece crosses into a space mark, only the score at a word's start goes
from word to word, and a word's count is remembered (within a bound) for the
scores at its start that round alike (Counts).
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from driftfields.llm import pieces as P
from driftfields.llm.common import texts_of
from driftfields.llm.sentencepiece_codec import DEFAULT_MODEL, LONG_PART, REMEMBERED, load_bytes, prepared

EXACT = 1 << 22


class Counts:
    """Counts of whole texts, word by word.

    Whole-numbered scores below EXACT add without rounding, so that a word's count
    holds whatever came before (``plain``). In the given vocabulary the lone space
    mark has a score far beyond, a multiple of twice its rounding step. Behind it
    scores count anew, so of the score before a word only the rest after its
    nearest multiple of the step matters: pieces that begin with the mark keep the
    multiple of the step nearest to rest + score.

    Two paths' difference changes by at most a step when both are rounded. Where
    the best path without rounding leads by more at each of its boundaries, the
    word's count holds for any rest (``sure``); else it is found with rounding, for
    the range of rests that round the word's first pieces alike (``ranges``).
    Vocabularies of another kind are counted without memory.
    """

    def __init__(self, model: P.PieceModel):
        self.m = model
        self.sure: dict[str, tuple[int, float]] = {}  # word -> count, rest after it
        self.ranges: dict[str, list] = {}  # word -> (least and greatest rest, count, rest after it)
        self.held = 0
        scores = {p: model.score_of[i] for p, i in model.id_of.items()}
        mark = scores.get(P.SPACE, 0.0)
        other = [s for p, s in scores.items() if p.strip(P.SPACE)]
        runs = [s for p, s in scores.items() if not p.strip(P.SPACE)]
        words = model.byte_fallback and model.forced is not None
        whole = all(s.is_integer() and abs(s) < EXACT for s in other)
        self.plain = words and whole and all(s.is_integer() and abs(s) < EXACT for s in [*runs, model.unk_score])
        self.step = 0.0
        if words and whole and mark < -EXACT and "\n" not in model.letters:
            step = 2.0 ** (math.frexp(mark)[1] - 24)
            reach = 2 * (P.FAR + max(map(abs, other), default=0.0)) + step
            far = [*runs, model.unk_score]
            if all(s % (2 * step) == 0 and math.frexp(s - reach)[1] == math.frexp(s + reach)[1] == math.frexp(mark)[1] for s in far):
                self.step = step

    def rest(self, score: float) -> float:
        return 0.0 if abs(score) > P.FAR else score - self.step * round(score / self.step)

    def _hold(self) -> None:
        self.held += 1
        if self.held > REMEMBERED:
            self.sure.clear()
            self.ranges.clear()
            self.held = 1

    def _clear_lead(self, word: str) -> tuple[int, float] | None:
        """Count and rest after a word that hold for any rest before it."""
        m, n, step = self.m, len(word), self.step
        if n < 2 or word[0] != P.SPACE or word[1] == P.SPACE or not m.letters.issuperset(word):
            return None
        best, second, size = [0.0] + [float("-inf")] * n, [float("-inf")] * (n + 1), [0] * (n + 1)
        for e, (length, _, s) in m.matcher.iter(word):
            e += 1
            v = best[e - length] + s
            if v > best[e]:
                second[e], best[e], size[e] = best[e], v, length
            elif v > second[e]:
                second[e] = v
        inner = best[2:]
        if max(inner) - min(inner) > P.FAR - 4 * step:  # scores may count anew once more
            return None
        p, count = n, 0
        while p:
            if best[p] - second[p] <= step:
                return None
            count, e, p = count + 1, p, p - size[p]
        return (count, self.rest(best[n] - best[e])) if e > 1 else None

    def word(self, word: str, rest: float) -> tuple[int, float]:
        """Count and rest after a word that is not remembered for this rest."""
        if self.plain:
            found = P.short_count(self.m, word)[0] if len(word) <= LONG_PART else P.best_count(self.m, word)[0], 0.0
        elif len(word) > LONG_PART:
            n, after = P.best_count(self.m, word, rest)
            return n, self.rest(after)
        else:
            found = None if word in self.ranges else self._clear_lead(word)
        if found:
            if len(word) <= LONG_PART:
                self._hold()
                self.sure[word] = found
            return found
        n, after, first = P.short_count(self.m, word, rest)
        after, step = self.rest(after), self.step
        low, high = -step / 2, step / 2
        for _, s in first:
            k = round((rest + s) / step)
            tie = k % 2  # a tie goes to the even multiple
            low, high = max(low, step * k - step / 2 + tie - s), min(high, step * k + step / 2 - tie - s)
        self._hold()
        self.ranges.setdefault(word, []).append((low, high, n, after))
        return n, after

    def text(self, text: str | None) -> int:
        """Number of ids; unknown runs need no merging with byte fallback."""
        m, sure, ranges = self.m, self.sure, self.ranges
        if not (self.plain or self.step):
            return P.best_count(m, m.surface(text))[0]
        total, rest = 0, 0.0
        for word in m.segments(text):
            found = sure.get(word)
            if found is not None:
                n, rest = found
            else:
                for low, high, n, after in ranges.get(word, ()):
                    if low <= rest <= high:
                        rest = after
                        break
                else:
                    n, rest = self.word(word, rest)
            total += n
        return total


def count_text(model: P.PieceModel, text: str | None, known: Counts | None = None) -> int:
    """Number of ids of a text."""
    return (known or Counts(model)).text(text)


def count_tokens(docs: DataFrame, model_path: str = DEFAULT_MODEL, text_col: str = "text", out_col: str = "n_pieces") -> DataFrame:
    """docs with the number of unigram pieces of each text; an own column named out_col is replaced."""
    data = docs.sparkSession.sparkContext.broadcast(load_bytes(model_path))
    kept = docs.drop(out_col)
    schema = T.StructType([*kept.schema.fields, T.StructField(out_col, T.LongType(), False)])

    def run(batches):
        model = prepared(data.value, P.UNIGRAM)
        known = Counts(model)
        for b in batches:
            n = [known.text(text) for text in texts_of(b, text_col)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(n, pa.int64())], [*b.schema.names, out_col])

    return kept.mapInArrow(run, schema)

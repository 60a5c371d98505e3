"""Language identification by rank-order n-gram profiles.

A profile is a list of a language's most frequent character n-grams, most
frequent first; a document gets one of its own, and the language with the least
out-of-place distance (how far each n-gram's rank lies from its rank there, a
fixed cost if it is missing) is the prediction. N-grams of one to four
characters are those of lower-cased words, letters only, with a mark at both
ends; four codes of 16 bits make one integer, so counting is sorting.
Profiles come from all training rows, through counts that are summed before they
are dealt; what remains, ``top`` n-grams a language, is small by its parameters.

A null text, or one without a letter, is ``und`` with score 0. Ties between
languages go to the first in order, ties between n-grams to the lower integer. Without training rows everything is ``und``.
Rows are judged one by one: repeated rows repeat, a null doc_id stays null, no rows give none; a very long text counts whole.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

TOP = 400
MARK = 1  # stands for both ends of a word
_LETTERS: list[np.ndarray] = []


def _letters() -> np.ndarray:
    if not _LETTERS:
        _LETTERS.append(np.array([chr(c).isalpha() for c in range(0x110000)]))
    return _LETTERS[0]


def marked_letters(text: str) -> np.ndarray:
    """Code points of the lower-cased words, a mark before, between and after them; empty without letters."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    letter = _letters()[points]
    if not letter.any():
        return np.zeros(0, np.int64)
    out = np.full(len(points) + 2, MARK, np.int64)
    # letters beyond 16 bits take codes that no letter has, so they never pass for another script's
    out[1:-1][letter] = np.where(points < 0x10000, points, 0xE000 + points % 6400)[letter]
    keep = np.ones(len(out), bool)
    keep[1:] = (out[1:] != MARK) | (out[:-1] != MARK)
    return out[keep]


def gram_codes(marked: np.ndarray) -> np.ndarray:
    """All n-grams of one to four characters that lie in one marked word."""
    two = marked[:-1] << 16 | marked[1:]
    inner = marked[1:-1] != MARK
    three = two[:-1] << 16 | marked[2:]
    four = (three[:-1] << 16 | marked[3:])[inner[:-1] & inner[1:]]
    return np.concatenate([marked[1:-1][inner], two, three[inner], four])


def train_profiles(docs: DataFrame, top: int = TOP, flush: int = 4_000_000) -> dict[str, list[int]]:
    """Language to its ``top`` n-grams, from the rows of ``docs`` (text, lang) whose text and lang are not null."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[np.ndarray]] = {}
        n = 0

        def report() -> Iterator[pa.RecordBatch]:
            for lang, codes in held.items():
                gram, times = np.unique(np.concatenate(codes), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(gram), pa.string()), pa.array(gram), pa.array(times, pa.int64())], ["lang", "gram", "n"])

        for batch in batches:
            for text, lang in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
                marked = marked_letters(text.as_py())
                if len(marked):
                    held.setdefault(lang, []).append(gram_codes(marked))
                    n += 4 * len(marked)
                if n > flush:
                    yield from report()
                    held, n = {}, 0
        yield from report()

    counts = docs.select("text", "lang").filter("text is not null and lang is not null").mapInArrow(count, "lang string, gram long, n long")
    counts = counts.groupBy("lang", "gram").agg(F.sum("n").alias("n")).withColumn("part", F.pmod(F.hash("gram"), F.lit(64)))
    order = [F.desc("n"), "gram"]
    thin = counts.withColumn("r", F.row_number().over(Window.partitionBy("lang", "part").orderBy(*order))).filter(F.col("r") <= top)
    best = thin.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(*order))).filter(F.col("r") <= top)
    rows = best.select("lang", "r", "gram").collect()  # ``top`` a language
    profiles: dict[str, list[int]] = {}
    for lang, _, gram in sorted(map(tuple, rows)):
        profiles.setdefault(lang, []).append(gram)
    return profiles


class Identifier:
    """Profiles as a table of ranks, n-gram by language; -1 where a language lacks the n-gram."""

    def __init__(self, profiles: dict[str, list[int]], top: int = TOP):
        self.languages, self.top = sorted(profiles), top
        self.grams = np.unique(np.array([g for x in self.languages for g in profiles[x]], np.int64))
        self.table = np.full((len(self.grams), max(len(self.languages), 1)), -1, np.int32)
        for i, lang in enumerate(self.languages):
            self.table[np.searchsorted(self.grams, profiles[lang]), i] = np.arange(len(profiles[lang]))

    def predict(self, text: str | None) -> tuple[str, float]:
        marked = marked_letters(text) if text else ()
        if not len(marked) or not self.languages:
            return "und", 0.0
        gram, n = np.unique(gram_codes(marked), return_counts=True)
        if len(gram) > self.top:
            common = n >= np.partition(n, -self.top)[-self.top]
            gram, n = gram[common], n[common]
        gram = gram[np.argsort(-n, kind="stable")][: self.top]
        at = np.minimum(np.searchsorted(self.grams, gram), len(self.grams) - 1)
        ranks = np.where((self.grams[at] == gram)[:, None], self.table[at], -1)
        away = np.where(ranks < 0, self.top, np.abs(ranks - np.arange(len(gram))[:, None])).sum(0)
        best = int(away.argmin())
        return self.languages[best], float(1 - away[best] / (self.top * len(gram)))


RESULT = "doc_id long, lang_pred string, score double"


def identify(docs: DataFrame, profiles: dict[str, list[int]], top: int = TOP) -> DataFrame:
    """doc_id, lang_pred, score of every row; score is 1 less the share of the largest possible distance."""

    def judge(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Identifier(profiles, top)
        for batch in batches:
            rows = [model.predict(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(judge, RESULT)


def held_out():
    """Whether a row belongs to the held-out fold: crc32 of its doc_id as text leaves 2 when divided by 4."""
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2

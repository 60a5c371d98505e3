"""Quality rules: a document's character classes and common words against those of its language.

References are counted over all documents: for each language the histogram of
character classes, and of its common words (runs of letters and digits,
A-Z lower-cased, that make up at least ``COMMON`` of its words), other words together. A document is kept when
the base counts pass and the Jensen-Shannon distances (square root of the
divergence to base 2, so 0 to 1) of both histograms stay under their limits.
Short documents are not judged by distance: histograms of a few words say little.

A null text has no words and fails the base. A null or unseen lang is judged
against the reference of all languages together. Repeated rows repeat.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosig.llm.words import LOWER, NOT_ALNUM, Block, grams, slices, text_buffers

CLASSES = ("lower", "upper", "digit", "space", "newline", "stop", "mark", "symbol", "other letter", "other")
SYMBOLS = b"#*$%&|<>"
COMMON = 0.002
MIN_WORDS, MIN_CHARS = 40, 200
#: Limits of the distance to the language's character classes and common words: a floor, and what short texts add to it over the root of their length.
CHAR_LIMIT, WORD_LIMIT = (0.15, 2.0), (0.24, 1.8)
ALL = ""


def _classes() -> np.ndarray:
    """Class of each byte; a character beyond ASCII counts once, by its first byte, as another letter."""
    out = np.full(256, 9, np.int64)
    for c in range(128):
        s = chr(c)
        out[c] = 0 if s.islower() else 1 if s.isupper() else 2 if s.isdigit() else 3 if s in " \t" else 4 if s in "\r\n" else 5 if s in ".,;:" else 6 if s in "!?'\"()-" else 7 if c > 32 and c < 127 else 9
    out[0xC2:0xF5] = 8
    out[0x80:0xC0] = len(CLASSES)
    return out


_CLASS = _classes()


def class_counts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Characters of each class, by text."""
    k, n = len(CLASSES) + 1, len(offsets) - 1
    doc = np.repeat(np.arange(n) * k, np.diff(offsets))
    return np.bincount(doc + _CLASS[data[offsets[0] : offsets[-1]]], minlength=n * k).reshape(n, k)[:, :-1]


def base_counts(block: Block) -> dict[str, np.ndarray]:
    """The counts every rule set starts from, by text."""
    n = len(block)
    so_far = lambda x: np.concatenate([[0], np.cumsum(x)])
    points = so_far((block.bytes & 0xC0) != 0x80)
    symbol = np.zeros(256, bool)
    symbol[list(SYMBOLS)] = True
    h = block.hashes()
    runs = grams(h, 5)
    whole = block.room()[: len(runs)] >= 5
    at = np.flatnonzero(whole)
    word_doc = block.doc_of_word()
    repeated = np.zeros(len(h), bool)
    if len(at):
        key = runs[at] + word_doc[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        order = np.argsort(key, kind="stable")
        same = key[order][1:] == key[order][:-1]
        twice = np.zeros(len(at), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        for i in range(5):
            repeated[at[twice] + i] = True
    raw, lines = block.bytes.tobytes(), np.zeros(n, np.int64)
    for d in range(n):
        text = raw[block.offsets[d] : block.offsets[d + 1]]
        if b"\n" in text:
            seen: set[bytes] = set()
            for line in text.split(b"\n"):
                if line in seen:
                    lines[d] += 1
                elif line.split():
                    seen.add(line)
    return {
        "n_words": block.n_words.astype(np.int64),
        "word_chars": np.diff(so_far(points[block.end] - points[block.start])[block.first]),
        "n_symbols": np.diff(so_far(symbol[block.bytes])[block.offsets]),
        "n_dup_lines": lines,
        "n_repeat_words": np.diff(so_far(repeated)[block.first]),
    }


def _tally(docs: DataFrame, known: np.ndarray | None) -> DataFrame:
    """(lang, kind, key, n) summed over all documents: classes, the number of words, and words by hash; of words those in ``known``, or if it is None those that make up COMMON / 2 of what the task has read."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chars: dict[str, np.ndarray] = {}
        words: dict[str, list] = {}
        total: dict[str, int] = {}
        held = 0

        def rows() -> Iterator[tuple[str, str, np.ndarray, np.ndarray]]:
            for lang in chars:
                yield lang, "class", np.arange(len(CLASSES)), chars[lang]
                yield lang, "words", np.zeros(1, np.int64), np.array([total[lang]])
                if known is not None:
                    n = np.sum([np.bincount(x, minlength=len(known)) for x in words[lang]], 0) if words[lang] else np.zeros(len(known), np.int64)
                    yield lang, "word", known.view(np.int64)[n > 0], n[n > 0]
                elif words[lang]:
                    key, n = np.unique(np.concatenate(words[lang]), return_counts=True)
                    common = n >= COMMON / 2 * total[lang]
                    yield lang, "word", key[common].view(np.int64), n[common]

        def report() -> Iterator[pa.RecordBatch]:
            for lang, kind, key, n in rows():
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(key), pa.string()), pa.array([kind] * len(key), pa.string()), pa.array(key, pa.int64()), pa.array(n, pa.int64())], ["lang", "kind", "key", "n"])

        for batch in batches:
            langs = np.array([x or ALL for x in batch.column(1).to_pylist()], object)
            data, offsets = text_buffers(batch.column(0))
            for a, b in slices(offsets):
                block = Block(data, offsets[a : b + 1], NOT_ALNUM, LOWER)
                classes, h, doc = class_counts(data, offsets[a : b + 1]), block.hashes(), block.doc_of_word()
                if known is not None:
                    at = np.minimum(np.searchsorted(known, h), max(len(known) - 1, 0))
                    hit = known[at] == h if len(known) else np.zeros(len(h), bool)
                    h, doc_h = at[hit], doc[hit]
                else:
                    doc_h = doc
                for lang in set(langs[a:b]):
                    here = langs[a:b] == lang
                    chars[lang] = chars.get(lang, 0) + classes[here].sum(0)
                    total[lang] = total.get(lang, 0) + int(block.n_words[here].sum())
                    words.setdefault(lang, []).append(h[here[doc_h]])
                held += len(h)
                if held > 3_000_000:
                    yield from report()
                    chars, words, total, held = {}, {}, {}, 0
        yield from report()

    return docs.select("text", "lang").mapInArrow(count, "lang string, kind string, key long, n long").groupBy("lang", "kind", "key").agg(F.sum("n").alias("n"))


class References:
    """Histograms of every language, and of all together under the empty name. Words go by hash."""

    def __init__(self, rows: list[tuple[str, str, int, int]], common: float = COMMON):
        langs = sorted({r[0] for r in rows} | {ALL})
        chars = {x: np.zeros(len(CLASSES)) for x in langs}
        words: dict[str, Counter] = {x: Counter() for x in langs}
        total: Counter = Counter()
        for lang, kind, key, n in rows:
            for x in {lang, ALL}:
                if kind == "class":
                    chars[x][key] += n
                elif kind == "words":
                    total[x] += n
                else:
                    words[x][key] += n
        self.chars = {x: chars[x] / max(chars[x].sum(), 1) for x in langs}
        self.words = {}
        for x in langs:
            keys = np.array(sorted(w for w, n in words[x].items() if n >= common * total[x]), np.int64).view(np.uint64)
            keys.sort()
            share = np.array([words[x][int(k)] / max(total[x], 1) for k in keys.view(np.int64)])
            self.words[x] = keys, np.append(share, max(0.0, 1 - share.sum()))

    def word_histograms(self, lang: str, h: np.ndarray, doc: np.ndarray, n: int) -> np.ndarray:
        """For n texts, how often each common word of the language occurs, and the other words together."""
        keys, reference = self.words[lang]
        k = len(reference)
        at = np.minimum(np.searchsorted(keys, h), max(k - 2, 0))
        at = np.where(keys[at] == h, at, k - 1) if k > 1 else np.zeros(len(h), np.int64)
        return np.bincount(doc * k + at, minlength=n * k).reshape(n, k)


def js_distances(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance to base 2 of each row of ``p`` from ``q``; 0 where either is empty."""
    size = p.sum(1, keepdims=True)
    if not q.sum():
        return np.zeros(len(p))
    p, q = p / np.maximum(size, 1), q / q.sum()
    m = (p + q) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        d = np.where(p > 0, p * np.log2(p / m), 0).sum(1) + np.where(q > 0, q * np.log2(q / m), 0).sum(1)
    return np.where(size[:, 0] > 0, np.sqrt(np.maximum(d / 2, 0)), 0.0)


def references(docs: DataFrame) -> References:
    """Two passes: candidates from parts of the corpus, then exact counts of those over all of it.

    A part reports the words that make up COMMON / 2 of it or more, so what it leaves
    out is under COMMON / 2 of all words together: the reports of a word of share COMMON
    come to COMMON / 2 at least, however rows are partitioned, and no such word is lost.
    """
    first = _tally(docs, None)
    totals = first.filter("kind = 'words'").select("lang", F.col("n").alias("total"))
    names = first.filter("kind = 'word'").join(totals, "lang").filter(F.col("n") >= COMMON / 2 * F.col("total")).select("key").distinct()
    known = np.sort(names.toArrow().column(0).to_numpy().view(np.uint64))  # at most 2 / COMMON words a language
    return References([tuple(r) for r in _tally(docs, known).collect()])


RESULT = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, char_distance double, word_distance double"
NAMES = [c.split()[0] for c in RESULT.split(", ")]


def judge(docs: DataFrame, known: References, char_limit: tuple[float, float] = CHAR_LIMIT, word_limit: tuple[float, float] = WORD_LIMIT) -> DataFrame:
    def rule(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = np.array([x if x in known.chars else ALL for x in batch.column(2).to_pylist()], object)
            data, offsets = text_buffers(batch.column(1))
            for a, b in slices(offsets):
                n, part = b - a, offsets[a : b + 1]
                base, classes = base_counts(Block(data, part)), class_counts(data, part)
                block = Block(data, part, NOT_ALNUM, LOWER)
                h, doc = block.hashes(), block.doc_of_word()
                failed = (base["n_words"] < 10) | (100 * base["n_repeat_words"] > 20 * base["n_words"])
                far_c, far_w = np.zeros(n), np.zeros(n)
                for lang in set(langs[a:b]):
                    here = np.flatnonzero(langs[a:b] == lang)
                    place = np.full(n, -1)
                    place[here] = np.arange(len(here))
                    mine = place[doc] >= 0
                    far_c[here] = js_distances(classes[here], known.chars[lang])
                    far_w[here] = js_distances(known.word_histograms(lang, h[mine], place[doc[mine]], len(here)), known.words[lang][1])
                far_c[classes.sum(1) < MIN_CHARS] = 0
                far_w[base["n_words"] < MIN_WORDS] = 0
                most_c, most_w = (floor + more / np.sqrt(np.maximum(size, 1)) for (floor, more), size in ((char_limit, classes.sum(1)), (word_limit, base["n_words"])))
                kept = ~failed & (far_c <= most_c) & (far_w <= most_w)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, n), *(pa.array(base[c]) for c in NAMES[1:6]), pa.array(failed), pa.array(kept), pa.array(far_c), pa.array(far_w)], NAMES)

    return docs.select(F.col("doc_id").cast("long"), "text", "lang").mapInArrow(rule, RESULT)


def quality_rules(docs: DataFrame) -> DataFrame:
    """Base counts, verdict and distances of every document."""
    return judge(docs, references(docs))

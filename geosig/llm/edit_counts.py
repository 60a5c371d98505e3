"""Edit-aware token counts: a tree of pre-token segments for each document.

A byte-level model never joins characters across pre-tokens, so a document's token
count is the sum over its pre-tokens. A document keeps a tree whose leaves are runs
of ``LEAF`` pre-tokens with their characters and tokens, and whose inner nodes hold
sums. An edit re-encodes from a leaf boundary before it (with the characters of context
that a pre-token can depend on: two, or one more than the longest added token, as an
edit can make or break one) until a pre-token ends, past the edit, on an old leaf
boundary; beyond that the text and so its pre-tokens are as before.
The sums above replaced leaves are updated; the tree is laid out anew only when
the number of leaves changes.

A null text is empty. Edits apply in order, each to the text the former left; one that
reaches beyond the text is cut to it, a null insertion is empty. Rows are independent:
repeated rows repeat, a null doc_id stays null, an empty table gives an empty result,
and a text of any length is held whole by one task.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from geosig.llm.packed_ids import CachedEncoder, encoder
from geosig.llm.words import slices, text_buffers

LEAF = 32


class PreTokens:
    """Cuts text into pre-tokens and counts their tokens, remembered by pre-token.

    Strings of added tokens are found first, as the library does, and are one pre-token
    of one token each; ``reach`` is how far before an edit a cut can depend on it.
    """

    def __init__(self, coder: CachedEncoder, pattern: str, most: int = 600_000):
        import regex

        self.coder, self.match, self.most = coder, regex.compile(pattern), most
        added = list(coder.tokenizer.get_added_tokens_decoder().values())
        if any(t.lstrip or t.rstrip or t.single_word or t.normalized for t in added):
            raise ValueError("added tokens that look at the text beside them are not supported")
        self.special = {t.content for t in added}
        self.split = regex.compile("|".join(map(regex.escape, sorted(self.special, key=lambda x: (-len(x), x))))) if self.special else None
        self.reach = max([2, *(len(x) + 1 for x in self.special)])
        self.known: dict[str, int] = {}

    def cut(self, text: str, start: int = 0) -> Iterator[str]:
        while True:
            special = self.split.search(text, start) if self.split else None
            for m in self.match.finditer(text, start, special.start() if special else len(text)):
                yield m.group()
            if special is None:
                return
            yield special.group()
            start = special.end()

    def count(self, piece: str) -> int:
        n = self.known.get(piece)
        if n is None:
            if len(self.known) > self.most:
                self.known.clear()
            n = self.known[piece] = 1 if piece in self.special else len(self.coder._unit(piece, False)) // 4
        return n

    def leaves(self, text: str) -> tuple[list[int], list[int], int]:
        """Characters and tokens of each leaf, and the number of pre-tokens."""
        plain = not any(x in text for x in self.special)
        pieces = self.match.findall(text) if plain else list(self.cut(text))
        sizes, counts, count = [], [], self.count
        for i in range(0, len(pieces), LEAF):
            run = pieces[i : i + LEAF]
            sizes.append(sum(map(len, run)))
            counts.append(sum(map(count, run)))
        return sizes, counts, len(pieces)


class SegmentTree:
    """Sums of characters and tokens over leaves, as a heap: node i has children 2i and 2i + 1."""

    def __init__(self, sizes, counts):
        self._lay(np.array([sizes, counts], np.int64).reshape(2, -1))

    def _lay(self, leaves: np.ndarray) -> None:
        self.n = leaves.shape[1]
        self.width = 1 << max(0, (self.n - 1).bit_length())
        self.sums = np.zeros((2, 2 * self.width), np.int64)
        self.sums[:, self.width : self.width + self.n] = leaves
        w = self.width
        while w > 1:
            self.sums[:, w // 2 : w] = self.sums[:, w : 2 * w : 2] + self.sums[:, w + 1 : 2 * w : 2]
            w //= 2

    @property
    def n_tokens(self) -> int:
        return int(self.sums[1, 1])

    @property
    def n_chars(self) -> int:
        return int(self.sums[0, 1])

    def leaves(self) -> np.ndarray:
        return self.sums[:, self.width : self.width + self.n]

    def find(self, char: int) -> tuple[int, int]:
        """The leaf that holds a character, and where that leaf starts; the last one for a place beyond the text."""
        i, before = 1, 0
        while i < self.width:
            i *= 2
            if char >= before + self.sums[0, i] and self.sums[0, i + 1]:
                before += int(self.sums[0, i])
                i += 1
        return i - self.width, before

    def replace(self, a: int, b: int, leaves: np.ndarray) -> None:
        """Leaves a..b give way to others; sums change on their paths to the root only if as many come as go."""
        if leaves.shape[1] != b - a:
            old = self.leaves()
            self._lay(np.concatenate([old[:, :a], leaves, old[:, b:]], 1))
            return
        self.sums[:, self.width + a : self.width + b] = leaves
        low, high = self.width + a, self.width + b - 1
        while low > 1 and b > a:
            low, high = low // 2, high // 2
            self.sums[:, low : high + 1] = self.sums[:, 2 * low : 2 * high + 2 : 2] + self.sums[:, 2 * low + 1 : 2 * high + 2 : 2]

    def to_bytes(self) -> bytes:
        return self.leaves().astype("<i4").tobytes()

    @classmethod
    def from_bytes(cls, raw: bytes) -> SegmentTree:
        return cls(*np.frombuffer(raw, "<i4").reshape(2, -1))


def edit(tree: SegmentTree, text: str, start: int, n_deleted: int, inserted: str, pre: PreTokens) -> tuple[str, int]:
    """Apply one edit to text and tree; the new text and how many pre-tokens were encoded again."""
    start = min(max(start, 0), len(text))
    stop = min(start + max(n_deleted, 0), len(text))
    new = text[:start] + inserted + text[stop:]
    delta = len(new) - len(text)
    a, begin = tree.find(max(start - pre.reach, 0)) if tree.n else (0, 0)
    if begin > max(start - pre.reach, 0):
        a, begin = 0, 0
    # old leaf boundaries at or after the edit's end, as places in the new text
    bounds = begin + np.concatenate([[0], np.cumsum(tree.leaves()[0, a:])])
    open_from = int(np.searchsorted(bounds, stop))
    marks = {int(x) + delta: a + open_from + i for i, x in enumerate(bounds[open_from:])}
    sizes, counts, again, at, end = [], [], 0, begin, None
    size = count = held = 0
    if at in marks and at >= start + len(inserted):
        end = marks[at]
    else:
        for piece in pre.cut(new, begin):
            size += len(piece)
            count += pre.count(piece)
            held += 1
            again += 1
            at += len(piece)
            end = marks.get(at) if at >= start + len(inserted) else None
            if held == LEAF or end is not None:
                sizes.append(size)
                counts.append(count)
                size = count = held = 0
            if end is not None:
                break
    if held:
        sizes.append(size)
        counts.append(count)
    tree.replace(a, tree.n if end is None else end, np.array([sizes, counts], np.int64).reshape(2, -1))
    return new, again


_PRE: dict[tuple[str, str], PreTokens] = {}


def pretokens(path: str, pattern: str) -> PreTokens:
    if (path, pattern) not in _PRE:
        _PRE[path, pattern] = PreTokens(encoder(path), pattern)
    return _PRE[path, pattern]


TREES = "doc_id long, text string, edits array<struct<start: long, n_deleted: long, inserted: string>>, tree binary, n_pretokens long"


def build_trees(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """Rows (doc_id, text, edits) with each document's tree (leaf characters, then leaf tokens, as int32) and its pre-tokens."""

    def build(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pre = pretokens(path, pattern)
        for batch in batches:
            _, offsets = text_buffers(batch.column(1))
            for a, b in slices(offsets):
                part = batch.slice(a, b - a)
                made = [pre.leaves(t.as_py() or "") for t in part.column(1)]
                trees = [np.array(m[:2], "<i4").tobytes() for m in made]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(trees, pa.binary()), pa.array([m[2] for m in made], pa.int64())], ["doc_id", "text", "edits", "tree", "n_pretokens"])

    return docs.select(F.col("doc_id").cast("long"), "text", "edits").mapInArrow(build, TREES)


COUNTS = "doc_id long, n_tokens long, n_pretokens long, n_tokens_after long, n_reencoded long, n_chars_after long"


def apply_edits(trees: DataFrame, path: str, pattern: str) -> DataFrame:
    """Token counts before and after a row's edits, and how many pre-tokens the edits had encoded again."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pre = pretokens(path, pattern)
        for batch in batches:
            rows = []
            for text, edits, raw in zip(batch.column("text"), batch.column("edits"), batch.column("tree"), strict=True):
                text, tree = text.as_py() or "", SegmentTree.from_bytes(raw.as_py())
                before, again = tree.n_tokens, 0
                for e in edits.as_py() or ():
                    text, n = edit(tree, text, e["start"] or 0, e["n_deleted"] or 0, e["inserted"] or "", pre)
                    again += n
                rows.append((before, tree.n_tokens, again, tree.n_chars))
            before, after, again, chars = (pa.array([r[i] for r in rows], pa.int64()) for i in range(4))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), before, batch.column("n_pretokens"), after, again, chars], ["doc_id", "n_tokens", "n_pretokens", "n_tokens_after", "n_reencoded", "n_chars_after"])

    return trees.mapInArrow(run, COUNTS)


def revision() -> Column:
    """A fixed revision of any text: words replaced at a third, a character gone at two thirds, a line added at the end."""
    n = F.coalesce(F.length("text"), F.lit(0)).cast("long")
    one = lambda at, gone, put: F.struct(at.alias("start"), F.lit(gone).cast("long").alias("n_deleted"), F.lit(put).alias("inserted"))
    return F.array(one(F.floor(n / 3), 12, " revised passage 42,"), one(F.floor(2 * n / 3), 1, ""), one(n + 100, 0, "\nAdded line.")).alias("edits")


def with_edits(docs: DataFrame, edits: DataFrame) -> DataFrame:
    """(doc_id, text, edits): the rows of an edit table (doc_id, seq, start, n_deleted, inserted) as an array in order of seq."""
    kept = ["start", "n_deleted", "inserted"]
    lists = edits.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("seq", *kept))).alias("edits"))
    lists = lists.select("doc_id", F.transform("edits", lambda e: F.struct(*(e[c].alias(c) for c in kept))).alias("edits"))
    return docs.select("doc_id", "text").join(lists, "doc_id", "left")

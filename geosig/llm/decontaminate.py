"""Benchmark decontamination: benchmark windows looked up in suffix arrays of the training text.

Each slice of documents is a shard with a suffix array of its own, over word
ids. Words that no benchmark item holds end a run, and runs shorter than the
shortest window are left out of the array: nothing that a window can match is
lost. Every benchmark suffix, cut to its window, is found by binary search in
each shard; hits that follow each other in the document and in the item alike
make up the longest verbatim matches.

The benchmark is indexed by tasks, in blocks of bounded size, and the blocks are a
table in the shared folder. A task holds all of them while they are small, else one at
a time; whichever it is, a document's row is finished where it lies, in one scan.

Null texts and texts without words have no hits. A null item_id reads as
``null``; items of one id are one item. Rows are judged one by one, so repeated
rows repeat in the result, null doc_ids stay null, and the longest text is one shard.
Of matches of equal length the one of the least item_id, then of the least place is
reported. An empty benchmark contaminates nothing; no documents give no rows.
"""

from __future__ import annotations

import gc
import hashlib
import pickle
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosig.llm.packed_ids import open_fs
from geosig.llm.words import LOWER, NOT_ALNUM, Block, covered, give_back, slices, spread, text_buffers
from geosig.session import scratch

WINDOW = 10
BLOCK_BYTES = 8 << 20
SHARD_BYTES = 1 << 20
#: Bytes of indexed blocks that a task may keep; beyond it, blocks are read again for every run of documents.
KEPT_BYTES = 128 << 20
RUN_BYTES = 64 << 20


@dataclass
class TestWindows:
    """A block of the benchmark: its words, and for each window length the distinct windows and where each stands."""

    vocabulary: np.ndarray
    groups: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]  # windows (m x w), first place of each (m + 1), row and word of the places
    names: list[str]  # item of each row

    @property
    def shortest(self) -> int:
        return min(g[0].shape[1] for g in self.groups)


def index_items(rows: list[tuple[str, str]], window: int = WINDOW) -> TestWindows | None:
    """Windows of some items (name, text); None where no item has a word."""
    data, offsets = text_buffers(pa.array([r[1] for r in rows], pa.string()))
    block = Block(data, offsets, NOT_ALNUM, LOWER)
    if not len(block.start):
        return None
    vocabulary, ids = np.unique(block.hashes(), return_inverse=True)
    ids = ids.astype(np.int32) + 1
    groups = []
    for w in sorted({int(min(n, window)) for n in block.n_words if n}):
        which = np.flatnonzero(block.n_words >= window if w == window else block.n_words == w)
        per = block.n_words[which] - w + 1
        at = spread(block.first[which], per)
        windows, inverse = np.unique(ids[at[:, None] + np.arange(w)], axis=0, return_inverse=True)
        row, inverse = np.repeat(which, per), inverse.ravel()
        order = np.argsort(inverse, kind="stable")
        groups.append((windows, np.searchsorted(inverse[order], np.arange(len(windows) + 1)), row[order].astype(np.int32), (at - block.first[row])[order].astype(np.int32)))
    return TestWindows(vocabulary, groups, [r[0] for r in rows])


def write_blocks(benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> str:
    """Index ``benchmark`` in blocks of about ``block_bytes`` of text; the folder of the table that holds them."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item"), F.coalesce("text", F.lit("")).alias("text"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]

    def build(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, held = [], 0

        def made() -> Iterator[pa.RecordBatch]:
            index = index_items(rows, window) if rows else None
            if index is not None:
                yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(index, 5)], pa.large_binary())], ["block"])

        for batch in batches:
            for name, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows.append((name, text))
                held += len(text)
                if held >= block_bytes:
                    yield from made()
                    rows, held = [], 0
        yield from made()

    folder = scratch(benchmark.sparkSession, "benchmark")
    items.coalesce(1 + total // block_bytes).mapInArrow(build, "block binary").write.parquet(folder)
    return folder


class Blocks:
    """The blocks of a folder, kept in memory while they are at most ``kept_bytes``."""

    def __init__(self, folder: str, kept_bytes: int = KEPT_BYTES):
        self.fs, root = open_fs(folder)
        self.files = sorted(x.path for x in self.fs.get_file_info(pafs.FileSelector(root)) if x.path.endswith(".parquet"))
        self.kept: list[TestWindows] | None = [] if sum(x.size for x in self.fs.get_file_info(self.files)) <= kept_bytes else None
        if self.kept is not None:
            self.kept = list(self._read())

    def _read(self) -> Iterator[TestWindows]:
        for path in self.files:
            with self.fs.open_input_file(path) as source, pq.ParquetFile(source) as file:
                for batch in file.iter_batches(1, columns=["block"]):
                    for value in batch.column(0):
                        yield pickle.loads(value.as_py())

    def __iter__(self) -> Iterator[TestWindows]:
        return self._read() if self.kept is None else iter(self.kept)

    @property
    def at_once(self) -> int:
        """Bytes of documents to hold against one reading of the blocks."""
        return SHARD_BYTES if self.kept is not None else RUN_BYTES


def suffix_array(x: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes of ``x`` in order of their first ``depth`` values at least, by prefix doubling."""
    n, k = len(x), 1
    rank = np.unique(x, return_inverse=True)[1].astype(np.int64) + 1
    order = np.argsort(rank, kind="stable")
    while k < depth:
        after = np.zeros(n, np.int64)
        after[: n - k] = rank[k:]
        key = rank * (int(rank.max()) + 1) + after
        order = np.argsort(key, kind="stable")
        ordered = key[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate([[1], ordered[1:] != ordered[:-1]]))
        k *= 2
        if int(rank.max()) == n:
            break
    return order


def _bounds(x: np.ndarray, order: np.ndarray, windows: np.ndarray, upper: bool) -> np.ndarray:
    """Where each window's suffixes start (or end) in the suffix array: binary searches side by side."""
    m, w = windows.shape
    low, high = np.zeros(m, np.int64), np.full(m, len(order), np.int64)
    live = np.arange(m)
    while len(live):
        mid = (low[live] + high[live]) // 2
        text = x[order[mid][:, None] + np.arange(w)]
        want = windows[live]
        differs = text != want
        at = differs.argmax(1)
        rows = np.arange(len(live))
        some = differs[rows, at]
        less = some & (text[rows, at] < want[rows, at])
        right = less | ~some if upper else less
        low[live] = np.where(right, mid + 1, low[live])
        high[live] = np.where(right, high[live], mid)
        live = live[low[live] < high[live]]
    return low


@dataclass
class Hits:
    """Per match of a window: its first word in the shard's block, its length, its group and its row there."""

    word: np.ndarray
    length: np.ndarray
    group: np.ndarray
    row: np.ndarray


def find(block: Block, tests: TestWindows) -> Hits:
    none = Hits(*(np.zeros(0, np.int64) for _ in range(4)))
    if not len(block.start):
        return none
    h = block.hashes()
    at = np.minimum(np.searchsorted(tests.vocabulary, h), len(tests.vocabulary) - 1)
    ids = np.where(tests.vocabulary[at] == h, at + 1, 0).astype(np.int32)
    # runs of known words inside one text
    stop = np.zeros(len(ids) + 1, bool)
    stop[block.first] = True
    known = np.concatenate([[False], ids > 0, [False]])
    begin = np.flatnonzero(known[1:-1] & (~known[:-2] | stop[:-1]))
    end = np.flatnonzero(known[1:-1] & (~known[2:] | stop[1:])) + 1
    keep = end - begin >= tests.shortest
    begin, length = begin[keep], (end - begin)[keep]
    if not len(begin):
        return none
    # the runs one after the other, a zero after each
    words = spread(begin, length + 1)
    x = ids[np.minimum(words, len(ids) - 1)].copy()
    x[np.cumsum(length + 1) - 1] = 0
    widest = max(g[0].shape[1] for g in tests.groups)
    order = suffix_array(x, widest)
    x = np.concatenate([x, np.zeros(widest, np.int32)])
    found = []
    for g, (windows, *_) in enumerate(tests.groups):
        low, high = _bounds(x, order, windows, False), _bounds(x, order, windows, True)
        many = high - low
        places = words[order[spread(low, many)]]
        row = np.repeat(np.arange(len(windows)), many)
        found.append((places, np.full(len(places), windows.shape[1]), np.full(len(places), g), row))
    return Hits(*(np.concatenate(c) for c in zip(*found, strict=True)))


def matches(hits: Hits, block: Block, tests: TestWindows) -> list[tuple[int, str, int, int]]:
    """(text, item, first word in the text, words) of the verbatim matches: runs of windows that follow each other in the text and in a row of the benchmark."""
    out = []
    doc = np.searchsorted(block.first, hits.word, "right") - 1
    for g, (windows, first, row, word) in enumerate(tests.groups):
        mine = np.flatnonzero(hits.group == g)
        many = (first[1:] - first[:-1])[hits.row[mine]]
        place = spread(first[hits.row[mine]], many)
        at = np.repeat(hits.word[mine], many)
        rows = np.stack([np.repeat(doc[mine], many), row[place], at - word[place], at], 1)  # one diagonal is one alignment of text and row
        if len(rows):
            rows = rows[np.lexsort(rows.T[::-1])]
            new = np.ones(len(rows), bool)
            new[1:] = (rows[1:, :3] != rows[:-1, :3]).any(1) | (rows[1:, 3] != rows[:-1, 3] + 1)
            starts = np.flatnonzero(new)
            sizes = np.diff(np.append(starts, len(rows))) + windows.shape[1] - 1
            out += [(int(rows[s, 0]), tests.names[rows[s, 1]], int(rows[s, 3] - block.first[rows[s, 0]]), int(n)) for s, n in zip(starts, sizes, strict=True)]
    return out


DIGEST = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, longest_words long, longest_item string, longest_start long"
DIGEST_NAMES = [c.split()[0] for c in DIGEST.split(", ")]


def _runs(batches: Iterable[pa.RecordBatch], column: int, blocks: Blocks) -> Iterator[tuple[pa.RecordBatch, list[Block]]]:
    """Rows that one reading of the benchmark serves, and their texts as shards."""
    rows_at_once = 1 << 10 if blocks.kept is not None else 1 << 20
    for batch in (whole.slice(i, rows_at_once) for whole in batches for i in range(0, whole.num_rows, rows_at_once)):
        data, offsets = text_buffers(batch.column(column))
        for a, b in slices(offsets, blocks.at_once):
            part = offsets[a : b + 1]
            yield batch.slice(a, b - a), [Block(data, part[x : y + 1], NOT_ALNUM, LOWER) for x, y in slices(part, SHARD_BYTES)]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES, kept_bytes: int = KEPT_BYTES) -> DataFrame:
    """One row a document: hit words, items with occurring windows, the longest verbatim match and where it starts."""
    folder = write_blocks(benchmark, window, block_bytes)

    def search(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks = Blocks(folder, kept_bytes)
        for rows, shards in _runs(batches, 1, blocks):
            base = np.concatenate([[0], np.cumsum([len(x) for x in shards])])
            n_words = np.concatenate([x.n_words for x in shards]) if shards else np.zeros(0, np.int64)
            spans: dict[int, list] = {}
            items: dict[int, set] = {}
            best: dict[int, tuple] = {}
            for tests in blocks:
                for k, block in enumerate(shards):
                    hits = find(block, tests)
                    doc = np.searchsorted(block.first, hits.word, "right") - 1
                    for d, s, n in zip((doc + base[k]).tolist(), (hits.word - block.first[doc]).tolist(), hits.length.tolist(), strict=True):
                        spans.setdefault(d, []).append((s, s + n))
                    for d, item, s, n in matches(hits, block, tests):
                        d += int(base[k])
                        items.setdefault(d, set()).add(item)
                        best[d] = min(best.get(d, (0,)), (-n, item, s))
            hit = [0] * rows.num_rows
            for d, x in spans.items():
                x = np.array(x, np.int64)
                hit[d] = int(covered(int(n_words[d]), x[:, 0], x[:, 1]).sum())
            every = range(rows.num_rows)
            sha = [hashlib.sha256(",".join(sorted(items.get(d, ()))).encode()).hexdigest() for d in every]
            columns = [(n_words, pa.int64()), (hit, pa.int64()), ([len(items.get(d, ())) for d in every], pa.int64()), (sha, pa.string()), ([x > 0 for x in hit], pa.bool_())]
            columns += [([-best[d][0] if d in best else 0 for d in every], pa.int64())] + [([best[d][i] if d in best else None for d in every], t) for i, t in ((1, pa.string()), (2, pa.int64()))]
            yield pa.RecordBatch.from_arrays([rows.column(0), *(pa.array(c, t) for c, t in columns)], DIGEST_NAMES)
        give_back()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(search, DIGEST)


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES, kept_bytes: int = KEPT_BYTES) -> DataFrame:
    """``docs``, all columns, without the rows that hold a benchmark window."""
    folder, column = write_blocks(benchmark, window, block_bytes), docs.columns.index("text")

    def clean(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # a worker may still hold what a task of another stage left in it
        gc.collect()
        give_back()
        blocks = Blocks(folder, kept_bytes)
        for rows, shards in _runs(batches, column, blocks):
            base = np.concatenate([[0], np.cumsum([len(x) for x in shards])])
            keep = np.ones(rows.num_rows, bool)
            for tests in blocks:
                for k, block in enumerate(shards):
                    keep[base[k] + np.searchsorted(block.first, find(block, tests).word, "right") - 1] = False
            yield rows.filter(pa.array(keep))
        give_back()

    return docs.mapInArrow(clean, docs.schema)

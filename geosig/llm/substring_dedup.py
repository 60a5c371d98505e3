"""Repeated passages across documents, by relative Lempel-Ziv factors against anchored reference blocks.

Every window of 20 words picks one 8-word anchor by its content (the least hash
among its 13), so two equal windows pick the same anchor at the same place. All
texts around one anchor are a reference block, indexed by the anchor's hash, and
blocks are dealt over the tasks. An anchored text, the run of windows that picked
this anchor, is parsed against its block in the order of documents: where a window
stands earlier too, a factor starts, with that place as its source, and it is
extended window by window while the source goes on alike. A factor has 20 words at
least; at its boundary the next window is looked up anew in the whole block. Windows
are told by 48 bits of their hash besides the 64 of the anchor. Together factors
cover exactly the windows that start earlier elsewhere.

A block of a very frequent anchor does not stay whole: each of its windows is a block
of its own, named by the window's hash, and a task sends the first of equal windows
only, as it knows the others to be repeats.

The order of documents is doc_id, then the text among rows of one doc_id, then the
place in the text. Rows that share a doc_id are told apart by a number, ``copy``, so
that the first of them keeps its passages. A null text has no words. Rows with a null
doc_id come back unchanged (nothing removed) and take no part.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.llm.words import ODD2, Block, as_int64, covered, give_back, grams, mix, slices, spread, text_buffers
from geosig.session import cut

SPAN, ANCHOR = 20, 8
SIDE = SPAN - ANCHOR  # words at either side of an anchor that a window with it can reach
#: Anchors met so often are split by window. The list has a bounded length; it decides where work is done and changes no result.
HOT_FROM, MOST_HOT = 2000, 1_000_000
HELD = 2_000_000  # anchors or windows that a task holds before it reports them
PRINT = 6  # bytes of a window's hash that travel


def anchored(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each anchored text its anchor's hash, its first window's word in the block and its number of windows; and the hashes of all windows."""
    h = block.hashes()
    if len(h) < SPAN:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    keys = grams(h, ANCHOR)
    n = len(h) - SPAN + 1
    least = np.lib.stride_tricks.sliding_window_view(keys, SIDE + 1).argmin(1) + np.arange(n)
    at = np.flatnonzero(block.room()[:n] >= SPAN)
    least = least[at]
    head = np.flatnonzero(np.diff(least, prepend=-1))
    return keys[least[head]], at[head], np.diff(head, append=len(at)), grams(h, SPAN)[at]


MOST_SENT = 4_000_000


def numbered(docs: DataFrame) -> DataFrame:
    """(doc_id, text, copy): ``copy`` is 0, and counts on in the order of texts where a doc_id is repeated."""
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    repeated = cut(docs.filter("doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("doc_id"), "repeated")
    n = repeated.count()
    if not n:
        return docs.withColumn("copy", F.lit(0))
    sent = F.broadcast(repeated) if n <= MOST_SENT else repeated
    order = Window.partitionBy("doc_id").orderBy("text")
    copies = cut(docs.join(sent, "doc_id", "left_semi").withColumn("copy", F.row_number().over(order) - 1), "copies")
    return docs.join(sent, "doc_id", "left_anti").withColumn("copy", F.lit(0)).unionByName(copies)


def _blocks(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, Block]]:
    """Blocks of texts, and (doc_id, copy) of each text."""
    for batch in batches:
        ids = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 2)], 1)
        data, offsets = text_buffers(batch.column(1))
        for a, b in slices(offsets):
            yield ids[a:b], Block(data, offsets[a : b + 1])


def frequent_anchors(docs: DataFrame, hot_from: int = HOT_FROM) -> np.ndarray:
    """Anchors of ``hot_from`` texts or more over all documents, ascending; at most MOST_HOT, the most frequent."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def report():
            value, times = np.unique(np.concatenate(held), return_counts=True)
            keep = times > 2
            return pa.RecordBatch.from_arrays([as_int64(value[keep]), pa.array(times[keep], pa.int64())], ["anchor", "n"])

        for _, block in _blocks(batches):
            held.append(anchored(block)[0])
            n += len(held[-1])
            if n > HELD:
                yield report()
                held, n = [], 0
        if held:
            yield report()

    counts = docs.mapInArrow(count, "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n")).filter(F.col("n") >= hot_from)
    return np.sort(counts.orderBy(F.desc("n"), "anchor").limit(MOST_HOT).toArrow().column("anchor").to_numpy().view(np.uint64))


ANCHORED = "anchor long, doc_id long, copy int, start int, many int, prints binary"


def _prints(hashes: np.ndarray, many: np.ndarray) -> pa.Array:
    """One binary value for every run of ``many`` hashes, PRINT bytes each."""
    raw = np.ascontiguousarray(hashes.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 8 - PRINT :])
    ends = np.concatenate([[0], np.cumsum(many * PRINT)]).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(many), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(raw.tobytes())])


def _rows(anchor: np.ndarray, doc: np.ndarray, start: np.ndarray, many: np.ndarray, prints: pa.Array) -> pa.RecordBatch:
    doc_id, copy = pa.array(doc[:, 0].copy(), pa.int64()), pa.array(doc[:, 1].astype(np.int32))
    return pa.RecordBatch.from_arrays([as_int64(anchor), doc_id, copy, pa.array(start, pa.int32()), pa.array(many, pa.int32()), prints], ANCHORED_NAMES)


ANCHORED_NAMES = [c.split()[0] for c in ANCHORED.split(", ")]


def anchored_texts(docs: DataFrame, hot: np.ndarray) -> DataFrame:
    """One row an anchored text, or a window of a ``hot`` anchor; with null prints, a run of ``many`` windows known to be repeats."""

    def hot_windows(held: list) -> Iterator[pa.RecordBatch]:
        name, doc, start, h = (np.concatenate(c) for c in zip(*held, strict=True))
        order = np.lexsort([start, doc[:, 1], doc[:, 0], name])
        name, doc, start, h = name[order], doc[order], start[order], h[order]
        first = np.concatenate([[True], name[1:] != name[:-1]])
        yield _rows(name[first], doc[first], start[first], np.ones(first.sum(), np.int64), _prints(h[first], np.ones(first.sum(), np.int64)))
        doc, start = doc[~first], start[~first]
        if len(doc):
            order = np.lexsort([start, doc[:, 1], doc[:, 0]])
            doc, start = doc[order], start[order]
            head = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]).any(1) | (start[1:] - start[:-1] > SPAN)]))
            last = np.append(head[1:], len(doc)) - 1
            where = mix(mix(doc[head, 0].astype(np.uint64)) + start[head].astype(np.uint64))  # anywhere
            yield _rows(where, doc[head], start[head], start[last] - start[head] + 1, pa.nulls(len(head), pa.binary()))

    def pick(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for ids, block in _blocks(batches):
            anchor, at, many, h = anchored(block)
            doc = np.searchsorted(block.first, at, "right") - 1
            start = at - block.first[doc]
            doc = ids[doc]
            if len(hot) and len(anchor):
                is_hot = hot[np.minimum(np.searchsorted(hot, anchor), len(hot) - 1)] == anchor
                of_hot = np.repeat(is_hot, many)
                if is_hot.any():
                    a, d, s, m = (x[is_hot] for x in (anchor, doc, start, many))
                    windows = h[of_hot]
                    held.append((mix(np.repeat(a, m) * ODD2 ^ windows), np.repeat(d, m, 0), spread(s, m), windows))
                    n += len(windows)
                    anchor, doc, start, many, h = anchor[~is_hot], doc[~is_hot], start[~is_hot], many[~is_hot], h[~of_hot]
            if len(anchor):
                yield _rows(anchor, doc, start, many, _prints(h, many))
            if n > HELD:
                yield from hot_windows(held)
                held, n = [], 0
        if held:
            yield from hot_windows(held)

    return docs.mapInArrow(pick, ANCHORED)


FACTOR = "doc_id long, copy int, start int, end int, source_id long, source_copy int, source_start int"


def _factors(texts: DataFrame, merge: bool) -> DataFrame:
    """Factors of anchored texts against the earlier ones of their block. In: rows by anchor, doc_id, copy, start.

    The index of a block tells where each window first stands. A factor starts at a window that an earlier place
    holds and is extended while the next window first stands next to it there. With ``merge`` the word spans of an
    anchored text's factors come as one and without sources, which is all that removing them needs.
    """
    names = [c.split()[0] for c in FACTOR.split(", ")][: 4 if merge else 7]

    def parse(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, block, places = None, np.zeros(0, np.uint64), np.zeros((0, 3), np.int64)  # the block that may go on: distinct windows, and where each first stands
        for whole in batches:
            for at in range(0, whole.num_rows, 50_000):
                batch = whole.slice(at, 50_000)
                anchor, doc, copy, start, many = (batch.column(i).to_numpy() for i in range(5))
                prints = batch.column(5)
                known = prints.is_null().to_numpy(zero_copy_only=False)
                raw = np.frombuffer(b"".join(prints.drop_null().to_pylist()), np.uint8).reshape(-1, PRINT)
                wide = np.zeros((len(raw), 8), np.uint8)
                wide[:, :PRINT] = raw
                h = wide.view("<u8").ravel()
                count = np.where(known, 0, many)
                group = np.concatenate([[0], np.cumsum(anchor[1:] != anchor[:-1])])
                row = np.repeat(np.arange(len(anchor)), count)
                place = start[row] + spread(np.zeros(len(count), np.int64), count)
                goes_on = of == anchor[0]
                before = block if goes_on else block[:0]
                n = len(before)
                key = np.concatenate([before, (group[row].astype(np.uint64) << np.uint64(8 * PRINT)) | h])
                order = np.argsort(key, kind="stable")
                opens = np.concatenate([[True], key[order[1:]] != key[order[:-1]]]) if len(key) else np.zeros(0, bool)
                first = np.empty(len(key), np.int64)
                first[order] = order[np.maximum.accumulate(np.where(opens, np.arange(len(key)), 0))]
                hit = np.flatnonzero(first[n:] != np.arange(n, len(key)))
                which = row[hit]
                if merge:
                    head = np.flatnonzero(np.diff(which, prepend=-1))
                else:
                    stands = np.concatenate([places if goes_on else places[:0], np.stack([doc[row], copy[row], place], 1)])
                    source = stands[first[n + hit]]
                    follows = np.zeros(len(hit), bool)
                    follows[1:] = (which[1:] == which[:-1]) & (place[hit[1:]] == place[hit[:-1]] + 1) & (source[1:, :2] == source[:-1, :2]).all(1) & (source[1:, 2] == source[:-1, 2] + 1)
                    head = np.flatnonzero(~follows)
                last = np.append(head[1:], len(which)) - 1 if len(which) else head
                columns = [np.concatenate(c) for c in ((doc[which[head]], doc[known]), (copy[which[head]], copy[known]), (place[hit[head]], start[known]), (place[hit[last]] + SPAN, (start + many - 1 + SPAN)[known]))]
                arrays = [pa.array(columns[0], pa.int64()), *(pa.array(c.astype(np.int32)) for c in columns[1:])]
                if not merge:
                    none = np.repeat([False, True], [len(head), known.sum()])  # of windows split by hash, the source is where the window went
                    arrays += [pa.array(np.concatenate([source[head, i], np.zeros(known.sum(), np.int64)]), t, mask=none) for i, t in ((0, pa.int64()), (1, pa.int32()), (2, pa.int32()))]
                yield pa.RecordBatch.from_arrays(arrays, names)
                end = group[row] == group[-1]
                tail, where = np.unique(h[end], return_index=True)
                stay = np.stack([doc[row[end]], copy[row[end]], place[end]], 1)[where]
                if goes_on and group[-1] == 0:
                    new = ~np.isin(tail, block)
                    block, where = np.concatenate([block, tail[new]]), np.concatenate([places, stay[new]])
                    by = np.argsort(block, kind="stable")
                    block, places = block[by], where[by]
                else:
                    block, places = tail, stay
                of = anchor[-1]
        give_back()

    return texts.mapInArrow(parse, ", ".join(FACTOR.split(", ")[: len(names)]))


def _sorted_texts(docs: DataFrame, hot_from: int) -> DataFrame:
    docs = docs.filter("doc_id is not null")
    texts = anchored_texts(docs, frequent_anchors(docs, hot_from))
    return texts.repartition("anchor").sortWithinPartitions("anchor", "doc_id", "copy", "start")


def factors(docs: DataFrame, hot_from: int = HOT_FROM) -> DataFrame:
    """The parse itself: (doc_id, copy, start, end, source_id, source_copy, source_start) of every factor of 20 words or more.

    Words [start, end) of a document stand word for word at source_start of an earlier place. Runs of windows of a very
    frequent anchor that their own task knew to be repeats have no source.
    """
    return _factors(_sorted_texts(numbered(docs), hot_from), False)


def duplicate_spans(docs: DataFrame, hot_from: int = HOT_FROM) -> DataFrame:
    """(doc_id, copy, start, end) word spans whose 20-word windows start earlier elsewhere; spans may overlap. One exchange of texts."""
    return _spans(numbered(docs), hot_from)


def _spans(docs: DataFrame, hot_from: int = HOT_FROM) -> DataFrame:
    return _factors(_sorted_texts(docs, hot_from), True)


RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def _removal(block: Block, d: int, spans: list) -> tuple[np.ndarray, int]:
    n = int(block.n_words[d])
    gone = covered(n, np.array([s["start"] for s in spans], np.int64), np.array([s["end"] for s in spans], np.int64)) if spans else np.zeros(n, bool)
    return gone, n


def remove_repeats(docs: DataFrame, spans: DataFrame | None = None, keep_text: bool = False) -> DataFrame:
    """One row a document: words, removed words, SHA-256 of the kept ones joined by single spaces (and the kept text itself)."""
    docs = numbered(docs)
    spans = _spans(docs) if spans is None else spans
    grouped = spans.groupBy("doc_id", "copy").agg(F.collect_list(F.struct("start", "end")).alias("spans"))
    both = docs.join(grouped, ["doc_id", "copy"], "left").select("doc_id", "text", "spans")
    schema = RESULT + (", kept_text string" if keep_text else "")
    names = [c.split()[0] for c in schema.split(", ")]

    def finish(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_buffers(batch.column(1))
            for a, b in slices(offsets):
                block = Block(data, offsets[a : b + 1])
                raw = block.bytes.tobytes()
                spans = batch.column(2).slice(a, b - a).to_pylist()
                rows = []
                for d in range(b - a):
                    words = raw[block.offsets[d] : block.offsets[d + 1]].split()
                    gone, n = _removal(block, d, spans[d])
                    kept = b" ".join([w for w, g in zip(words, gone.tolist(), strict=True) if not g] if spans[d] else words)
                    rows.append((n, int(gone.sum()), hashlib.sha256(kept).hexdigest(), *([kept.decode()] if keep_text else [])))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *(pa.array([r[i] for r in rows]) for i in range(len(names) - 1))], names)

    return both.mapInArrow(finish, schema)

"""Exact Jaccard join on word n-grams, by grouped prefixes.

A document's set is its distinct 5-word shingles as 64-bit hashes. Shingles have
one global order: rare ones first (by counts over all documents), then by hash; any
order gives the same result, this one gives short lists. Two sets that reach the
threshold share a shingle that stands, in either, within the first n - need + 1 of
its order, where ``need`` is what sets of their two sizes must share. Equal sets
collapse into one member, members of equal size and equal prefix into one group, and
lists are of groups. Pairs of groups are filtered by size, by where the shared
shingles stand, and by an upper bound of what two sets share, from the parities of
their shingles over a bitmap; what is left is expanded to members and verified on
whole sets.

No list emits all its pairs. Groups are first held, round by round, against the most
central group of a list and against the most central one of another component, so a
list of near copies costs its length a round. Links found so are verified, and
only groups of different components that may stand in a pair are paired in the end,
next to each pair once however many shingles it shares: no link between components is
lost.

Null texts and texts without words have no set: n_shingles 0, a component of their
own. Rows that share a doc_id are one document: what either links to, both do. A row
with a null doc_id has its n_shingles and a null component. An empty table gives an
empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.llm.words import LOWER, SPACE, Block, as_int64, give_back, grams, mix, slices, spread, text_buffers
from geosig.operators.components import connected_components
from geosig.session import cut, release

SIZE, PERCENT = 5, 80
#: Frequent shingles whose counts are sent to the tasks; the order of others comes from the counts of their cell.
MOST_RANKED = 1_000_000
RANK_FROM = 6
#: Cells that shingles are counted in by hash, and how far above the mean cell a frequent one is.
CELLS, PARTS, CROWDED = 1 << 16, 64, 8
#: Rows of a frequent shingle are dealt over as many tasks as its count holds this number.
DEALT = 20_000
#: Rounds end with one that finds no more than this part of all links so far.
ENOUGH = 200
#: Shared shingles before a place by which a pair is known to have been met already; more of them leave fewer repeats.
LOOK_BACK = 4
#: Ids are broadcast while they are at most this many; beyond it rows are joined by shuffle.
MOST_SENT = 1_000_000


def sets_of(block: Block, size: int = SIZE) -> Iterator[np.ndarray]:
    """The distinct shingle hashes of each text, ascending; of a text with fewer words, its whole sequence as one."""
    h = block.hashes()
    runs = grams(h, size)
    for d in range(len(block)):
        a, n = int(block.first[d]), int(block.n_words[d])
        if n >= size:
            yield np.unique(runs[a : a + n - size + 1])
        elif n:
            yield grams(h[a : a + n], n)
        else:
            yield np.zeros(0, np.uint64)


def _texts(batches: Iterable[pa.RecordBatch], size: int) -> Iterator[tuple[np.ndarray, list[np.ndarray]]]:
    for batch in batches:
        ids = batch.column(0).to_numpy()
        data, offsets = text_buffers(batch.column(1))
        for a, b in slices(offsets):
            yield ids[a:b], list(sets_of(Block(data, offsets[a : b + 1], SPACE, LOWER), size))
    give_back()


class Order:
    """The global order of shingles: by weight, then by hash. A weight is a count, or 0 where nothing frequent is known."""

    def __init__(self, shingles: np.ndarray, counts: np.ndarray, cells: np.ndarray):
        at = np.argsort(shingles)
        self.known, self.counts = shingles[at], counts[at]
        self.cells = np.where(cells > CROWDED * cells.mean() + RANK_FROM, cells - int(cells.mean()), 0).astype(np.int64)
        self.crowded = bool(self.cells.any())

    def weights(self, s: np.ndarray) -> np.ndarray:
        out = self.cells[(s & np.uint64(CELLS - 1)).astype(np.int64)] if self.crowded else np.zeros(len(s), np.int64)
        if len(self.known) and len(s):
            at = np.minimum(np.searchsorted(self.known, s), len(self.known) - 1)
            out = np.maximum(out, np.where(self.known[at] == s, self.counts[at], 0))
        return out


def shingle_order(docs: DataFrame, size: int = SIZE) -> Order:
    """Counts of frequent shingles over all documents.

    Every task counts all its shingles: those that it has met three times by name, and
    every one in a cell of its hash, which tells also what is spread thinly over many
    tasks. Both reports have a bounded length and only order shingles.
    """

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n, cells = [], 0, np.zeros(CELLS, np.uint32)

        def report():
            value, times = np.unique(np.concatenate(held), return_counts=True)
            keep = times > 2
            none = pa.nulls(int(keep.sum()), pa.binary())
            return pa.RecordBatch.from_arrays([as_int64(value[keep]), pa.array(times[keep], pa.int64()), none], ["shingle", "n", "cells"])

        for _, sets in _texts(batches, size):
            new = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
            cells += np.bincount((new & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS).astype(np.uint32)
            held.append(new)
            n += len(new)
            if n > 1_000_000:
                yield report()
                held, n = [], 0
        if n:
            yield report()
        if cells.any():
            raw = [part.tobytes() for part in cells.reshape(PARTS, -1)]
            yield pa.RecordBatch.from_arrays([pa.array(range(PARTS), pa.int64()), pa.array([-1] * PARTS, pa.int64()), pa.array(raw, pa.binary())], ["shingle", "n", "cells"])

    def add(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for part, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                total[part] = total.get(part, 0) + np.frombuffer(raw, np.uint32).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array([x.tobytes() for x in total.values()], pa.binary())], ["part", "cells"])

    reports = cut(docs.mapInArrow(count, "shingle long, n long, cells binary"), "reports")
    parts = reports.filter("n < 0").select(F.col("shingle").alias("part"), "cells").repartition(8, "part").mapInArrow(add, "part long, cells binary")
    cells = np.zeros((PARTS, CELLS // PARTS), np.int64)
    for part, raw in zip(*(c.to_pylist() for c in parts.toArrow().columns), strict=True):
        cells[part] = np.frombuffer(raw, np.int64)
    counts = reports.filter("n > 0").groupBy("shingle").agg(F.sum("n").alias("n")).filter(F.col("n") >= RANK_FROM)
    rows = counts.orderBy(F.desc("n"), "shingle").limit(MOST_RANKED).toArrow()
    release(reports)
    return Order(rows.column("shingle").to_numpy().view(np.uint64).copy(), rows.column("n").to_numpy().copy(), cells.ravel())


SETS = "doc_id long, n int, sig1 long, sig2 long, prefix binary, bits binary, g long"


def _bitmap_size(n: np.ndarray) -> np.ndarray:
    """Bits for sets of n shingles: a power of two, 64 at least, twice n at least."""
    return np.maximum(64, 2 ** np.ceil(np.log2(np.maximum(2 * n, 2))).astype(np.int64))


def shingle_sets(docs: DataFrame, order: Order, size: int = SIZE, percent: int = PERCENT) -> DataFrame:
    """One row a document: set size, a 128-bit signature of the set, its prefix in the global order, parities, and ``g``, which names size and prefix."""

    def make(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, sets in _texts(batches, size):
            n = np.array([len(s) for s in sets], np.int64)
            every = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
            ends = np.concatenate([[0], np.cumsum(n)])
            sums = np.zeros((len(n), 2), np.uint64)
            for i, x in enumerate((every, mix(every ^ np.uint64(0x5851F42D4C957F2D)))):
                so_far = np.concatenate([[np.uint64(0)], np.cumsum(x)])
                sums[:, i] = so_far[ends[1:]] - so_far[ends[:-1]]
            sums = mix(sums)
            # parities: how often each bit of a text is hit, modulo 2
            width = _bitmap_size(n)
            base = np.concatenate([[0], np.cumsum(width)])
            hit = np.repeat(base[:-1], n) + (mix(every ^ np.uint64(0xA0761D6478BD642F)) % np.repeat(width, n).astype(np.uint64)).astype(np.int64)
            odd = np.packbits((np.bincount(hit, minlength=int(base[-1])) & 1).astype(np.uint8), bitorder="little").tobytes()
            weight = order.weights(every)
            frequent = np.add.reduceat(weight > 0, ends[:-1][n > 0]) if len(every) else np.zeros(0, np.int64)
            some = np.zeros(len(n), np.int64)
            some[n > 0] = frequent
            prefixes = []
            for d, s in enumerate(sets):
                if some[d]:
                    s = s[np.argsort(weight[ends[d] : ends[d + 1]], kind="stable")]
                prefixes.append(s[: len(s) - -(-percent * len(s) // 100) + 1] if len(s) else s)
            many = np.array([len(p) for p in prefixes], np.int64)
            so_far = np.concatenate([[np.uint64(0)], np.cumsum(mix(np.concatenate([*prefixes, np.zeros(0, np.uint64)]) ^ np.uint64(0x14057B7EF767814F)))])
            at = np.concatenate([[0], np.cumsum(many)])
            keys = mix(so_far[at[1:]] - so_far[at[:-1]] + n.astype(np.uint64))
            bits = [odd[base[d] // 8 : base[d + 1] // 8] if n[d] else b"" for d in range(len(n))]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int32()), as_int64(sums[:, 0]), as_int64(sums[:, 1]), pa.array([p.tobytes() for p in prefixes], pa.binary()), pa.array(bits, pa.binary()), as_int64(keys)], ["doc_id", "n", "sig1", "sig2", "prefix", "bits", "g"])

    return docs.mapInArrow(make, SETS)


LIST = "token long, g long, n int, pos int, many int"
#: Shingles of a group, by their hash, that take part in rounds: about this part of a fifth of them.
IN_ROUNDS = 80
#: Rows of one list that a task holds to judge them; those of a longer list pass unjudged.
MOST_HELD = 200_000


def may_pair(token: np.ndarray, n: np.ndarray, pos: np.ndarray, percent: int) -> np.ndarray:
    """Which rows of whole lists, sorted by token, have another in their list that they may form a pair with.

    A pair needs sizes that fit, and its first shared shingle stands, in either set, among the first n - need + 1. The
    smallest set that still fits needs least, so a row is held against that one; rows that fall take
    others with them, hence a few turns.
    """
    left = np.arange(len(n))
    lists = np.cumsum(np.concatenate([[0], token[1:] != token[:-1]])) if len(n) else left
    for _ in range(6):
        if not len(left):
            break
        left = left[np.lexsort([n[left], lists[left]])]
        size, name = n[left], lists[left]
        key = (name << 32) | size
        at = np.searchsorted(key, (name << 32) | -(-percent * size // 100))
        at = np.where(at == np.arange(len(left)), at + 1, at)
        there = np.minimum(at, len(left) - 1)
        other = size[there]
        need = (percent * (size + other) + 99 + percent) // (100 + percent)
        good = (at < len(left)) & (name[there] == name) & (percent * other <= 100 * size) & (pos[left] <= size - need)
        if good.all():
            break
        left = left[good]
    out = np.zeros(len(n), bool)
    out[left] = True
    return out


def shared_lists(made: DataFrame, order: Order, percent: int = PERCENT) -> DataFrame:
    """(token, g, n, pos, many): prefix shingles of groups, without rows that cannot be the first shared shingle of any pair. One exchange.

    Rows with a null token tell in ``many`` how many prefix shingles of a group a task found in other groups too. A task sends the prefix of a group once. Rows of a shingle known to be frequent are
    dealt over several tasks and pass unjudged.
    """

    def explode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for whole in batches:
            for at in range(0, whole.num_rows, 2000):
                batch = whole.slice(at, 2000)
                new = []
                for g in batch.column(0).to_pylist():
                    new.append(g not in seen)
                    seen.add(g)
                if len(seen) > 1_000_000:
                    seen.clear()
                batch = batch.filter(pa.array(new, pa.bool_()))
                raw = batch.column(2).to_pylist()
                many = np.array([len(x) // 8 for x in raw], np.int64)
                token = np.frombuffer(b"".join(raw), np.uint64)
                g, n = (np.repeat(batch.column(i).to_numpy(), many) for i in (0, 1))
                over = order.weights(token) // DEALT
                dealt = np.where(over > 0, 1 + (g & 0x7FFFFFFF) % (over + 1), 0)
                yield pa.RecordBatch.from_arrays([as_int64(token), pa.array(g), pa.array(n), pa.array(spread(np.zeros(len(many), np.int64), many).astype(np.int32)), pa.array(dealt.astype(np.int32))], ["token", "g", "n", "pos", "dealt"])
        give_back()

    def shared(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, passing = np.zeros((0, 5), np.int64), None  # rows of the list that may go on; the last row of one that passes unjudged

        counted: list[np.ndarray] = []

        def out(rows: np.ndarray, count: bool = True) -> pa.RecordBatch:
            if count:
                counted.append(rows[:, 1])
            return pa.RecordBatch.from_arrays([pa.array(rows[:, 0]), pa.array(rows[:, 1]), pa.array(rows[:, 2].astype(np.int32)), pa.array(rows[:, 3].astype(np.int32)), pa.nulls(len(rows), pa.int32())], ["token", "g", "n", "pos", "many"])

        def counts() -> Iterator[pa.RecordBatch]:
            if counted:
                g, n = np.unique(np.concatenate(counted), return_counts=True)
                none = pa.nulls(len(g), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.nulls(len(g), pa.int64()), pa.array(g), none, none, pa.array(n.astype(np.int32))], ["token", "g", "n", "pos", "many"])
                counted.clear()

        def judged(rows: np.ndarray) -> pa.RecordBatch:
            alone = np.ones(len(rows), bool)
            same = (rows[1:, [0, 4]] == rows[:-1, [0, 4]]).all(1)
            alone[1:] &= ~same
            alone[:-1] &= ~same
            counted.append(rows[~alone | (rows[:, 4] > 0), 1])
            keep = rows[:, 4] > 0
            plain = np.flatnonzero(~keep)
            keep[plain] = may_pair(*rows[plain][:, [0, 2, 3]].T, percent)
            return out(rows[keep], False)

        for batch in batches:
            if not batch.num_rows:
                continue
            rows = np.stack([batch.column(i).to_numpy().astype(np.int64) for i in range(5)], 1)
            if passing is not None:
                more = (rows[:, [0, 4]] == passing[[0, 4]]).all(1)
                same, rows = rows[more], rows[~more]
                same = same[np.diff(same[:, 1], prepend=passing[1]) != 0]
                if len(same):
                    yield out(same)
                    passing = same[-1]
                if not len(rows):
                    continue
                passing = None
            rows = np.concatenate([held, rows])
            rows = rows[np.concatenate([[True], (rows[1:, [0, 1, 4]] != rows[:-1, [0, 1, 4]]).any(1)])]
            ends = np.flatnonzero((rows[1:, [0, 4]] != rows[:-1, [0, 4]]).any(1))
            at = int(ends[-1]) + 1 if len(ends) else 0
            if at:
                yield judged(rows[:at])
            held = rows[at:]
            if len(held) > MOST_HELD or held[0, 4] > 0:
                yield out(held)
                passing, held = held[-1], held[:0]
            if sum(map(len, counted)) > 2_000_000:
                yield from counts()
        if len(held):
            yield judged(held)
        yield from counts()
        give_back()

    tokens = made.filter("n > 0").select("g", "n", "prefix").mapInArrow(explode, "token long, g long, n int, pos int, dealt int")
    dealt = tokens.repartition(int(made.sparkSession.conf.get("spark.sql.shuffle.partitions")), "token", "dealt").sortWithinPartitions("token", "dealt", "g")
    return dealt.mapInArrow(shared, LIST)


def _reach(n1: str, n2: str, percent: int):
    """Shingles that sets of these sizes must share: ceil(percent (n1 + n2) / (100 + percent))."""
    return F.expr(f"(cast({percent} as bigint) * ({n1} + {n2}) + {99 + percent}) div {100 + percent}")


def _fits(a: str, b: str, percent: int):
    return (100 * F.least(a, b)) >= (percent * F.greatest(a, b))


def _may_pair(n1: str, pos1: str, n2: str, pos2: str, percent: int):
    """Whether a shared shingle at these places can be the first one that a pair of such sizes shares."""
    need = _reach(n1, n2, percent)
    return _fits(n1, n2, percent) & (F.col(pos1) <= F.col(n1) - need) & (F.col(pos2) <= F.col(n2) - need)


def _enough(n1: str, many1: str, n2: str, many2: str, percent: int):
    """Whether both share enough prefix shingles with others at all.

    Where two sets share ``need``, the prefix that ends first in the order has need - (n - its length) of its shingles in the other prefix.
    """
    beyond = F.expr(f"greatest((cast({percent} as bigint) * {n1} + 99) div 100, (cast({percent} as bigint) * {n2} + 99) div 100) - 1")
    return F.least(many1, many2) >= _reach(n1, n2, percent) - beyond


def _close(pairs: DataFrame, bits: DataFrame, percent: int) -> DataFrame:
    """``pairs`` (a, b, ...) of members that the parities leave open, with ``differ``: at least so many shingles are of one set only.

    A bit whose parity differs stands for a shingle of one set only, so no pair that reaches the threshold is lost.
    """
    names = pairs.columns
    both = pairs.join(bits.toDF("a", "__n_a", "__bits_a"), "a").join(bits.toDF("b", "__n_b", "__bits_b"), "b").select(*names, "__n_a", "__bits_a", "__n_b", "__bits_b")

    def folded(x: np.ndarray, size: int) -> np.ndarray:
        while len(x) > size:
            x = x[: len(x) // 2] ^ x[len(x) // 2 :]
        return x

    def differ(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.column(len(names)).to_numpy().astype(np.int64) + batch.column(len(names) + 2).to_numpy()
            found = []
            for x, y in zip(batch.column(len(names) + 1).to_pylist(), batch.column(len(names) + 3).to_pylist(), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                size = min(len(x), len(y))
                found.append(int(np.bitwise_count(folded(x, size) ^ folded(y, size)).sum()))
            found = np.array(found, np.int64)
            out = batch.select(names).append_column("differ", pa.array(found))
            # sets that share s of n together have n - 2 s in one only, and must share percent n / (100 + percent)
            yield out.filter(pa.array((100 + percent) * (n - found) >= 2 * percent * n))
        give_back()

    kinds = dict(pairs.dtypes)
    return both.mapInArrow(differ, ", ".join(f"{c} {kinds[c]}" for c in names) + ", differ long")


def _verify(pairs: DataFrame, docs: DataFrame, size: int, percent: int) -> DataFrame:
    """Of pairs (a, b) of members, those whose whole sets reach the threshold. Texts of their documents are read once more."""
    pairs = cut(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "pairs")
    needed = cut(pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct(), "needed")
    sent = F.broadcast(needed) if needed.count() <= MOST_SENT else needed

    def whole(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, sets in _texts(batches, size):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], ["member", "shingles"])

    sets = cut(docs.join(sent, "doc_id", "left_semi").mapInArrow(whole, "member long, shingles binary").distinct(), "sets_of")
    both = pairs.join(sets.toDF("a", "set_a"), "a").join(sets.toDF("b", "set_b"), "b").select("a", "b", "set_a", "set_b")

    def reach(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                together = np.concatenate([np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)])
                together.sort()
                shared = int((together[1:] == together[:-1]).sum())
                found.append((100 + percent) * shared >= percent * len(together))
            yield batch.select(["a", "b"]).filter(pa.array(found, pa.bool_()))
        give_back()

    out = cut(both.mapInArrow(reach, "a long, b long").distinct(), "verified")
    release(pairs, needed, sets)
    return out


def _rounds(live: DataFrame, nodes: DataFrame, inside: DataFrame, bits: DataFrame, docs: DataFrame, size: int, percent: int) -> DataFrame:
    """Links (a, b) of members, found by holding groups against heads until a round finds next to none, and those of ``inside`` pairs.

    What rounds leave is paired in the end, so when they stop changes no result.

    ``nodes``: g and its first member, which stands for the group. Near copies share most of their shingles, so rounds go by a part
    of them, the same in all groups and larger in small ones.
    """
    live = cut(live.filter(F.col("token").bitwiseAND(0xFFFF) * F.col("n") < 65536 * IN_ROUNDS), "in_rounds")
    first, parts, tried, turn, found = nodes, [], None, 0, 0
    nodes = nodes.withColumn("component", F.col("first"))
    while True:
        rows = live.join(nodes.select("g", "component"), "g")
        mixed = rows.groupBy("token").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low <> high").select("token")
        rows = cut(rows.join(mixed, "token"), "rows")
        one = rows.groupBy("token", "klass").agg(F.max(F.struct("share", "g", "n", "pos", "component")).alias("head"))
        heads = one.withColumn("second", F.lit(None).cast(one.schema["head"].dataType))
        if turn:
            other = rows.join(one, ["token", "klass"]).filter("component <> head.component").groupBy("token", "klass").agg(F.max(F.struct("share", "g", "n", "pos", "component")).alias("second"))
            heads = one.join(other, ["token", "klass"], "left")
        heads = heads.withColumn("down", F.lit(0)).union(heads.withColumn("klass", F.col("klass") + 1).withColumn("down", F.lit(1)))
        star = rows.join(heads, ["token", "klass"])
        star = star.withColumn("h", F.when(F.col("component") != F.col("head.component"), F.col("head")).otherwise(F.col("second"))).filter("h is not null and component <> h.component")
        star = star.select("g", "down", "n", "pos", F.col("h.g").alias("y"), F.col("h.n").alias("m"), F.col("h.pos").alias("pos2")).filter(_may_pair("n", "pos", "m", "pos2", percent))
        star = star.groupBy("g", "y", "down").agg(F.count(F.lit(1)).alias("c"))
        if tried is not None:
            star = star.join(tried.toDF("g", "y"), ["g", "y"], "left_anti")
        best = star.groupBy("g", "down").agg(F.max(F.struct("c", "y")).alias("best"))
        chosen = cut(best.select(F.col("g").alias("x"), F.col("best.y").alias("y")).distinct(), "chosen")
        pairs = chosen.join(first.toDF("x", "a"), "x").join(first.toDF("y", "b"), "y").select("a", "b")
        held = _verify(_close(pairs if turn else pairs.union(inside), bits, percent).select("a", "b"), docs, size, percent)
        parts.append(held)
        links = parts[0]
        for more in parts[1:]:
            links = links.union(more)
        release(rows)
        found += (new := held.count())
        if ENOUGH * new <= found:
            release(nodes, live, chosen)
            return links
        before, tried = tried, chosen if tried is None else cut(tried.union(chosen), "tried")
        now = cut(_labels(links, first, "first"), "nodes")
        release(nodes, *([before, chosen] if turn else []))
        nodes, turn = now, turn + 1


def _apart_rows(live: DataFrame, of_group: DataFrame) -> DataFrame:
    """(token, g, n, pos, many, low, high, main, before): rows of lists that hold more than one component.

    ``main``: the group is of the list's least component only. ``before``: the shingles of the group's last rows before this one.
    """
    apart = live.select("token", "g", "n", "pos", "many").join(of_group, "g")
    mixed = apart.groupBy("token").agg(F.min("low").alias("least"), F.max("high").alias("most")).filter("least <> most").select("token", "least")
    rows = apart.join(mixed, "token").withColumn("main", F.expr("low = least and high = least")).drop("least")
    last = Window.partitionBy("g").orderBy("pos").rowsBetween(-LOOK_BACK, -1)
    return rows.withColumn("before", F.collect_list("token").over(last))


def _met(rows: DataFrame, percent: int) -> DataFrame:
    """(x, y), x < y: groups that share a list, may stand in a pair and are not of one component; next to each of them once.

    Rows of a list's main component are held against the others only. A pair that shares one of the shingles before a place in both
    groups is left to that list: it passes there as well, as both places are smaller, so every pair is kept at its first list at least.
    """
    names = ("n", "pos", "many", "low", "high", "main", "before")
    x = rows.filter("not main").select("token", F.col("g").alias("x"), *(F.col(c).alias(f"{c}1") for c in names))
    y = rows.select("token", F.col("g").alias("y"), *(F.col(c).alias(f"{c}2") for c in names))
    apart = "(main2 or x < y) and (low1 <> low2 or high1 <> high2 or low1 <> high1)"
    met = x.join(y, "token").filter(apart).filter(_may_pair("n1", "pos1", "n2", "pos2", percent) & _enough("n1", "many1", "n2", "many2", percent))
    return met.filter(~F.arrays_overlap("before1", "before2")).select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))


def _labels(links: DataFrame, of: DataFrame, member: str) -> DataFrame:
    """``of`` with the column component: what ``links`` join its members to."""
    found = connected_components(links).toDF("__id", "__label")
    out = of.join(found, F.col(member) == F.col("__id"), "left")
    return out.withColumn("component", F.coalesce("__label", member)).drop("__id", "__label")


def jaccard_components(docs: DataFrame, size: int = SIZE, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id (least doc_id reachable by links); a row without a doc_id has no component."""
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    nameless, docs = docs.filter("doc_id is null"), docs.filter("doc_id is not null")
    order = shingle_order(docs, size)
    made = cut(shingle_sets(docs, order, size, percent), "sets")
    # equal sets are one member, named by its least document; members of one size and prefix are one group
    members = cut(made.filter("n > 0").groupBy("n", "sig1", "sig2").agg(F.min("doc_id").alias("member"), F.first("g").alias("g")), "members")
    first = members.groupBy("g").agg(F.min("member").alias("first"))
    klass = F.floor(F.log("n") / float(np.log(100 / percent) + 1e-12)).cast("int")
    bare = cut(shared_lists(made, order, percent), "lists")
    # how much of a group's prefix others share: what most share is central
    many = bare.filter("token is null").groupBy("g").agg(F.sum("many").cast("int").alias("many"))
    live = bare.filter("token is not null").drop("many").join(many, "g").withColumn("share", (F.col("many") / F.col("n")).cast("float")).withColumn("klass", klass)
    live = cut(live, "live")
    release(bare)
    nodes = cut(live.select("g").distinct().join(first, "g"), "nodes")
    inside = members.join(first, "g").filter("member <> first").select(F.col("first").alias("a"), F.col("member").alias("b"))
    bits = made.select("doc_id", "n", "bits")
    links = _rounds(live, nodes, inside, bits, docs, size, percent)

    # rows of one doc_id are one document
    repeated = docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k")).filter("k > 1").select("doc_id")
    same = made.join(repeated, "doc_id").join(members.select("n", "sig1", "sig2", "member"), ["n", "sig1", "sig2"]).select(F.col("doc_id").alias("a"), F.col("member").alias("b"))
    links = cut(links.union(same), "links")

    # then: groups that share a list, may stand in a pair and are not of one component
    placed = cut(_labels(links, members.select("member", "g"), "member"), "placed")
    of_group = placed.groupBy("g").agg(F.min("component").alias("low"), F.max("component").alias("high"))
    rows = cut(_apart_rows(live, of_group), "apart")
    met = _met(rows, percent)
    split = of_group.filter("low <> high").select(F.col("g").alias("x"), F.col("g").alias("y"))
    m1, m2 = placed.toDF("a", "x", "c1"), placed.toDF("b", "y", "c2")
    across = met.distinct().union(split).join(m1, "x").join(m2, "y").filter("c1 <> c2")
    flip = F.col("c1") > F.col("c2")
    one_way = [F.when(flip, F.col(v)).otherwise(F.col(u)).alias(w) for u, v, w in (("a", "b", "a"), ("b", "a", "b"), ("c1", "c2", "c1"), ("c2", "c1", "c2"))]
    open_pairs = cut(_close(across.select(*one_way).distinct(), bits, percent), "across")
    release(rows, live)
    if not open_pairs.isEmpty():
        # of two components the likeliest pair first; other pairs only where that did not join them
        likely = open_pairs.groupBy("c1", "c2").agg(F.min(F.struct("differ", "a", "b")).alias("p")).select("p.a", "p.b")
        links = links.union(_verify(likely, docs, size, percent))
        found = cut(connected_components(links), "found")
        at = found.toDF("a", "k1"), found.toDF("b", "k2")
        rest = cut(open_pairs.select("a", "b").join(likely, ["a", "b"], "left_anti").join(at[0], "a", "left").join(at[1], "b", "left").filter("coalesce(k1, a) <> coalesce(k2, b)").select("a", "b"), "rest")
        if not rest.isEmpty():
            links = links.union(_verify(rest, docs, size, percent))
        release(placed)
        placed = cut(_labels(links, members.select("member", "g"), "member"), "placed")
    of_member = members.select("n", "sig1", "sig2", "member").join(placed.select("member", "component").distinct(), "member")
    out = made.select("doc_id", "n", "sig1", "sig2").join(of_member, ["n", "sig1", "sig2"], "left")
    out = out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, sets in _texts(batches, size):
            none = pa.nulls(len(sets), pa.int64())
            yield pa.RecordBatch.from_arrays([none, pa.array(map(len, sets), pa.int64()), none], ["doc_id", "n_shingles", "component_id"])

    return out.unionByName(nameless.select(F.lit(0).cast("long").alias("doc_id"), "text").mapInArrow(count, "doc_id long, n_shingles long, component_id long"))


def keep_one_per_component(docs: DataFrame, size: int = SIZE, percent: int = PERCENT) -> DataFrame:
    """``docs``, all columns: of every component the rows of its least doc_id; rows with a null doc_id stay."""
    dropped = cut(jaccard_components(docs, size, percent).filter("doc_id <> component_id").select("doc_id").distinct(), "dropped")
    sent = F.broadcast(dropped) if dropped.count() <= MOST_SENT else dropped
    # joined through a key made for it: a table may have any other column names
    key = "__key_of_" + "_".join(docs.columns)
    return docs.withColumn(key, F.col("doc_id").cast("long")).join(sent.toDF(key), key, "left_anti").select(*docs.columns)

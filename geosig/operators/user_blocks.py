"""Walks over blocks of whole users.

Both layers are links of single users, so a block of users holds all that its users' part
of a round needs: it takes the vector of places and gives sums by place. Users' vectors
are no tables, links are shuffled once, by user, and a round shuffles only sums by
place, one set a task. Several walks over the same links go round together.

The vectors of places are held on the driver: ``MOST_TOGETHER`` entries at most, else
the walks go one after another through joins.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geosig.operators import graph, walks
from geosig.session import cut, release

#: Links of one block; a user with more is a block of their own.
IN_BLOCK = 500_000
#: Entries of the vectors of places that the driver holds.
MOST_TOGETHER = 4_000_000
#: Places of one piece of the vectors that tasks add up.
PIECE = 4096
SUMS = "piece int, sums binary"


def _small(x: np.ndarray) -> np.ndarray:
    """Counts and codes in as few bytes as they need."""
    return x.astype(np.min_scalar_type(int(x.max()) if len(x) else 0))


def _blocks(links: DataFrame, pack: Callable[[list[np.ndarray]], tuple], name: str, in_block: int = IN_BLOCK) -> DataFrame:
    """(block): ``pack`` of the columns of whole users; ``links`` must be dealt and sorted by user_id, its first column, and hold no null."""

    def build(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, many, most = [], 0, in_block

        def made(columns: list[np.ndarray]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([pickle.dumps(pack(columns), 5)], pa.large_binary())], ["block"])

        for batch in batches:
            if not batch.num_rows:
                continue
            held.append([c.to_numpy() for c in batch.columns])
            many += batch.num_rows
            if many >= most:
                columns = [np.concatenate(c) for c in zip(*held, strict=True)]
                at = int(np.searchsorted(columns[0], columns[0][-1]))  # the last user may go on
                if at:
                    yield made([c[:at] for c in columns])
                held, many = [[c[at:] for c in columns]], many - at
                most = max(in_block, 2 * many)
        if held:
            yield made([np.concatenate(c) for c in zip(*held, strict=True)])

    return cut(links.mapInArrow(build, "block binary"), name)


@contextmanager
def _one_at_a_time(spark: SparkSession) -> Iterator[None]:
    """A block is megabytes, so tasks get them one by one, not by the usual thousands of rows."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    was = spark.conf.get(key)
    spark.conf.set(key, "1")
    try:
        yield
    finally:
        spark.conf.set(key, was)


def _read(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield pickle.loads(batch.column(0)[i].as_py())


def _summed(blocks: DataFrame, ids: np.ndarray, width: int, part: Callable[[tuple, np.ndarray], np.ndarray]) -> np.ndarray:
    """Sums over blocks of ``part(block, at)``: an array of its places, which are ``ids[at]``, by ``width``."""
    n = len(ids)

    def pieces(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((-(-n // PIECE) * PIECE, width))
        for block in _read(batches):
            at = np.searchsorted(ids, block[0])
            total[at] += part(block, at)
        for piece in range(len(total) // PIECE):
            here = total[piece * PIECE : (piece + 1) * PIECE]
            if here.any():
                yield pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([here.tobytes()], pa.binary())], ["piece", "sums"])

    def added(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for piece, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                total[piece] = total.get(piece, 0) + np.frombuffer(raw)
        for piece, x in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([x.tobytes()], pa.binary())], ["piece", "sums"])

    # a task gives one vector whatever it reads, so there are as many tasks as run at once
    few = blocks.coalesce(max(blocks.sparkSession.sparkContext.defaultParallelism, 1)).mapInArrow(pieces, SUMS)
    with _one_at_a_time(blocks.sparkSession):
        found = few.repartition(max(1, -(-n // PIECE)), "piece").mapInArrow(added, SUMS).toArrow()
    out = np.zeros((-(-n // PIECE) * PIECE, width))
    for piece, raw in zip(found.column(0).to_pylist(), found.column(1).to_pylist(), strict=True):
        out[piece * PIECE : (piece + 1) * PIECE] = np.frombuffer(raw).reshape(PIECE, -1)
    return out[:n]


def _places_and_users(blocks: DataFrame) -> tuple[np.ndarray, int]:
    """All places of the blocks, ascending, and the number of users; a block's second entry has one value a user."""

    def seen(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places, users = np.zeros(0, np.int64), 0
        for block in _read(batches):
            places, users = np.union1d(places, block[0]), users + len(block[1])
        yield pa.RecordBatch.from_arrays([pa.array([*places.tolist(), None], pa.int64()), pa.array([0] * len(places) + [users], pa.int64())], ["id", "users"])

    found = blocks.coalesce(max(blocks.sparkSession.sparkContext.defaultParallelism, 1)).mapInArrow(seen, "id long, users long")
    with _one_at_a_time(blocks.sparkSession):
        found = cut(found.groupBy("id").agg(F.sum("users").alias("users")), "places")
    users = found.filter("id is null").first()
    ids = found.filter("id is not null").select("id").limit(MOST_TOGETHER + 1).toArrow().column(0).to_numpy()
    release(found)
    return np.sort(ids), int(users[1]) if users else 0


def _by_place(code: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    return np.stack([np.bincount(code, values[:, k], n) for k in range(values.shape[1])], 1)


def hits_and_walk_by_caps(hist: DataFrame, caps: tuple[int, ...], link_prob: float = 0.85, rounds: int = 50) -> DataFrame:
    """(cap, id, a, b): scores of HITS and of the user-location walk, with the visits of a user to a place capped at each of ``caps``."""
    m = graph.user_location_graph(hist.repartition("user_id")).filter("user_id is not null and loc_id is not null")

    def pack(columns: list[np.ndarray]) -> tuple:
        user, loc, n = columns
        locs, v = np.unique(loc, return_inverse=True)
        first = np.flatnonzero(np.concatenate([[True], user[1:] != user[:-1]]))
        return locs, np.diff(np.append(first, len(user))), _small(v), _small(n)

    spark, k = hist.sparkSession, len(caps)
    blocks = _blocks(m.select("user_id", "loc_id", "n").sortWithinPartitions("user_id"), pack, "visits_by_user")
    ids, users = _places_and_users(blocks)
    n, most, rest = len(ids), np.array(caps, np.int64), 1 - link_prob
    if n * 2 * k > MOST_TOGETHER:
        release(blocks)
        return _by_caps_joined(cut(m, "m"), caps, link_prob, rounds)

    def totals(block: tuple, at: np.ndarray) -> np.ndarray:
        return _by_place(block[2], np.minimum(block[3].astype(np.int64)[:, None], most).astype(float), len(at))

    def start(block: tuple, at: np.ndarray) -> np.ndarray:
        many = np.minimum(block[3].astype(np.int64)[:, None], most).astype(float)
        of_user = np.add.reduceat(many, np.cumsum(block[1]) - block[1], axis=0)
        return _by_place(block[2], np.concatenate([many, many / np.repeat(of_user, block[1], axis=0)], 1) / max(users, 1), len(at))

    def moved(x: np.ndarray) -> Callable[[tuple, np.ndarray], np.ndarray]:
        def part(block: tuple, at: np.ndarray) -> np.ndarray:
            v, first, here = block[2], np.cumsum(block[1]) - block[1], x[at]
            out = np.zeros((len(at), 2 * k))
            for c, cap in enumerate(caps):
                many = np.minimum(block[3].astype(np.int64), cap).astype(float)
                hub = np.add.reduceat(many * here[v, c], first)
                walker = (link_prob * np.add.reduceat(many * here[v, k + c], first) + rest / max(users, 1)) / np.add.reduceat(many, first)
                out[:, c] = np.bincount(v, many * np.repeat(hub, block[1]), len(at))
                out[:, k + c] = np.bincount(v, many * np.repeat(walker, block[1]), len(at))
            return out

        return part

    def settled(got: np.ndarray) -> np.ndarray:
        sums = got[:, :k].sum(0)
        return np.concatenate([got[:, :k] / np.where(sums > 0, sums, 1), link_prob * got[:, k:] + rest / max(n, 1)], 1)

    visits = _summed(blocks, ids, k, totals)
    w = settled(_summed(blocks, ids, 2 * k, start))
    for _ in range(rounds - 1 if n else 0):
        w = settled(_summed(blocks, ids, 2 * k, moved(np.concatenate([w[:, :k], w[:, k:] / visits], 1))))
    release(blocks)
    return spark.createDataFrame(pa.table({"cap": pa.array(np.repeat(most, n)), "id": pa.array(np.tile(ids, k), pa.int64()), "a": pa.array(w[:, :k].T.ravel()), "b": pa.array(w[:, k:].T.ravel())}))


def _by_caps_joined(m: DataFrame, caps: tuple[int, ...], link_prob: float, rounds: int) -> DataFrame:
    out = None
    for cap in caps:
        capped = graph.cap_visits(m, cap)
        a, b = walks.rank_hits(capped, rounds, arrays=0).scores, walks.walk_user_location(capped, link_prob, rounds, arrays=0).scores
        one = a.select("id", F.col("score").alias("a")).join(b.select("id", F.col("score").alias("b")), "id").select(F.lit(cap).cast("long").alias("cap"), "id", "a", "b")
        out = one if out is None else out.unionByName(one)
    return out


def two_layer_forms(hist: DataFrame, link_prob: float = 0.85, damping: float = 0.85, rounds: int = 50) -> DataFrame:
    """(id, collapsed, nested): scores of the unified walk in its two forms.

    The nested form's walk of each user is done once, where the user lies. The collapsed chain is not made: its
    links are sums over users, and so is a round.
    """

    def pack(columns: list[np.ndarray]) -> tuple:
        user, src, dst = columns
        who, u = np.unique(user, return_inverse=True)
        locs, at = np.unique(np.concatenate([src, dst]), return_inverse=True)
        a, b = at[: len(src)], at[len(src) :]
        size, trip = len(locs), a != b
        visits, count = np.unique(u * size + a, return_counts=True)
        trips, times = np.unique((u[trip] * size + np.minimum(a, b)[trip]) * size + np.maximum(a, b)[trip], return_counts=True)
        # places of a user with trips, and trips between those
        x = trips // size
        y = x // size * size + trips % size
        rows, ends = np.unique(np.concatenate([x, y]), return_inverse=True)
        x, y = ends[: len(x)], ends[len(x) :]
        many = np.bincount(rows // size, minlength=len(who))
        degree = np.bincount(x, times, len(rows)) + np.bincount(y, times, len(rows))
        return locs, np.bincount(visits // size, minlength=len(who)).astype(np.int32), _small(visits % size), _small(count), _small(many), _small(rows % size), _small(count[np.searchsorted(visits, rows)]), x.astype(np.int32), y.astype(np.int32), _small(times), _small(degree)

    raw = _blocks(graph.both_layers(hist), pack, "layers_by_user")
    ids, users = _places_and_users(raw)
    n, spark = len(ids), hist.sparkSession
    even, rest = 1 / max(n, 1), (1 - link_prob) / max(users, 1)
    if 2 * n > MOST_TOGETHER:
        release(raw)
        m, ut = cut(graph.user_location_graph(hist), "m"), cut(graph.user_trips(hist), "ut")
        a, b = (walks.walk_two_layer(m, ut, form=f, link_prob=link_prob, damping=damping, rounds=rounds, arrays=0).scores for f in ("collapsed", "nested"))
        return a.withColumnRenamed("score", "collapsed").join(b.withColumnRenamed("score", "nested"), "id")

    def walked(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _read(batches):
            many, x, y = block[4], block[7], block[8]
            who, size = np.repeat(np.arange(len(many)), many), int(many.sum())
            times = block[9].astype(float)
            degree = block[10]
            p = np.full(size, even)
            for _ in range(rounds):
                held, out = np.bincount(who, p, len(many)), p / degree
                p = damping * (np.bincount(y, times * out[x], size) + np.bincount(x, times * out[y], size)) + ((damping * (1 - held) + 1 - damping) * even)[who]
            held, k = np.bincount(who, p, len(many)), many.astype(np.int64)
            flat = np.where(n > k, (1 - held) / np.maximum(n - k, 1), 0.0)
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps((*block, p - flat[who], flat), 5)], pa.large_binary())], ["block"])

    with _one_at_a_time(spark):
        blocks = cut(raw.mapInArrow(walked, "block binary"), "walked")
    release(raw)

    def visits(block: tuple, at: np.ndarray) -> np.ndarray:
        return np.bincount(block[2], block[3], len(at))[:, None]

    of_place = _summed(blocks, ids, 1, visits)[:, 0] if n else np.zeros(0)

    def weight(block: tuple, at: np.ndarray) -> np.ndarray:
        """Of each user at each place with trips: what they take of the place's mass."""
        return damping * (link_prob * block[6] / of_place[at][block[5]] + rest)

    def gone(block: tuple, at: np.ndarray) -> np.ndarray:
        return np.bincount(block[5], weight(block, at), len(at))[:, None]

    leak = damping - _summed(blocks, ids, 1, gone)[:, 0] if n else np.zeros(0)

    def moved(w: np.ndarray) -> Callable[[tuple, np.ndarray], np.ndarray]:
        shared, everything = w[:, 1] / of_place, w[:, 1].sum()

        def part(block: tuple, at: np.ndarray) -> np.ndarray:
            _, visited, v, count, many, place, _, x, y, times, degree, over, flat = block
            size = len(at)
            out = weight(block, at) * w[at, 0][place] / degree
            chain = np.bincount(place[y], times * out[x], size) + np.bincount(place[x], times * out[y], size)
            by_user = link_prob * np.bincount(np.repeat(np.arange(len(visited)), visited), count * shared[at][v], len(visited)) + rest * everything
            # what goes to all places evenly is one number a block: it is kept with the block's first place
            even_part = np.zeros(size)
            even_part[0] = by_user @ flat
            return np.stack([chain, np.bincount(place, over * np.repeat(by_user, many), size), even_part], 1)

        return part

    w = np.full((n, 2), even)
    for _ in range(rounds if n else 0):
        got = _summed(blocks, ids, 3, moved(w))
        w = np.stack([got[:, 0] + ((leak * w[:, 0]).sum() + 1 - damping) / n, got[:, 1] + got[:, 2].sum()], 1)
    release(blocks)
    return spark.createDataFrame(pa.table({"id": pa.array(ids, pa.int64()), "collapsed": pa.array(w[:, 0]), "nested": pa.array(w[:, 1])}))

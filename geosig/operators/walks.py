"""Rankings of places: counts, HITS, and random walks on either layer and on both.

A walk's matrix is kept as its links only. The part of a teleport or of a dangling
row is the same for every place, so it is one number a round, and no n x n table
exists. Vectors are (id, w) tables; a round is a join with the links and a sum.
With ``tol`` a walk stops when a round changes the vector by less (L1); without it,
after exactly ``rounds``. Lineage is cut every ``CUT_EVERY`` rounds.

A graph of at most ``arrays`` links, counted first, is iterated in arrays on the
driver: its rounds would cost more to schedule than to compute. ``arrays=0`` sends
every graph through joins. Both ways give the same vector, and every walk is held to
its SQL in both.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.session import cut

CUT_EVERY = 2  # a round reads its vector several times, so plans that span rounds grow fast
#: A vector of at most this many entries is sent to every task, a longer one is joined by shuffle.
MOST_SENT = 2_000_000
#: Default of ``arrays``: 32 bytes a link on the driver, and as much again while it works.
MOST_LOCAL = 3_000_000
#: Places that one task ranks; more are ranked by ranges of scores.
MOST_IN_ONE_TASK = 1_000_000


@dataclass
class WalkResult:
    scores: DataFrame
    users: DataFrame | None = None
    iterations: int = 0
    residuals: list[float] = field(default_factory=list)
    converged: bool = True


def _check(**shares: float) -> None:
    for name, x in shares.items():
        if not 0 <= x <= 1:
            raise ValueError(f"{name} must lie in [0, 1], not {x}")


def _share(df: DataFrame, by: str, value: str, name: str) -> DataFrame:
    """``value`` over its sum by ``by``. Sums are made by partial aggregation, so a hot key is no single task's."""
    total = df.groupBy(by).agg(F.sum(value).alias("__total"))
    return df.join(total, by).withColumn(name, F.try_divide(F.col(value).cast("double"), F.col("__total"))).drop("__total")


def _sent(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= MOST_SENT else df


def _fetched(df: DataFrame, arrays: int) -> list[np.ndarray] | None:
    """The columns of a table of at most ``arrays`` rows, else None."""
    if arrays <= 0:
        return None
    rows = df.limit(arrays + 1).toArrow()
    return None if rows.num_rows > arrays else [rows.column(i).to_numpy() for i in range(rows.num_columns)]


def _table(df: DataFrame, ids: np.ndarray, values: np.ndarray) -> DataFrame:
    return df.sparkSession.createDataFrame(pa.table({"id": pa.array(ids, pa.int64()), "score": pa.array(values, pa.float64())}))


def _rounds(step: Callable[[np.ndarray], np.ndarray], w: np.ndarray, rounds: int, tol: float | None) -> tuple[np.ndarray, int, list[float], bool]:
    residuals: list[float] = []
    for i in range(1, rounds + 1):
        new = step(w)
        residuals.append(float(np.abs(new - w).sum()))
        w = new
        if tol is not None and residuals[-1] < tol:
            return w, i, residuals, True
    return w, rounds, residuals, tol is None


def power_iterate(step: Callable[[DataFrame], DataFrame], start: DataFrame, rounds: int, tol: float | None = None) -> WalkResult:
    """Repeat ``step`` on (id, w)."""
    w, residuals = start, []
    for i in range(1, rounds + 1):
        # a round reads its vector more than once: kept, it is made once; written now and then, its lineage stays short
        new = step(w)
        new = cut(new, "vector") if tol is not None or i % CUT_EVERY == 0 else new.persist()
        if tol is not None:
            gap = new.withColumnRenamed("w", "v").join(w, "id").agg(F.coalesce(F.sum(F.abs(F.col("v") - F.col("w"))), F.lit(0.0))).first()[0]
            residuals.append(gap)
            if gap < tol:
                return WalkResult(new, None, i, residuals)
        w = new
    return WalkResult(w, None, rounds, residuals, tol is None)


def rank_by_visits(m: DataFrame, distinct_users: bool = False) -> DataFrame:
    value = F.count(F.lit(1)) if distinct_users else F.sum("n")
    return m.groupBy(F.col("loc_id").alias("id")).agg(value.cast("double").alias("score"))


def rank_by_durations(m: DataFrame) -> DataFrame:
    return m.groupBy(F.col("loc_id").alias("id")).agg(F.sum("dur_s").cast("double").alias("score"))


def top_k(scores: DataFrame, k: int, ties: str = "id") -> DataFrame:
    """The k best, ties by id; with ``rank`` every place whose rank is k or better."""
    if ties == "id":
        return scores.orderBy(F.desc("score"), "id").limit(k)
    best = scores.orderBy(F.desc("score"), "id").limit(k).agg(F.min("score").alias("least"))
    return scores.crossJoin(F.broadcast(best)).filter("score >= least").drop("least")


def _alternate(to_loc: DataFrame, to_user: DataFrame, rounds: int, tol: float | None, loc_part: tuple[float, float], user_part: tuple[float, float], norm: str | None, n: int, m: int, arrays: int) -> WalkResult:
    """Users and places in turn. ``*_part``: factor of what links bring, and what every node gets beside it (vectors sum to one)."""
    here = _fetched(to_loc.select("user_id", "loc_id", F.col("a").alias("al")).join(to_user.select("user_id", "loc_id", F.col("a").alias("au")), ["user_id", "loc_id"]), arrays)
    if here is not None:
        (users, u), (locs, v) = (np.unique(x, return_inverse=True) for x in here[:2])

        def normal(x: np.ndarray) -> np.ndarray:
            size = x.sum() if norm == "l1" else np.sqrt((x * x).sum()) if norm else 1.0
            return x / size if size else x

        up = lambda x: normal(user_part[0] * np.bincount(u, here[3] * x[v], len(users)) + user_part[1])
        down = lambda x: normal(loc_part[0] * np.bincount(v, here[2] * x[u], len(locs)) + loc_part[1])
        first = down(np.full(len(users), 1 / max(len(users), 1)))
        w, used, residuals, settled = _rounds(lambda x: down(up(x)), first, rounds - 1, tol)
        return WalkResult(_table(to_loc, locs, w), _table(to_loc, users, up(w)), used + 1, residuals, settled)

    def half(edges: DataFrame, w: DataFrame, src: str, dst: str, part: tuple[float, float], size: int) -> DataFrame:
        got = edges.join(_sent(w.withColumnRenamed("id", src), size), src).groupBy(F.col(dst).alias("id")).agg(F.sum(F.col("a") * F.col("w")).alias("w"))
        got = got.select("id", (part[0] * F.col("w") + part[1]).alias("w"))
        if norm:
            got = got.persist()
            total = F.sum("w") if norm == "l1" else F.sqrt(F.sum(F.col("w") * F.col("w")))
            got = got.crossJoin(F.broadcast(got.agg(total.alias("all")))).select("id", F.try_divide("w", "all").alias("w"))
        return got

    def step(locs: DataFrame) -> DataFrame:
        users = half(to_user, locs, "loc_id", "user_id", user_part, n)
        return half(to_loc, users, "user_id", "loc_id", loc_part, m)

    users = to_user.select(F.col("user_id").alias("id")).distinct().withColumn("w", F.lit(1.0 / max(m, 1)))
    first = half(to_loc, users, "user_id", "loc_id", loc_part, m)
    out = power_iterate(step, first, rounds - 1, tol) if rounds > 1 else WalkResult(first, None, 0)
    out.iterations += 1
    out.users = half(to_user, out.scores, "loc_id", "user_id", user_part, n).select("id", F.col("w").alias("score"))
    out.scores = out.scores.select("id", F.col("w").alias("score"))
    return out


def _sizes(m: DataFrame) -> tuple[DataFrame, int, int]:
    m = m.select("user_id", "loc_id", F.col("n").cast("double").alias("n")).filter("n > 0").persist()
    row = m.agg(F.count_distinct("loc_id"), F.count_distinct("user_id")).first()
    return m, row[0], row[1]


def rank_hits(m: DataFrame, rounds: int = 50, norm: str = "l1", tol: float | None = None, arrays: int = MOST_LOCAL) -> WalkResult:
    """Hubs and authorities of the raw visit counts, normalised each half round."""
    m, n, users = _sizes(m)
    edges = m.withColumnRenamed("n", "a")
    return _alternate(edges, edges, rounds, tol, (1, 0), (1, 0), norm, n, users, arrays)


def walk_user_location(m: DataFrame, link_prob: float = 0.85, rounds: int = 50, tol: float | None = None, teleport: str = "stochastic", arrays: int = MOST_LOCAL) -> WalkResult:
    """Random walk between users and places on row- and column-normalised visits.

    ``stochastic``: each side teleports evenly over itself, so mass is kept. ``as_printed``: the even shares of
    the other side's size, normalised each half round. ``location_only``: users get their links alone.
    """
    _check(link_prob=link_prob)
    m, n, users = _sizes(m)
    to_loc = _share(m, "user_id", "n", "a").select("user_id", "loc_id", "a")
    to_user = _share(m, "loc_id", "n", "a").select("user_id", "loc_id", "a")
    to_loc, to_user = to_loc.persist(), to_user.persist()
    rest, n1, m1 = 1 - link_prob, max(n, 1), max(users, 1)
    # links keep a vector's sum, so what a half round sums to is known beforehand and normalising is a factor
    over_n, over_m = link_prob + rest * n1 / m1, link_prob + rest * m1 / n1
    loc_part, user_part = {
        "stochastic": ((link_prob, rest / n1), (link_prob, rest / m1)),
        "as_printed": ((link_prob / over_n, rest / m1 / over_n), (link_prob / over_m, rest / n1 / over_m)),
        "location_only": ((link_prob, rest / n1), (1.0, 0.0)),
    }[teleport]
    return _alternate(to_loc, to_user, rounds, tol, loc_part, user_part, None, n, users, arrays)


def _chain_in_arrays(ids: np.ndarray, src: np.ndarray, dst: np.ndarray, share: np.ndarray, d: np.ndarray, damping: float, rounds: int, tol: float | None, normalise: bool) -> tuple[np.ndarray, int, list[float], bool]:
    n = len(ids)

    def step(x: np.ndarray) -> np.ndarray:
        new = np.bincount(dst, share * x[src], n) + ((d * x).sum() + (1 - damping)) / n
        return new / new.sum() if normalise else new

    return _rounds(step, np.full(n, 1 / max(n, 1)), rounds if n else 0, tol)


def _chain_walk(chain: DataFrame, leak: DataFrame, places: DataFrame, damping: float, rounds: int, tol: float | None, start: DataFrame | None = None, normalise: bool = False, arrays: int = MOST_LOCAL) -> WalkResult:
    """Iterate w'(j) = sum_i S(i, j) w(i) + [sum_i d(i) w(i) + (1 - damping)] / n; with ``normalise`` each round is scaled to sum to one."""
    here = None if start is not None else _fetched(chain.select("src", "dst", "s"), arrays)
    spots = _fetched(places.select("id"), arrays) if here is not None else None
    if spots is not None:
        ids = np.unique(spots[0])
        d = np.zeros(len(ids))
        where, much = _fetched(leak.select("src", "d"), len(ids) + 1)
        d[np.searchsorted(ids, where)] = much
        w, used, residuals, settled = _chain_in_arrays(ids, *(np.searchsorted(ids, x) for x in here[:2]), here[2], d, damping, rounds, tol, normalise)
        return WalkResult(_table(chain, ids, w), None, used, residuals, settled)
    # dealt by source once: every round's join finds the links where they are
    chain, places, leak = cut(chain, "chain").repartition("src").persist(), cut(places, "places"), cut(leak, "leak")
    n = places.count()
    begin = places.withColumn("w", F.lit(1.0 / max(n, 1))) if start is None else start

    def step(w: DataFrame) -> DataFrame:
        linked = chain.join(_sent(w.withColumnRenamed("id", "src"), n), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("s") * F.col("w")).alias("got"))
        rest = leak.join(w.withColumnRenamed("id", "src"), "src").agg(((F.coalesce(F.sum(F.col("d") * F.col("w")), F.lit(0.0)) + (1 - damping)) / n).alias("rest"))
        new = places.join(linked, "id", "left").crossJoin(F.broadcast(rest)).select("id", (F.coalesce("got", F.lit(0.0)) + F.col("rest")).alias("w"))
        if normalise:
            new = new.persist()
            new = new.crossJoin(F.broadcast(new.agg(F.sum("w").alias("all")))).select("id", (F.col("w") / F.col("all")).alias("w"))
        return new

    out = power_iterate(step, begin, rounds, tol)
    out.scores = out.scores.select("id", F.col("w").alias("score"))
    return out


def walk_location(c: DataFrame, places: DataFrame | None = None, damping: float = 0.85, weighted: bool = True, rounds: int = 50, tol: float | None = None, dangling: str = "uniform", start: DataFrame | None = None, arrays: int = MOST_LOCAL) -> WalkResult:
    """Damped walk over trips between places (src, dst, n); places (id) without trips hand on their mass evenly (``uniform``) or lose it (``drop``)."""
    _check(damping=damping)
    c = c if weighted else c.withColumn("n", F.lit(1))
    places = c.select(F.col("src").alias("id")).distinct() if places is None else places
    chain = _share(c, "src", "n", "q").select("src", "dst", (damping * F.col("q")).alias("s"))
    still = places.join(c.select(F.col("src").alias("id")).distinct(), "id", "left_anti").select(F.col("id").alias("src"), F.lit(damping if dangling == "uniform" else 0.0).alias("d"))
    out = _chain_walk(chain, still, places, damping, rounds, tol, start, arrays=arrays)
    return _renormalised(out) if dangling == "drop" else out


def _renormalised(out: WalkResult) -> WalkResult:
    out.scores = out.scores.crossJoin(F.broadcast(out.scores.agg(F.sum("score").alias("all")))).select("id", F.try_divide("score", "all").alias("score"))
    return out


def visitor_shares(m: DataFrame, visit_weight: float = 1.0) -> DataFrame:
    """(user_id, loc_id, a): each visitor's share of a place, by visits and durations blended."""
    _check(visit_weight=visit_weight)
    both = _share(_share(m, "loc_id", "n", "by_visits"), "loc_id", "dur_s", "by_time")
    return both.select("user_id", "loc_id", (visit_weight * F.col("by_visits") + (1 - visit_weight) * F.coalesce("by_time", "by_visits")).alias("a") if visit_weight < 1 else F.col("by_visits").alias("a"))


def trip_shares(ut: DataFrame, places: DataFrame | None = None, trip_weight: float = 1.0, m: DataFrame | None = None, denominator: str = "degree", far: str = "linked") -> DataFrame:
    """(user_id, src, dst, q): where a user goes from a place, by trips and distances blended.

    ``denominator='visits'`` divides trips by the user's visits to the place (``m``) instead of by their trips from it.
    ``far='linked'`` takes a distance's share among the user's linked places; ``'all'`` among all places (for few
    places: it makes every pair), and the rest of the row goes out evenly.
    """
    _check(trip_weight=trip_weight)
    if denominator == "visits":
        return ut.join(m.select("user_id", F.col("loc_id").alias("src"), F.col("n").alias("v")), ["user_id", "src"]).select("user_id", "src", "dst", (F.col("n") / F.col("v")).alias("q"))
    by_user = Window.partitionBy("user_id", "src")
    q = F.col("n") / F.sum("n").over(by_user)
    if trip_weight >= 1:
        return ut.select("user_id", "src", "dst", q.alias("q"))
    p = places.select("id", "x", "y")
    h = F.hypot(F.col("x1") - F.col("x2"), F.col("y1") - F.col("y2"))
    way = ut.join(p.toDF("src", "x1", "y1"), "src").join(p.toDF("dst", "x2", "y2"), "dst").withColumn("h", h)
    if far == "all":
        whole = p.toDF("src", "x1", "y1").crossJoin(p.toDF("dst", "x2", "y2")).groupBy("src").agg(F.sum(h).alias("whole"))
        share = F.coalesce(F.try_divide("h", "whole"), F.lit(0.0))
        return way.join(whole, "src").select("user_id", "src", "dst", (trip_weight * q + (1 - trip_weight) * share).alias("q"))
    share = F.coalesce(F.try_divide("h", F.sum("h").over(by_user)), F.lit(1.0) / F.count(F.lit(1)).over(by_user))
    return way.select("user_id", "src", "dst", (trip_weight * q + (1 - trip_weight) * share).alias("q"))


def collapsed_chain(shares: DataFrame, trips: DataFrame, places: DataFrame, n_users: int, link_prob: float = 0.85, damping: float = 0.85) -> tuple[DataFrame, DataFrame]:
    """(src, dst, s) over observed trips, and (src, d): mass that goes out evenly, of users without trips there."""
    _check(link_prob=link_prob, damping=damping)
    visit = shares.select("user_id", F.col("loc_id").alias("src"), "a")
    p = damping * (link_prob * F.coalesce("a", F.lit(0.0)) + (1 - link_prob) / max(n_users, 1)) * F.col("q")
    chain = trips.join(visit, ["user_id", "src"], "left").groupBy("src", "dst").agg(F.sum(p).alias("s"))
    out = chain.groupBy("src").agg(F.sum("s").alias("gone"))
    leak = places.select(F.col("id").alias("src")).join(out, "src", "left").select("src", (damping - F.coalesce("gone", F.lit(0.0))).alias("d"))
    return chain, leak


def _nested_in_arrays(some: DataFrame, trips: tuple[np.ndarray, ...], visits: tuple[np.ndarray, ...], ids: np.ndarray, n_users: int, link_prob: float, damping: float, rounds: int, tol: float | None) -> WalkResult:
    n, users = len(ids), np.unique(visits[0])
    even = 1 / max(n, 1)
    u, i, j, q = np.searchsorted(users, trips[0]), np.searchsorted(ids, trips[1]), np.searchsorted(ids, trips[2]), trips[3]
    rows, at = np.unique(np.concatenate([u * n + i, u * n + j]), return_inverse=True)  # (user, place) with trips
    src, dst = at[: len(u)], at[len(u) :]
    who, where = rows // max(n, 1), rows % max(n, 1)
    p = np.full(len(rows), even)
    for _ in range(rounds):
        held = np.bincount(who, p, len(users))
        p = damping * np.bincount(dst, q * p[src], len(rows)) + (damping * (1 - held) + 1 - damping)[who] * even
    held, k = np.bincount(who, p, len(users)), np.bincount(who, minlength=len(users))
    rest = np.where(n > k, (1 - held) / np.maximum(n - k, 1), 0.0)
    vu, vi = np.searchsorted(users, visits[0]), np.searchsorted(ids, visits[1])

    def step(w: np.ndarray) -> np.ndarray:
        by_user = link_prob * np.bincount(vu, visits[2] * w[vi], len(users)) + (1 - link_prob) / max(n_users, 1) * w.sum()
        return np.bincount(where, (p - rest[who]) * by_user[who], n) + (by_user * rest).sum()

    w, used, residuals, settled = _rounds(step, np.full(n, even), rounds, tol)
    return WalkResult(_table(some, ids, w), None, used, residuals, settled)


def _nested(shares: DataFrame, trips: DataFrame, places: DataFrame, n_users: int, link_prob: float, damping: float, rounds: int, tol: float | None) -> WalkResult:
    """A walk of its own for every user, then users and places in turn.

    For one user all places without trips have the same probability, so a user's vector is its places
    with trips and one number.
    """
    n = places.count()
    trips = cut(trips.select("user_id", "src", "dst", "q"), "trips")
    even = 1.0 / max(n, 1)
    p = trips.select("user_id", F.col("src").alias("loc_id")).distinct().withColumn("p", F.lit(even))
    for i in range(1, rounds + 1):
        flat = p.groupBy("user_id").agg(((damping * (1 - F.sum("p")) + (1 - damping)) * even).alias("t"))
        got = trips.join(p.withColumnRenamed("loc_id", "src"), ["user_id", "src"]).groupBy("user_id", F.col("dst").alias("loc_id")).agg((damping * F.sum(F.col("q") * F.col("p"))).alias("g"))
        p = got.join(flat, "user_id").select("user_id", "loc_id", (F.col("g") + F.col("t")).alias("p"))
        p = cut(p, "by_user") if i % CUT_EVERY == 0 else p.persist()
    p = cut(p, "by_user")
    held = p.groupBy("user_id").agg(F.sum("p").alias("sum"), F.count(F.lit(1)).alias("k"))
    rest = shares.select("user_id").distinct().join(held, "user_id", "left").select("user_id", F.coalesce(F.try_divide(1 - F.col("sum"), n - F.col("k")), F.lit(0.0 if n == 0 else even)).alias("t"))
    over = cut(p.join(rest, "user_id").select("user_id", "loc_id", (F.col("p") - F.col("t")).alias("e")), "over")
    rest, visit = cut(rest, "rest"), cut(shares, "shares")

    def step(w: DataFrame) -> DataFrame:
        linked = visit.join(_sent(w.withColumnRenamed("id", "loc_id"), n), "loc_id").groupBy("user_id").agg((link_prob * F.sum(F.col("a") * F.col("w"))).alias("g"))
        users = linked.crossJoin(F.broadcast(w.agg(((1 - link_prob) / max(n_users, 1) * F.sum("w")).alias("r")))).select("user_id", (F.col("g") + F.col("r")).alias("u"))
        flat = users.join(rest, "user_id").agg(F.sum(F.col("u") * F.col("t")).alias("f"))
        got = over.join(users, "user_id").groupBy(F.col("loc_id").alias("id")).agg(F.sum(F.col("e") * F.col("u")).alias("g"))
        return places.select("id").join(got, "id", "left").crossJoin(F.broadcast(flat)).select("id", (F.coalesce("g", F.lit(0.0)) + F.col("f")).alias("w"))

    out = power_iterate(step, places.select("id").withColumn("w", F.lit(even)), rounds, tol)
    out.scores = out.scores.select("id", F.col("w").alias("score"))
    return out


def _two_layer_in_arrays(m: DataFrame, ut: DataFrame, places: DataFrame, form: str, link_prob: float, damping: float, visit_weight: float, trip_weight: float, denominator: str, far: str, rounds: int, tol: float | None, arrays: int) -> WalkResult | None:
    """Shares, chain and rounds over fetched links; None where they are more than ``arrays``."""
    trips = _fetched(ut.select("user_id", "src", "dst", "n"), arrays)
    visits = _fetched(m.select("user_id", "loc_id", F.col("n").cast("double"), F.col("dur_s").cast("double")), arrays) if trips is not None else None
    spots = _fetched(places.select("id", *(["x", "y"] if trip_weight < 1 else [])), arrays) if visits is not None else None
    if spots is None or (far == "all" and trip_weight < 1 and len(spots[0]) ** 2 > 16 * arrays):
        return None
    ids, first = np.unique(spots[0], return_index=True)
    users = np.unique(visits[0])
    n, n_users = len(ids), len(users)
    u, i, j = np.searchsorted(users, trips[0]), np.searchsorted(ids, trips[1]), np.searchsorted(ids, trips[2])
    vu, vi, count, time = np.searchsorted(users, visits[0]), np.searchsorted(ids, visits[1]), visits[2], np.nan_to_num(visits[3])
    a = count / np.bincount(vi, count, n)[vi]
    if visit_weight < 1:
        by_time = np.bincount(vi, time, n)[vi]
        a = visit_weight * a + (1 - visit_weight) * np.where(by_time > 0, time / np.where(by_time > 0, by_time, 1), a)
    rows, at = np.unique(u * max(n, 1) + i, return_inverse=True)  # (user, source) with trips
    seen, where = np.unique(vu * max(n, 1) + vi, return_index=True)
    place = np.minimum(np.searchsorted(seen, rows), max(len(seen) - 1, 0))
    known = seen[place] == rows if len(seen) else np.zeros(len(rows), bool)
    if denominator == "visits":
        q = trips[3] / np.where(known, count[where[place]], np.inf)[at] if len(rows) else np.zeros(0)
    else:
        q = trips[3] / np.bincount(at, trips[3], len(rows))[at]
        if trip_weight < 1:
            x, y = spots[1][first], spots[2][first]
            h = np.hypot(x[i] - x[j], y[i] - y[j])
            if far == "all":
                whole = np.hypot(x[:, None] - x, y[:, None] - y).sum(1)[i]
                share = np.where(whole > 0, h / np.where(whole > 0, whole, 1), 0.0)
            else:
                whole = np.bincount(at, h, len(rows))[at]
                share = np.where(whole > 0, h / np.where(whole > 0, whole, 1), 1 / np.bincount(at, minlength=len(rows))[at])
            q = trip_weight * q + (1 - trip_weight) * share
    if form == "nested":
        return _nested_in_arrays(ut, (trips[0], trips[1], trips[2], q), (visits[0], visits[1], a), ids, n_users, link_prob, damping, rounds, tol)
    visitor = np.where(known, a[where[place]], 0.0)[at] if len(rows) else np.zeros(0)
    p = damping * (link_prob * visitor + (1 - link_prob) / max(n_users, 1)) * q
    pairs, link = np.unique(i * max(n, 1) + j, return_inverse=True)
    s = np.bincount(link, p, len(pairs))
    src, dst = pairs // max(n, 1), pairs % max(n, 1)
    d = damping - np.bincount(src, s, n)
    visits_form = denominator == "visits"
    w, used, residuals, settled = _chain_in_arrays(ids, src, dst, s, np.maximum(d, 0) if visits_form else d, damping, rounds, tol, visits_form)
    return WalkResult(_table(ut, ids, w), None, used, residuals, settled)


def walk_two_layer(m: DataFrame, ut: DataFrame, places: DataFrame | None = None, form: str = "collapsed", link_prob: float = 0.85, damping: float = 0.85, visit_weight: float = 1.0, trip_weight: float = 1.0, denominator: str = "degree", far: str = "linked", rounds: int = 50, tol: float | None = None, ignore_users: bool = False, independent_places: bool = False, arrays: int = MOST_LOCAL) -> WalkResult:
    """The unified walk over visits (user_id, loc_id, n, dur_s) and trips by user (user_id, src, dst, n).

    ``visit_weight`` < 1 lets stay durations in, ``trip_weight`` < 1 distances (``places`` then has id, x, y). ``form``: one
    chain over places, or a walk for every user. ``denominator='visits'``: rows need not sum to one, so every round is
    normalised. ``ignore_users`` and ``independent_places`` are the reductions to the walks on one layer.
    """
    _check(link_prob=link_prob, damping=damping, visit_weight=visit_weight, trip_weight=trip_weight)
    places = m.select(F.col("loc_id").alias("id")).distinct() if places is None else places
    if ignore_users:
        return walk_location(ut.groupBy("src", "dst").agg(F.sum("n").alias("n")), places.select("id"), damping, rounds=rounds, tol=tol, arrays=arrays)
    if independent_places:
        return walk_user_location(m, link_prob, rounds, tol, arrays=arrays)
    if arrays > 0:
        out = _two_layer_in_arrays(m, ut, places, form, link_prob, damping, visit_weight, trip_weight, denominator, far, rounds, tol, arrays)
        if out is not None:
            return out
    shares = visitor_shares(m, visit_weight)
    trips = trip_shares(ut, places, trip_weight, m, denominator, far)
    n_users = m.select("user_id").distinct().count()
    if form == "nested":
        return _nested(shares, trips, places, n_users, link_prob, damping, rounds, tol)
    chain, leak = collapsed_chain(shares, trips, places, n_users, link_prob, damping)
    if denominator == "visits":
        leak = leak.withColumn("d", F.greatest("d", F.lit(0.0)))
    return _chain_walk(chain, leak, places.select("id"), damping, rounds, tol, normalise=denominator == "visits", arrays=0)


def walk_two_layer_st(m: DataFrame, ut: DataFrame, places: DataFrame, visit_weight: float = 0.3, trip_weight: float = 0.3, **more) -> WalkResult:
    """The unified walk with durations and distances."""
    return walk_two_layer(m, ut, places, visit_weight=visit_weight, trip_weight=trip_weight, **more)


#: Entries of the vectors of several walks that are held on the driver and sent to every task.
MOST_TOGETHER = 4_000_000
#: Places of one piece of the vectors that tasks add up.
PIECE = 4096


def _chain_bases(m: DataFrame, ut: DataFrame, places: DataFrame) -> DataFrame:
    """(src, dst, b0 .. b5): what the collapsed chain of any setting is a blend of.

    Sums over users of visits or time (their share of the source) times trips or distances (where they go): b0 to
    b3; and of trips or distances alone, for the part of a user's weight that is even: b4, b5.
    """
    shares = _share(_share(m, "loc_id", "n", "av"), "loc_id", "dur_s", "at")
    shares = shares.select("user_id", F.col("loc_id").alias("src"), "av", F.coalesce("at", "av").alias("at"))
    p = places.select("id", "x", "y")
    by_user = Window.partitionBy("user_id", "src")
    h = F.hypot(F.col("x1") - F.col("x2"), F.col("y1") - F.col("y2"))
    way = ut.join(p.toDF("src", "x1", "y1"), "src").join(p.toDF("dst", "x2", "y2"), "dst").select("user_id", "src", "dst", "n", h.alias("h"))
    qh = F.coalesce(F.try_divide("h", F.sum("h").over(by_user)), F.lit(1.0) / F.count(F.lit(1)).over(by_user))
    way = way.select("user_id", "src", "dst", (F.col("n") / F.sum("n").over(by_user)).alias("qt"), qh.alias("qh"))
    both = way.join(shares, ["user_id", "src"], "left").fillna(0.0, ["av", "at"])
    parts = [F.col(x) * F.col(y) for x in ("av", "at") for y in ("qt", "qh")] + [F.col("qt"), F.col("qh")]
    return both.groupBy("src", "dst").agg(*(F.sum(x).alias(f"b{i}") for i, x in enumerate(parts)))


def walk_two_layer_many(m: DataFrame, ut: DataFrame, places: DataFrame, settings: dict[str, dict[str, float]], rounds: int = 50) -> DataFrame:
    """(name, id, score): the collapsed unified walk under several settings of its four parameters at once.

    The chain of a setting is a blend of six sums over users, so users' trips are read and summed once, and a
    round moves all vectors together. Vectors of more than ``MOST_TOGETHER`` entries are walked one setting after another.
    """
    spark, places = m.sparkSession, cut(places.select("id", "x", "y"), "places")
    names = list(settings)
    full = {k: {"link_prob": 0.85, "damping": 0.85, "visit_weight": 0.3, "trip_weight": 0.3} | settings[k] for k in names}
    for one in full.values():
        _check(**one)
    if places.count() * len(names) > MOST_TOGETHER:
        out = None
        for k in names:
            one = walk_two_layer(m, ut, places, rounds=rounds, **full[k]).scores.select(F.lit(k).alias("name"), "id", "score")
            out = one if out is None else out.unionByName(one)
        return out
    ids = np.unique(places.select("id").toArrow().column(0).to_numpy())
    n, n_users = len(ids), max(m.select("user_id").distinct().count(), 1)
    base = cut(_chain_bases(m, ut, places), "bases")
    blend, damping = np.zeros((6, len(names))), np.array([full[k]["damping"] for k in names])
    for j, k in enumerate(names):
        d, link, v, t = (full[k][x] for x in ("damping", "link_prob", "visit_weight", "trip_weight"))
        blend[:, j] = [d * link * v * t, d * link * v * (1 - t), d * link * (1 - v) * t, d * link * (1 - v) * (1 - t), d * (1 - link) / n_users * t, d * (1 - link) / n_users * (1 - t)]
    gone = base.groupBy("src").agg(*(F.sum(f"b{i}").alias(f"b{i}") for i in range(6))).toArrow()
    leak = np.tile(damping, (n, 1))
    leak[np.searchsorted(ids, gone.column(0).to_numpy())] -= np.stack([gone.column(i).to_numpy() for i in range(1, 7)], 1) @ blend

    def moved(w: np.ndarray) -> np.ndarray:
        def pieces(batches):
            total: dict[int, np.ndarray] = {}
            for batch in batches:
                if not batch.num_rows:
                    continue
                src, dst = (np.searchsorted(ids, batch.column(i).to_numpy()) for i in (0, 1))
                at = np.argsort(dst, kind="stable")
                got = (np.stack([batch.column(i).to_numpy() for i in range(2, 8)], 1) @ blend * w[src])[at]
                to, first = np.unique(dst[at], return_index=True)
                got = np.add.reduceat(got, first, axis=0)
                for piece in np.unique(to // PIECE):
                    here = to // PIECE == piece
                    if piece not in total:
                        total[piece] = np.zeros((PIECE, len(names)))
                    total[piece][to[here] % PIECE] += got[here]
            for piece, x in total.items():
                yield pa.RecordBatch.from_arrays([pa.array([int(piece)], pa.int32()), pa.array([x.tobytes()], pa.binary())], ["piece", "sums"])

        def added(batches):
            total: dict[int, np.ndarray] = {}
            for batch in batches:
                for piece, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    total[piece] = total.get(piece, 0) + np.frombuffer(raw)
            for piece, x in total.items():
                yield pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([x.tobytes()], pa.binary())], ["piece", "sums"])

        kind = "piece int, sums binary"
        found = base.mapInArrow(pieces, kind).repartition(max(1, -(-n // PIECE)), "piece").mapInArrow(added, kind).toArrow()
        new = np.zeros((-(-n // PIECE) * PIECE, len(names)))
        for piece, raw in zip(found.column(0).to_pylist(), found.column(1).to_pylist(), strict=True):
            new[piece * PIECE : (piece + 1) * PIECE] = np.frombuffer(raw).reshape(PIECE, -1)
        return new[:n] + ((leak * w).sum(0) + (1 - damping)) / max(n, 1)

    w = np.full((n, len(names)), 1 / max(n, 1))
    for _ in range(rounds if n else 0):
        w = moved(w)
    table = pa.table({"name": pa.array(np.repeat(names, n).tolist(), pa.string()), "id": pa.array(np.tile(ids, len(names)), pa.int64()), "score": pa.array(w.T.ravel())})
    return spark.createDataFrame(table)


def chain_row_sums(shares: DataFrame, trips: DataFrame, chain: DataFrame, leak: DataFrame) -> DataFrame:
    """(id, visitors, least_trip, most_trip, least_link, leak): what a Markov chain needs of each place.

    Its visitors' shares sum to one, so do the trip shares of every user who has trips from it (the least and the
    most of those sums), and neither a link nor what goes out evenly is negative.
    """
    a = shares.groupBy(F.col("loc_id").alias("id")).agg(F.sum("a").alias("visitors"))
    q = trips.groupBy("user_id", "src").agg(F.sum("q").alias("q")).groupBy(F.col("src").alias("id")).agg(F.min("q").alias("least_trip"), F.max("q").alias("most_trip"))
    s = chain.groupBy(F.col("src").alias("id")).agg(F.min("s").alias("least_link"))
    return a.join(q, "id", "left").join(s, "id", "left").join(leak.select(F.col("src").alias("id"), F.col("d").alias("leak")), "id", "left")


def rounded(scores: DataFrame, digits: int = 6) -> DataFrame:
    return scores.select("id", F.round("score", digits).alias("score"))


def with_rank(scores: DataFrame, digits: int = 9, k: int | None = None) -> DataFrame:
    """Adds ``rank`` by score (rounded, so that sums in another order do not matter), ties by id.

    With ``k`` only the first k are kept, found without a full sort. Beyond ``MOST_IN_ONE_TASK`` places ranks
    come from ranges of scores that are sorted apart, and the sizes of the ranges before.
    """
    order = [F.desc(F.round("score", digits)), F.col("id")]
    if k is not None:
        scores = scores.orderBy(*order).limit(k)
    elif scores.limit(MOST_IN_ONE_TASK + 1).count() > MOST_IN_ONE_TASK:
        parts = int(scores.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        dealt = cut(scores.repartitionByRange(parts, *order).withColumn("__range", F.spark_partition_id()), "ranges")
        before = dealt.groupBy("__range").agg(F.count(F.lit(1)).alias("__n"))
        before = before.select("__range", F.coalesce(F.sum("__n").over(Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
        inside = F.row_number().over(Window.partitionBy("__range").orderBy(*order))
        return dealt.join(F.broadcast(before), "__range").withColumn("rank", (F.col("__before") + inside).cast("int")).drop("__range", "__before")
    return scores.withColumn("rank", F.row_number().over(Window.orderBy(*order)))

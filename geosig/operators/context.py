"""Rankings for a context: groups of users, periods, hours; and queries near a point."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosig.operators.graph import location_graph, user_location_graph, user_trips
from geosig.operators.walks import rank_by_durations, rank_by_visits, rank_hits, walk_location, walk_two_layer, walk_two_layer_st, walk_user_location


def in_context(hist: DataFrame, users: DataFrame | None = None, period: tuple[str, str] | None = None, hours: tuple[int, int] | None = None) -> DataFrame:
    """Visits of some users (a table with user_id), in [from, to), from one hour of the day up to another (over midnight if the first is later)."""
    if period:
        hist = hist.filter((F.col("entry_ts") >= F.lit(period[0]).cast("timestamp")) & (F.col("entry_ts") < F.lit(period[1]).cast("timestamp")))
    if hours:
        h = F.hour("entry_ts")
        hist = hist.filter((h >= hours[0]) & (h < hours[1]) if hours[0] <= hours[1] else (h >= hours[0]) | (h < hours[1]))
    return hist.join(users.select("user_id").distinct(), "user_id", "left_semi") if users is not None else hist


def rank(hist: DataFrame, method: str, places: DataFrame | None = None, rounds: int = 50, **more) -> DataFrame:
    """(id, score) by any method's name. Where distances count, coordinates come from ``places`` (loc_id, x, y), else from the visits' own (x, y)."""
    m = user_location_graph(hist)
    mine = m.select(F.col("loc_id").alias("id")).distinct()
    if method == "two_layer_st" and places is None:
        if not {"x", "y"} <= set(hist.columns):
            raise ValueError("two_layer_st needs coordinates: places (loc_id, x, y), or x and y in the histories")
        places = hist.groupBy("loc_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    if places is not None:
        mine = mine.join(places.select(F.col("loc_id").alias("id"), "x", "y"), "id")
    return rank_graph(m, user_trips(hist), mine, method, rounds, **more)


def rank_graph(m: DataFrame, ut: DataFrame, places: DataFrame, method: str, rounds: int = 50, **more) -> DataFrame:
    """(id, score) by any method's name, from both layers and places (id[, x, y])."""
    if method == "visits":
        return rank_by_visits(m)
    if method == "durations":
        return rank_by_durations(m)
    if method == "hits":
        return rank_hits(m, rounds, **more).scores
    if method == "user_location":
        return walk_user_location(m, rounds=rounds, **more).scores
    if method == "location":
        return walk_location(location_graph(ut), places.select("id"), rounds=rounds, **more).scores
    return (walk_two_layer_st if method == "two_layer_st" else walk_two_layer)(m, ut, places, rounds=rounds, **more).scores


METHODS = ("visits", "durations", "hits", "user_location", "location", "two_layer", "two_layer_st")


def geo_query(ranking: DataFrame, places: DataFrame, x: float, y: float, radius_m: float, lam: float = 0.7, sigma_m: float = 2000.0, keyword: str | None = None, k: int = 10) -> DataFrame:
    """The k best by significance and nearness together, within a radius, from a ranking computed before.

    The box around the circle is a plain range filter, so it reaches the scan of stored places.
    """
    box = places.filter(F.col("x").between(x - radius_m, x + radius_m) & F.col("y").between(y - radius_m, y + radius_m))
    if keyword:
        box = box.filter(F.lower("sem").contains(keyword.lower()))
    best = ranking.agg(F.max("score").alias("most"))
    d = F.hypot(F.col("x") - x, F.col("y") - y)
    out = ranking.join(box.select(F.col("loc_id").alias("id"), "x", "y", "sem"), "id").withColumn("dist", d).filter(F.col("dist") <= radius_m).crossJoin(F.broadcast(best))
    return out.withColumn("score", lam * F.try_divide("score", "most") + (1 - lam) * F.exp(-F.col("dist") / sigma_m)).select("id", "sem", "dist", "score").orderBy(F.desc(F.round("score", 9)), "id").limit(k)

"""Location histories and the two layers of the graph as edge tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def location_histories(visits: DataFrame, trip_gap_s: float | None = None, by_day: bool = False, collapse: bool = False) -> DataFrame:
    """(user_id, trip_id, seq, loc_id, entry_ts, dur_s[, x, y]) from visits (user_id, loc_id, entry_ts, dur_s[, gid, x, y]); trips end at long gaps or at midnight.

    Visits of one moment are ordered by ``gid``, or by place and length where there is none. ``collapse`` keeps the first of visits in a row to one place.
    """
    tie = ["gid"] if "gid" in visits.columns else ["loc_id", "dur_s"]
    order = Window.partitionBy("user_id").orderBy("entry_ts", *tie)
    v = visits
    new = F.lit(False)
    if trip_gap_s is not None:
        gap = (F.unix_micros("entry_ts") - F.unix_micros(F.lag("entry_ts").over(order))) / 1e6 - F.lag("dur_s").over(order)
        new = F.coalesce(gap > trip_gap_s, F.lit(False))
    if by_day:
        new = new | F.coalesce(F.to_date("entry_ts") != F.to_date(F.lag("entry_ts").over(order)), F.lit(False))
    v = v.withColumn("_new", new.cast("long")).withColumn("trip_id", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    inside = Window.partitionBy("user_id", "trip_id").orderBy("entry_ts", *tie)
    if collapse:
        v = v.withColumn("_was", F.lag("loc_id").over(inside)).filter("_was is null or _was <> loc_id")
    return v.withColumn("seq", F.row_number().over(inside).cast("long")).select("user_id", "trip_id", "seq", "loc_id", "entry_ts", "dur_s", *[c for c in ("x", "y") if c in visits.columns])


def user_location_graph(hist: DataFrame) -> DataFrame:
    """(user_id, loc_id, n, dur_s): visits and time of each user at each place."""
    return hist.groupBy("user_id", "loc_id").agg(F.count(F.lit(1)).alias("n"), F.sum("dur_s").alias("dur_s"))


def user_trips(hist: DataFrame, self_loops: str = "drop") -> DataFrame:
    """(user_id, src, dst, n): trips between places next to each other in a history, in both directions; never across trip_id."""
    w = Window.partitionBy("user_id", "trip_id").orderBy("seq")
    step = hist.select("user_id", F.col("loc_id").alias("src"), F.lead("loc_id").over(w).alias("dst")).filter("dst is not null")
    if self_loops == "drop":
        step = step.filter("src <> dst")
    # sum before mirroring: one shuffle of distinct undirected edges
    g = step.groupBy("user_id", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    sides = F.when(F.col("a") == F.col("b"), F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")))).otherwise(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst"))))
    return g.select("user_id", F.explode(sides).alias("e"), "n").select("user_id", "e.src", "e.dst", "n")


def both_layers(hist: DataFrame) -> DataFrame:
    """(user_id, src, dst), dealt and sorted by user: a row a visit to ``src``, with the next place of the trip as ``dst``, or ``src`` where there is none. One shuffle."""
    w = Window.partitionBy("user_id", "trip_id").orderBy("seq")
    parts = int(hist.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    v = hist.select("user_id", "trip_id", "seq", "loc_id").filter("user_id is not null").repartition(parts, "user_id")
    v = v.select("user_id", F.col("loc_id").alias("src"), F.coalesce(F.lead("loc_id").over(w), "loc_id").alias("dst"))
    return v.filter("src is not null").sortWithinPartitions("user_id")


def location_graph(trips_by_user: DataFrame) -> DataFrame:
    return trips_by_user.groupBy("src", "dst").agg(F.sum("n").alias("n"))


def cap_visits(m: DataFrame, cap: int) -> DataFrame:
    return m.withColumn("n", F.least(F.col("n"), F.lit(cap).cast("long")))


def visited_by_at_least(m: DataFrame, users: int) -> DataFrame:
    return m.join(m.groupBy("loc_id").agg(F.count(F.lit(1)).alias("u")).filter(F.col("u") >= users), "loc_id", "left_semi")


def as_matrix(edges: DataFrame, row: str, col: str, value: str, names: list) -> DataFrame:
    """Dense view for small cases."""
    return edges.groupBy(row).pivot(col, names).agg(F.sum(value)).fillna(0)


def history_arrays(hist: DataFrame) -> DataFrame:
    """(user_id, trip_id, places): sequences as arrays, for small exports."""
    return hist.groupBy("user_id", "trip_id").agg(F.array_sort(F.collect_list(F.struct("seq", "loc_id"))).alias("s")).select("user_id", "trip_id", F.transform("s", lambda x: x["loc_id"]).alias("places"))

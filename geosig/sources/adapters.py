"""The given tables seen as the method's inputs. All arithmetic is on integers, so SQL elsewhere gives the same bits."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from geosig.sources.tables import table

X0, Y0 = 550_000, 6_320_000


def tracks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as position records: 100 sites of five points of interest, a few metres of noise."""
    k = F.get_json_object("props", "$.k").cast("int")
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "value", k.alias("k"), F.expr("(event_id * 31 + user_id * 17) % 5").alias("poi"))
    x = X0 + (F.col("k") % 10) * 1000 + F.expr("CASE poi WHEN 1 THEN 20 WHEN 3 THEN 60 WHEN 4 THEN 300 ELSE 0 END") + F.expr("(event_id * 7919) % 17") - 8
    y = Y0 + F.expr("k div 10") * 1000 + F.expr("CASE WHEN poi IN (2, 3) THEN 300 ELSE 0 END") + F.expr("(event_id * 104729) % 19") - 9
    return e.select(F.col("event_id").alias("gid"), "user_id", F.col("ts").cast("timestamp").alias("ts"), x.cast("double").alias("x"), y.cast("double").alias("y"), F.col("value").alias("speed"))


def planted_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(gid, truth): the place each record was made at; points of interest 0/1 and 2/3 of a site are one where their meanings agree."""
    k = F.get_json_object("props", "$.k").cast("int")
    e = table(spark, sf_dir, "events").select(F.col("event_id").alias("gid"), k.alias("k"), F.expr("(event_id * 31 + user_id * 17) % 5").alias("poi"))
    g = gazetteer(spark, sf_dir).select(F.expr("addr_id % 100").alias("k"), F.expr("addr_id div 100").alias("poi"), "sem")
    pair = g.filter("poi in (0, 2)").select("k", F.col("poi").alias("low"), F.col("sem").alias("s1")).join(g.filter("poi in (1, 3)").select("k", (F.col("poi") - 1).alias("low"), F.col("sem").alias("s2")), ["k", "low"])
    fused = pair.filter("s1 = s2").select("k", (F.col("low") + 1).alias("poi"), F.lit(1).alias("fused"))
    return e.join(F.broadcast(fused), ["k", "poi"], "left").select("gid", (F.col("k") * 5 + F.col("poi") - F.coalesce("fused", F.lit(0))).cast("long").alias("truth"))


def gazetteer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """part as an address table with coordinates and meanings."""
    p = table(spark, sf_dir, "part").filter("p_partkey < 500").select("p_partkey", "p_name", "p_type", F.expr("p_partkey % 100").alias("k"), F.expr("p_partkey div 100").alias("poi"))
    x = X0 + (F.col("k") % 10) * 1000 + F.expr("CASE poi WHEN 1 THEN 20 WHEN 3 THEN 60 WHEN 4 THEN 300 ELSE 0 END")
    y = Y0 + F.expr("k div 10") * 1000 + F.expr("CASE WHEN poi IN (2, 3) THEN 300 ELSE 0 END")
    return p.select(F.col("p_partkey").alias("addr_id"), x.cast("double").alias("x"), y.cast("double").alias("y"), F.concat("p_name", F.lit("#"), "p_partkey").alias("address"), F.col("p_type").alias("sem"))


def order_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """orders and lineitem as visit sequences: customers visit suppliers, an order is a trip."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    v = li.join(o, li.l_orderkey == o.o_orderkey)
    order = Window.partitionBy("l_orderkey").orderBy("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    return v.select(
        F.col("o_custkey").alias("user_id"), F.col("l_suppkey").alias("loc_id"), F.col("l_orderkey").alias("trip_id"), F.row_number().over(order).cast("long").alias("seq"),
        F.col("l_shipdate").cast("timestamp").alias("entry_ts"), (F.col("l_quantity") * 3600).alias("dur_s"),
    )


def order_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """supplier as places; the nation is the meaning."""
    s, n = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).select(
        F.col("s_suppkey").alias("loc_id"), (500000 + F.expr("(s_suppkey * 7919) % 40009")).cast("double").alias("x"), (6300000 + F.expr("(s_suppkey * 104729) % 40013")).cast("double").alias("y"), F.col("n_name").alias("sem"), "n_regionkey"
    )


def user_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


#: Four users over seven places, as (user, trip, place sequence); the second has one more trip of user 4.
EXAMPLE = ((1, 1, (2, 1, 4)), (1, 2, (2, 4)), (2, 3, (5, 2)), (2, 4, (5, 1)), (2, 5, (2, 1)), (3, 6, (3, 5)), (4, 7, (7, 6)), (4, 8, (3, 6)), (4, 9, (2, 7, 6)))


def example_visits(spark: SparkSession, perturbed: bool = False) -> DataFrame:
    trips = EXAMPLE + (((4, 10, (7, 6)),) if perturbed else ())
    rows = [(u, p, t, i, 3600.0) for u, t, seq in trips for i, p in enumerate(seq, 1)]
    return spark.createDataFrame(rows, "user_id long, loc_id long, trip_id long, seq long, dur_s double")

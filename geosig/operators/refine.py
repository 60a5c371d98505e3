"""Semantic refinement of clusters: sample and geocode, split by meaning, merge by visit pattern and meaning."""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from geosig.operators.cells import near_join, nearest
from geosig.operators.components import connected_components
from geosig.session import cut


def reverse_geocode(points: DataFrame, gazetteer: DataFrame, max_dist_m: float) -> DataFrame:
    """(gid, addr_id, dist): nearest address within the distance, null without one."""
    return nearest(points, gazetteer, max_dist_m, "gid", "addr_id")


def lookup_semantics(addressed: DataFrame, directory: DataFrame, unknown: str = "unknown") -> DataFrame:
    """Adds ``sem`` (all rows of the directory for the address); ``unknown`` where there is no address or no entry."""
    return addressed.join(directory.select("addr_id", "sem"), "addr_id", "left").withColumn("sem", F.coalesce("sem", F.lit(unknown)))


def sample_cluster_points(assign: DataFrame, q: int, how: str = "hash", seed: int = 1) -> DataFrame:
    """At most ``q`` points of each cluster: the first by a fixed integer hash of gid, or by a seeded one.

    Each hash range of a cluster is thinned to q before ranges meet, so no hot cluster is sorted whole.
    """
    key = F.expr("(gid * 7919) % 10007") if how == "hash" else F.xxhash64(F.col("gid"), F.lit(seed))
    order = ["h", "gid"]
    thin = Window.partitionBy("cluster", "part").orderBy(*order)
    final = Window.partitionBy("cluster").orderBy(*order)
    rows = assign.withColumn("h", key).withColumn("part", F.pmod(F.xxhash64("gid"), F.lit(32)))
    rows = rows.withColumn("r", F.row_number().over(thin)).filter(F.col("r") <= q)
    return rows.withColumn("r", F.row_number().over(final)).filter(F.col("r") <= q).drop("h", "part", "r")


def split_clusters(assign: DataFrame, samples: DataFrame, unknown: str | None = "unknown") -> DataFrame:
    """(gid, x, y, cluster): where a cluster's samples differ in meaning, points follow their nearest sample's meaning.

    ``samples``: gid, cluster, x, y, sem. Samples of unknown meaning are ignored where others are known (with
    ``unknown=None`` they form a group of their own). A new cluster is named by its least gid.
    """
    s = samples.select("cluster", F.col("gid").alias("sid"), F.col("x").alias("sx"), F.col("y").alias("sy"), "sem")
    if unknown is not None:
        s = s.filter(F.col("sem") != unknown)
    mixed = s.groupBy("cluster").agg(F.min("sem").alias("a"), F.max("sem").alias("b")).filter("a <> b").select("cluster")
    near = assign.join(mixed, "cluster").join(s, "cluster").groupBy("gid", "x", "y", "cluster").agg(F.min(F.struct(F.hypot(F.col("x") - F.col("sx"), F.col("y") - F.col("sy")).alias("d"), "sid", "sem")).alias("m"))
    named = near.groupBy("cluster", "m.sem").agg(F.min("gid").alias("new"))
    parted = near.select("gid", "x", "y", "cluster", "m.sem").join(named, ["cluster", "sem"]).select("gid", "x", "y", F.col("new").alias("cluster"))
    return assign.select("gid", "x", "y", "cluster").join(mixed, "cluster", "left_anti").select("gid", "x", "y", "cluster").unionByName(parted)


def cluster_features(assign: DataFrame, stays: DataFrame, sems: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Visitor counts (cluster, user_id, n), meaning counts (cluster, sem, n), and (cluster, x, y, mean_dur, mean_tod, cos_tod, sin_tod)."""
    s = assign.select("gid", "cluster").join(stays.select("gid", "user_id", "entry_ts", "dur_s", "x", "y"), "gid")
    tod = F.hour("entry_ts") * 3600 + F.minute("entry_ts") * 60 + F.second("entry_ts")
    angle = tod / 86400.0 * (2 * math.pi)
    users = s.groupBy("cluster", "user_id").agg(F.count(F.lit(1)).alias("n"))
    shape = s.groupBy("cluster").agg(F.avg("x").alias("x"), F.avg("y").alias("y"), F.avg("dur_s").alias("mean_dur"), F.avg(tod).alias("mean_tod"), F.avg(F.cos(angle)).alias("cos_tod"), F.avg(F.sin(angle)).alias("sin_tod"))
    words = sems.groupBy("cluster", "sem").agg(F.count(F.lit(1)).alias("n"))
    return users, words, shape


def _cosine(vectors: DataFrame, pairs: DataFrame, key: str, name: str) -> DataFrame:
    norms = vectors.groupBy("cluster").agg(F.sqrt(F.sum(F.col("n") * F.col("n"))).alias("norm"))
    a, b = vectors.toDF("c1", key, "n1"), vectors.toDF("c2", key, "n2")
    dot = pairs.select("c1", "c2").join(a, "c1").join(b, ["c2", key]).groupBy("c1", "c2").agg(F.sum(F.col("n1") * F.col("n2")).alias("dot"))
    out = dot.join(norms.toDF("c1", "m1"), "c1").join(norms.toDF("c2", "m2"), "c2")
    return out.select("c1", "c2", F.try_divide("dot", F.col("m1") * F.col("m2")).alias(name))


def _ratio(a: Column, b: Column) -> Column:
    return F.when((a == 0) & (b == 0), F.lit(1.0)).otherwise(F.try_divide(F.least(a, b), F.greatest(a, b)))


def cluster_similarity(features: tuple[DataFrame, DataFrame, DataFrame], pairs: DataFrame, weights: tuple = (1, 1, 1, 1), circular: bool = False) -> DataFrame:
    """(c1, c2, cos_u, cos_s, r_dur, r_tod, sim) of candidate pairs; ``circular`` compares entry times on the clock's circle."""
    users, sems, shape = features
    cols = ["mean_dur", "mean_tod", "cos_tod", "sin_tod"]
    p = pairs.select("c1", "c2").join(shape.select(F.col("cluster").alias("c1"), *(F.col(c).alias(f"{c}_1") for c in cols)), "c1").join(shape.select(F.col("cluster").alias("c2"), *(F.col(c).alias(f"{c}_2") for c in cols)), "c2")
    if circular:
        turn = F.abs(F.atan2("sin_tod_1", "cos_tod_1") - F.atan2("sin_tod_2", "cos_tod_2"))
        tod = 1 - F.least(turn, 2 * math.pi - turn) / math.pi
    else:
        tod = _ratio(F.col("mean_tod_1"), F.col("mean_tod_2"))
    p = p.select("c1", "c2", _ratio(F.col("mean_dur_1"), F.col("mean_dur_2")).alias("r_dur"), tod.alias("r_tod"))
    p = p.join(_cosine(users, pairs, "user_id", "cos_u"), ["c1", "c2"], "left").join(_cosine(sems, pairs, "sem", "cos_s"), ["c1", "c2"], "left")
    p = p.fillna(0.0, ["cos_u", "cos_s"])
    return p.withColumn("sim", weights[0] * F.col("cos_u") + weights[1] * F.col("cos_s") + weights[2] * F.col("r_dur") + weights[3] * F.col("r_tod")).select("c1", "c2", "cos_u", "cos_s", "r_dur", "r_tod", "sim")


def near_pairs(centroids: DataFrame, radius_m: float) -> DataFrame:
    """(c1, c2, dist) of clusters whose centroids lie within the radius, c1 < c2."""
    return near_join(centroids, centroids, radius_m, "cluster", "cluster", symmetric=True).toDF("c1", "c2", "dist")


def merge_clusters(assign: DataFrame, sims: DataFrame, th: float, policy: str = "components") -> DataFrame:
    """Clusters joined by pairs of similarity ``th`` or more become one, named by the least; ``mutual_best`` joins only pairs that prefer each other."""
    good = sims.filter(F.col("sim") >= th)
    if policy == "mutual_best":
        both = good.select("c1", "c2", "sim").union(good.select("c2", "c1", "sim"))
        best = both.groupBy("c1").agg(F.max(F.struct("sim", -F.col("c2"))).alias("m")).select("c1", (-F.col("m.col2")).alias("c2"))
        good = best.join(best.toDF("c2", "c1"), ["c1", "c2"]).filter("c1 < c2")
    names = connected_components(good.select(F.col("c1").alias("a"), F.col("c2").alias("b"))).toDF("cluster", "to")
    return assign.join(names, "cluster", "left").withColumn("cluster", F.coalesce("to", "cluster")).drop("to")


def refine_locations(assign: DataFrame, stays: DataFrame, gazetteer: DataFrame, q: int = 5, th: float = 3.0, merge_radius_m: float = 80.0, max_dist_m: float = 30.0, max_rounds: int | None = None, do_split: bool = True, do_merge: bool = True) -> DataFrame:
    """(gid, x, y, cluster) after split, and merge until nothing merges, which ends as clusters only shrink in number (or ``max_rounds``, if given). Only sampled points are geocoded."""
    current = cut(assign.select("gid", "x", "y", "cluster"), "assign")

    def meanings() -> DataFrame:
        samples = sample_cluster_points(current, q)
        known = lookup_semantics(reverse_geocode(samples, gazetteer, max_dist_m), gazetteer).select("gid", "sem")
        return samples.join(known, "gid")

    if do_split:
        current = cut(split_clusters(current, cut(meanings(), "meanings")), "assign")
    for _ in itertools.count() if max_rounds is None else range(max_rounds):
        if not do_merge:
            break
        features = tuple(cut(f, "features") for f in cluster_features(current, stays, meanings().filter("sem <> 'unknown'")))
        sims = cut(cluster_similarity(features, near_pairs(features[2].select("cluster", "x", "y"), merge_radius_m)), "similar")
        if sims.filter(F.col("sim") >= th).isEmpty():
            break
        current = cut(merge_clusters(current, sims, th), "assign")
    return current


def build_locations(assign: DataFrame, sems: DataFrame) -> DataFrame:
    """(loc_id, x, y, sem, n_stays): centroid, most frequent meaning (ties to the first in order), stays."""
    votes = sems.groupBy("cluster", "sem").agg(F.count(F.lit(1)).alias("n")).groupBy("cluster").agg(F.min(F.struct((-F.col("n")).alias("n"), "sem")).alias("m")).select("cluster", F.col("m.sem").alias("sem"))
    shape = assign.groupBy("cluster").agg(F.avg("x").alias("x"), F.avg("y").alias("y"), F.count(F.lit(1)).alias("n_stays"))
    return shape.join(votes, "cluster", "left").select(F.col("cluster").alias("loc_id"), "x", "y", F.coalesce("sem", F.lit("unknown")).alias("sem"), "n_stays")


def geocode_calls(assign: DataFrame, q: int) -> DataFrame:
    """External look-ups a refinement round needs: at most q a cluster."""
    return assign.groupBy("cluster").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.least(F.col("n"), F.lit(q))), F.lit(0)).alias("calls"))

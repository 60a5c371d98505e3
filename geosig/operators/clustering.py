"""Base clusterings of stay points: density and K-means, with their variants."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.operators.cells import cell, near_join
from geosig.operators.components import connected_components
from geosig.session import cut


def _spots(points: DataFrame) -> DataFrame:
    """(gid, x, y, n): one row for all points of equal coordinates, named by the least of them."""
    return points.groupBy("x", "y").agg(F.min("gid").alias("gid"), F.count(F.lit(1)).alias("n")).select("gid", "x", "y", "n")


def _components_of_spots(spots: DataFrame, eps: float) -> DataFrame:
    """(gid, cluster): components of the eps-graph of spots (gid, x, y); a spot that reaches no other is its own.

    Spots of one cell of side eps/sqrt(2) hang on the least of them without any pair, and pairs of spots
    of different cells become edges between those before they are shuffled.
    """
    side = eps / 2**0.5
    keyed = spots.select("gid", "x", "y", cell("x", side).alias("ix"), cell("y", side).alias("iy"))
    heads = keyed.groupBy("ix", "iy").agg(F.min("gid").alias("head"))
    keyed = cut(keyed.join(heads, ["ix", "iy"]).select("gid", "x", "y", "head"), "cells")
    own = keyed.select(F.col("head").alias("a"), F.col("gid").alias("b"))
    cross = near_join(keyed, keyed, eps, "gid", "gid", symmetric=True, carry="head").filter("head_a <> head_b")
    cross = cross.select(F.least("head_a", "head_b").alias("a"), F.greatest("head_a", "head_b").alias("b")).distinct()
    return connected_components(own.union(cross)).select(F.col("id").alias("gid"), F.col("component").alias("cluster"))


def cluster_density(points: DataFrame, eps: float = 17.0, min_pts: int = 2, noise: str = "drop") -> DataFrame:
    """(gid, cluster): the flat cut at ``eps`` of the density ordering; a cluster is named by its least core gid.

    Points of equal coordinates have the same neighbours, so they are one spot that counts as often as it has
    points: a hot spot costs its distinct coordinates only. Border points go to the nearest core (ties to the lower id).
    """
    spots = cut(_spots(points), "spots")
    around = near_join(spots, spots, eps, "gid", "gid", carry="n").groupBy("a").agg(F.sum("n_b").alias("near"))
    marked = cut(spots.join(around.withColumnRenamed("a", "gid"), "gid").select("gid", "x", "y", (F.col("near") >= min_pts).alias("core")), "cores")
    cores, others = marked.filter("core").select("gid", "x", "y"), marked.filter("not core").select("gid", "x", "y")
    named = cut(_components_of_spots(cores, eps), "named")
    found = named
    if min_pts > 2:
        nearest_core = near_join(others, cores, eps, "gid", "gid").groupBy("a").agg(F.min(F.struct("dist", "b")).alias("m"))
        found = found.union(nearest_core.select("a", "m.b").join(named.toDF("b", "cluster"), "b").select("a", "cluster"))
    of_spot = spots.select("gid", "x", "y").join(found, "gid").select("x", "y", "cluster")
    clusters = points.select("gid", "x", "y").join(of_spot, ["x", "y"]).select("gid", "cluster")
    if noise == "singleton":
        clusters = points.select("gid").join(clusters, "gid", "left").select("gid", F.coalesce("cluster", "gid").alias("cluster"))
    return clusters


def near_links(points: DataFrame, eps: float = 17.0) -> DataFrame:
    """(a, b, dist), a < b: every pair of spots within ``eps``, and every further point of a spot at distance 0 from the least one.

    A spot is all points of equal coordinates and goes by the least of them. Any two points within ``eps`` are
    of one spot, or their spots are a pair; no pair is lost, and copies are not expanded.
    """
    spots = cut(_spots(points).drop("n"), "spots")
    pairs = near_join(spots, spots, eps, "gid", "gid", symmetric=True)
    copies = points.select("gid", "x", "y").join(spots.withColumnRenamed("gid", "a"), ["x", "y"]).filter("gid <> a")
    return pairs.union(copies.select("a", F.col("gid").alias("b"), F.lit(0.0).alias("dist")))


def density_ordering(points: DataFrame, eps: float = 17.0, min_pts: int = 2, max_component: int = 200_000) -> DataFrame:
    """(gid, comp, pos, reach, core): the ordering within each eps-component; components cannot reach each other, so each is exact alone.

    Points of equal coordinates, min_pts of them at least, have core distance 0: once the least of them is
    placed, the others are at reach 0 and follow at once. They are ordered as one point and placed in a row after
    it. A component above ``max_component`` points so counted raises: only the flat cut scales there. Points are
    made and written once, as gid, x and y.
    """
    points = cut(points.select("gid", "x", "y"), "points")
    spots = cut(_spots(points), "spots")
    comp = _components_of_spots(spots, eps)
    spots = cut(spots.join(comp, "gid").select("gid", "x", "y", "n", F.col("cluster").alias("comp")), "spots")
    several = spots.filter((F.col("n") < min_pts) & (F.col("n") > 1)).select("x", "y", "comp")
    rows = spots.filter((F.col("n") >= min_pts) | (F.col("n") == 1)).select("gid", "x", "y", "n", "comp")
    rows = cut(rows.union(points.join(several, ["x", "y"]).select("gid", "x", "y", F.lit(1).cast("long"), "comp")), "ordered")
    if rows.groupBy("comp").count().filter(F.col("count") > max_component).limit(1).count():
        raise ValueError(f"a component has over {max_component} points; use cluster_density")

    def order(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("gid")
        xy, ids, many = pdf[["x", "y"]].to_numpy(), pdf["gid"].to_numpy(), pdf["n"].to_numpy()
        n = len(ids)
        core, reach, done, out = np.full(n, np.inf), np.full(n, np.inf), np.zeros(n, bool), []
        far = lambda i: np.hypot(xy[:, 0] - xy[i, 0], xy[:, 1] - xy[i, 1])
        for i in range(n):
            d = far(i)
            by = np.argsort(d, kind="stable")
            at = int(np.searchsorted(np.cumsum(many[by]), min_pts))
            if at < n and d[by[at]] <= eps:
                core[i] = d[by[at]]
        for s in range(n):
            queue = [] if done[s] else [(np.inf, s)]
            while queue:
                r, i = heapq.heappop(queue)
                if done[i]:
                    continue
                done[i] = True
                out.append((i, r))
                if np.isfinite(core[i]):
                    d = far(i)
                    for j in np.flatnonzero((d <= eps) & ~done):
                        new = max(core[i], d[j])
                        if new < reach[j]:
                            reach[j] = new
                            heapq.heappush(queue, (new, j))
        i = [i for i, _ in out]
        ends = np.cumsum(many[i])
        return pd.DataFrame({"gid": ids[i], "comp": pdf["comp"].iloc[0], "pos": ends - many[i], "n": many[i], "reach": [r if np.isfinite(r) else None for _, r in out], "core": [c if np.isfinite(c) else None for c in core[i]]})

    placed = cut(rows.groupBy("comp").applyInPandas(order, "gid long, comp long, pos long, n long, reach double, core double"), "placed")
    whole = placed.join(spots.select("gid", "x", "y"), "gid").filter("n > 1").select("x", "y", "comp", "pos", "reach", "core")
    turn = F.row_number().over(Window.partitionBy("x", "y").orderBy("gid")).cast("long") - 1
    # turns before the join: the shuffle carries gid, x and y only
    copies = points.withColumn("turn", turn).join(whole, ["x", "y"])
    copies = copies.select("gid", "comp", (F.col("pos") + F.col("turn")).alias("pos"), F.when(F.col("turn") == 0, F.col("reach")).otherwise(F.col("core")).alias("reach"), "core")
    return placed.filter("n = 1").select("gid", "comp", "pos", "reach", "core").union(copies)


def cluster_kmeans(points: DataFrame, k: int, init: str = "random", seed: int = 1, max_iter: int = 20) -> DataFrame:
    """(gid, cluster) by the library's K-means on (x, y); init ``random`` or ``k-means||``. Empty clusters vanish."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    data = VectorAssembler(inputCols=["x", "y"], outputCol="features").transform(points.select("gid", "x", "y"))
    model = KMeans(k=k, initMode=init, seed=seed, maxIter=max_iter).fit(data)
    return model.transform(data).select("gid", F.col("prediction").cast("long").alias("cluster"))


MOST_CENTRES_SENT = 200_000


def assign_nearest(points: DataFrame, centres: DataFrame, width: float) -> DataFrame:
    """(gid, x, y, cluster): the nearest centre of each point, ties to the lower id, over rings of cells.

    A centre found within ``width`` is certainly nearest, as nine cells of that width hold all within it. What
    is left looks again at four times the width, so few points ever look far.
    """
    left, out = points.select("gid", "x", "y"), None
    while True:
        near = near_join(left, centres, width, "gid", "cluster").groupBy("a").agg(F.min(F.struct("dist", "b")).alias("m")).select(F.col("a").alias("gid"), F.col("m.b").alias("cluster"))
        found = left.join(near, "gid")
        out = found if out is None else out.union(found)
        left = cut(left.join(near, "gid", "left_anti"), "unassigned")
        if left.isEmpty() or centres.isEmpty():
            return out
        width *= 4


def kmeans_given(points: DataFrame, centres: DataFrame, rounds: int = 5, width: float = 500.0) -> tuple[DataFrame, DataFrame]:
    """Lloyd's rounds from given centres (cluster, x, y): the last assignment and the centres it gives."""
    assigned = None
    for _ in range(rounds):
        assigned = cut(assign_nearest(points, centres, width), "assigned")
        centres = cut(assigned.groupBy("cluster").agg(F.avg("x").alias("x"), F.avg("y").alias("y")), "centres")
    return assigned.select("gid", "cluster"), centres

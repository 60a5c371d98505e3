"""Distance joins as equi-joins on grid cells."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cell(c: str | Column, size: float) -> Column:
    return F.floor((F.col(c) if isinstance(c, str) else c) / size).cast("long")


def around(size: float) -> Column:
    """The nine cells at and beside a point's cell, as an array of (cx, cy)."""
    return F.expr(f"flatten(transform(sequence(-1L, 1L), i -> transform(sequence(-1L, 1L), j -> named_struct('cx', floor(x / {size}D) + i, 'cy', floor(y / {size}D) + j))))")


def near_join(left: DataFrame, right: DataFrame, radius: float, lkey: str, rkey: str, symmetric: bool = False, carry: str | None = None) -> DataFrame:
    """(a, b, dist) for points of ``left`` and ``right`` (key, x, y) within ``radius``; with ``symmetric`` each pair once, a < b.

    The smaller side should come right: its points are sent to nine cells. A column to ``carry`` comes along from both sides, as ``_a`` and ``_b``.
    """
    l = left.select(F.col(lkey).alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"), cell("x", radius).alias("cx"), cell("y", radius).alias("cy"), *([F.col(carry).alias(f"{carry}_a")] if carry else []))
    r = right.select(F.col(rkey).alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"), F.explode(around(radius)).alias("c"), *([F.col(carry).alias(f"{carry}_b")] if carry else [])).select("b", "bx", "by", "c.cx", "c.cy", *([f"{carry}_b"] if carry else []))
    both = l.join(r, ["cx", "cy"])
    if symmetric:
        both = both.filter("a < b")
    return both.withColumn("dist", F.hypot(F.col("ax") - F.col("bx"), F.col("ay") - F.col("by"))).filter(F.col("dist") <= radius).select("a", "b", "dist", *([f"{carry}_a", f"{carry}_b"] if carry else []))


def nearest(points: DataFrame, targets: DataFrame, radius: float, pkey: str, tkey: str) -> DataFrame:
    """(key, target, dist): the nearest target within ``radius`` of each point, ties to the lower id; null without one."""
    best = near_join(points, targets, radius, pkey, tkey).groupBy("a").agg(F.min(F.struct("dist", "b")).alias("m"))
    return points.select(F.col(pkey).alias("a")).join(best, "a", "left").select(F.col("a").alias(pkey), F.col("m.b").alias(tkey), F.col("m.dist").alias("dist"))


def grid_counts(points: DataFrame, size: float) -> DataFrame:
    return points.groupBy(cell("x", size).alias("cx"), cell("y", size).alias("cy")).agg(F.count(F.lit(1)).alias("n"))

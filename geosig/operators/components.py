"""Connected components of an edge table.

Edges that are few, by a count made first, meet in one task, which joins their
sets in arrays. More edges are contracted in rounds: each round hooks every vertex
to the smallest label next to it, shortens the resulting pointer chains, and
contracts the edges; labels travel only through shuffles, never through the
driver. A round's state is a written table, so a lost executor costs the running
round and nothing before it.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosig.session import cut, release

#: Edges that one task takes: 16 bytes each, and three times that while it works.
MOST_IN_ONE_TASK = 2_000_000


def least_labels(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids of some edges, ascending, and the least id that each can reach."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(ids))
    while len(x):
        low, high = np.minimum(x, y), np.maximum(x, y)
        np.minimum.at(label, high, low)
        while (label[label] != label).any():
            label = label[label]
        x, y = label[x], label[y]
        apart = x != y
        x, y = x[apart], y[apart]
    return ids, ids[label]


def _in_one_task(pairs: DataFrame) -> DataFrame:
    kind = dict(pairs.dtypes)["a"]

    def join(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(batch.column(0).to_numpy(), batch.column(1).to_numpy()) for batch in batches if batch.num_rows]
        if held:
            ids, labels = least_labels(*(np.concatenate(c) for c in zip(*held, strict=True)))
            for i in range(0, len(ids), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(ids[i : i + 100_000]), pa.array(labels[i : i + 100_000])], ["id", "component"])

    return pairs.coalesce(1).mapInArrow(join, f"id {kind}, component {kind}")


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60, most_in_one_task: int = MOST_IN_ONE_TASK) -> DataFrame:
    """(id, component) for every endpoint of ``edges``; component = smallest id reachable.

    Null endpoints and self loops are ignored for linking; an id seen only in a
    self loop is its own component. An empty edge table gives an empty result.
    Ids other than integers always go through rounds.
    """
    pairs = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).filter("a is not null and b is not null")
    pairs = cut(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    if dict(pairs.dtypes)["a"] in ("int", "bigint") and pairs.count() <= most_in_one_task:
        return _in_one_task(pairs)
    labels = pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct().withColumn("component", F.col("id"))
    live = pairs.filter("a <> b")
    old: list[DataFrame] = []
    for _ in range(max_rounds):
        if live.isEmpty():
            return labels
        # the parent of a label: the least label beside it, when that is smaller than itself
        parent = cut(live.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("up")), "parents")
        while True:
            jump = parent.join(parent.select(F.col("node").alias("up"), F.col("up").alias("upper")), "up", "left")
            if jump.filter("upper is not null").isEmpty():
                break
            shorter = cut(jump.select("node", F.coalesce("upper", "up").alias("up")), "parents")
            release(parent)
            parent = shorter
        labels = cut(
            labels.join(parent.withColumnRenamed("node", "component"), "component", "left").select("id", F.coalesce("up", "component").alias("component")),
            "labels",
        )
        up_a, up_b = parent.toDF("a", "up_a"), parent.toDF("b", "up_b")
        live = live.join(up_a, "a", "left").join(up_b, "b", "left").select(F.coalesce("up_a", "a").alias("x"), F.coalesce("up_b", "b").alias("y"))
        live = cut(live.filter("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "edges")
        release(parent, *old)
        old = [labels, live]
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")

"""One object over the methods, for interactive use, and their views under SQL names."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from geosig.functions.geo import register
from geosig.operators import clustering, context, graph, refine, tracks, walks


@dataclass(frozen=True)
class Config:
    min_stay_s: float = 600
    max_stay_s: float = 43200
    eps_m: float = 17.0
    min_pts: int = 2
    samples: int = 5
    merge_threshold: float = 3.0
    trip_gap_s: float = 86400
    rounds: int = 100
    tol: float = 1e-9


class SignificanceEngine:
    """Records in, ranked semantic locations out; each step is a DataFrame that can be looked at or replaced."""

    def __init__(self, spark: SparkSession, config: Config | None = None):
        self.spark, self.config = spark, config or Config()
        register(spark)

    def stays(self, records: DataFrame) -> DataFrame:
        return tracks.extract_stays_gap(tracks.clean_tracks(records), self.config.min_stay_s, self.config.max_stay_s)

    def locations(self, stays: DataFrame, gazetteer: DataFrame) -> DataFrame:
        """(gid, x, y, cluster): density clusters, refined."""
        c = self.config
        base = clustering.cluster_density(stays, c.eps_m, c.min_pts).join(stays.select("gid", "x", "y"), "gid").select("gid", "x", "y", "cluster")
        return refine.refine_locations(base, stays, gazetteer, c.samples, c.merge_threshold)

    def histories(self, stays: DataFrame, locations: DataFrame, drop_homes: bool = True) -> DataFrame:
        v = stays.join(locations.select("gid", "cluster"), "gid").withColumnRenamed("cluster", "loc_id")
        if drop_homes:
            v = tracks.drop_homes(v, tracks.home_places(v), bridge_removed=True)
        return graph.location_histories(v, self.config.trip_gap_s)

    def rank(self, histories: DataFrame, method: str = "two_layer_st", places: DataFrame | None = None, k: int | None = None) -> DataFrame:
        more = {} if method in ("visits", "durations") else {"tol": self.config.tol}
        scores = context.rank(histories, method, places, self.config.rounds, **more)
        return walks.top_k(scores, k) if k else scores

    def publish(self, **frames: DataFrame) -> None:
        """Temporary views ``gs_<name>``."""
        for name, frame in frames.items():
            frame.createOrReplaceTempView(f"gs_{name}")

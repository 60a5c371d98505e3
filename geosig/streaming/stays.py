"""Stays, counts and rankings kept up to date from a stream of records."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from geosig.session import scratch

STAYS = "gid long, user_id long, entry_us long, dur_s double, x double, y double"
LAST = "gid long, us long, x double, y double"


def stream_stays(records: DataFrame, min_stay_s: float = 600, max_stay_s: float = 43200, watermark: str = "1 day") -> DataFrame:
    """Gap stays from a stream of records: state is one record a user, given up by event time once no stay can follow.

    Records of a user must reach a batch in time order across batches; within a batch they are sorted.
    """

    def detect(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values(["us", "gid"])
        last = state.get if state.exists else None
        out = []
        for r in rows.itertuples():
            if last is not None and min_stay_s <= (r.us - last[1]) / 1e6 <= max_stay_s:
                out.append((last[0], key[0], last[1], (r.us - last[1]) / 1e6, last[2], last[3]))
            last = (r.gid, r.us, r.x, r.y)
        state.update(last)
        state.setTimeoutTimestamp(max(int(last[1] / 1000 + max_stay_s * 1000) + 1, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame(out, columns=["gid", "user_id", "entry_us", "dur_s", "x", "y"])

    keyed = records.withWatermark("ts", watermark).withColumn("us", F.unix_micros("ts"))
    return keyed.groupBy("user_id").applyInPandasWithState(detect, STAYS, LAST, "append", GroupStateTimeout.EventTimeTimeout)


def record_stream(spark, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now, into the shared folder, and read the result."""
    spark = stream.sparkSession
    path = scratch(spark, name)
    query = stream.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", path + "-state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def run_complete(stream: DataFrame, name: str) -> DataFrame:
    """Run an aggregate over what is there now, each batch's whole result into the shared folder, and read the last."""
    spark, path, seen = stream.sparkSession, scratch(stream.sparkSession, name), []

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        seen.append(batch_id)

    query = stream.writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", path + "-state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/batch={max(seen)}") if seen else spark.createDataFrame([], stream.schema)


def interval_join(left: DataFrame, right: DataFrame, within: str) -> DataFrame:
    """Rows of two watermarked streams (aliases a and b) of one user, the right one at most ``within`` after the left; both states are bounded by it."""
    return left.join(right, F.expr(f"a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval {within}"))


def visit_windows(stays: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Stays a window, from a batch or a watermarked stream with a ``ts`` column."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stays.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("dur_s").alias("dur_s"))


def upsert_visits(store: str):
    """For foreachBatch: adds a batch's (user_id, loc_id, n, dur_s) as a new part of the store; readers sum parts."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.groupBy("user_id", "loc_id").agg(F.count(F.lit(1)).alias("n"), F.sum("dur_s").alias("dur_s")).write.mode("overwrite").parquet(f"{store}/batch={batch_id}")

    return write

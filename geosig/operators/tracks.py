"""Records to stays: cleaning, stay detection in three variants, private homes."""

from __future__ import annotations

import itertools
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F



def _by_user():
    return Window.partitionBy("user_id").orderBy("ts", "gid")


STAY = "gid long, user_id long, trip_id long, entry_ts timestamp, exit_ts timestamp, dur_s double, x double, y double, n_records long"


def clean_tracks(rec: DataFrame, bbox: tuple[float, float, float, float] | None = None, max_speed: float | None = None, dedupe: bool = True) -> DataFrame:
    """Drop records with nulls or NaN, outside ``bbox`` (x0, y0, x1, y1), repeated at one (user, ts), or faster than ``max_speed``.

    Speed counts as reported and as implied by the step from the user's former
    record. Of repeated ones the least gid stays. Row filters come before the
    window, so they reach the scan.
    """
    out = rec.filter("gid is not null and user_id is not null and ts is not null and x is not null and y is not null and not isnan(x) and not isnan(y)")
    if bbox:
        out = out.filter((F.col("x") >= bbox[0]) & (F.col("x") < bbox[2]) & (F.col("y") >= bbox[1]) & (F.col("y") < bbox[3]))
    if max_speed is not None:
        out = out.filter(F.coalesce(F.col("speed"), F.lit(0.0)) <= max_speed)
    if dedupe:
        out = out.withColumn("_ts", F.lag("ts").over(_by_user())).filter("_ts is null or _ts <> ts").drop("_ts")
    if max_speed is not None:
        lag = lambda c: F.lag(c).over(_by_user())
        seconds = F.unix_micros("ts") / 1e6 - F.unix_micros(lag("ts")) / 1e6
        out = out.withColumn("_v", F.try_divide(F.hypot(F.col("x") - lag("x"), F.col("y") - lag("y")), seconds)).filter(F.coalesce("_v", F.lit(0.0)) <= max_speed).drop("_v")
    return out


def extract_stays_gap(rec: DataFrame, min_stay_s: float = 600, max_stay_s: float = 43200, max_drift_m: float | None = None) -> DataFrame:
    """A stay is a recording gap: the earlier record, until the user's next one. One shuffle by user."""
    lead = lambda c: F.lead(c).over(_by_user())
    gap = ((F.unix_micros(lead("ts")) - F.unix_micros("ts")) / 1e6).alias("dur_s")
    s = rec.select("gid", "user_id", F.col("ts").alias("entry_ts"), lead("ts").alias("exit_ts"), gap, "x", "y", F.hypot(lead("x") - F.col("x"), lead("y") - F.col("y")).alias("drift"))
    s = s.filter(F.col("dur_s").between(min_stay_s, max_stay_s))
    if max_drift_m is not None:
        s = s.filter(F.col("drift") <= max_drift_m)
    return s.drop("drift").withColumn("n_records", F.lit(1).cast("long"))


def extract_stays_speed(rec: DataFrame, v0: float, min_stay_s: float) -> DataFrame:
    """A stay is a maximal run of records at ``v0`` or slower that lasts long enough; the first record stands for it."""
    slow = (F.coalesce(F.col("speed"), F.lit(0.0)) <= v0).cast("int")
    runs = rec.withColumn("slow", slow).withColumn("new", (F.col("slow") != F.coalesce(F.lag("slow").over(_by_user()), F.lit(-1))).cast("int"))
    runs = runs.withColumn("run", F.sum("new").over(_by_user().rowsBetween(Window.unboundedPreceding, 0))).filter("slow = 1")
    first = F.min(F.struct("ts", "gid", "x", "y"))
    g = runs.groupBy("user_id", "run").agg(first.alias("f"), F.max("ts").alias("exit_ts"), F.count(F.lit(1)).alias("n_records"))
    dur = (F.unix_micros("exit_ts") - F.unix_micros("f.ts")) / 1e6
    return g.select(F.col("f.gid").alias("gid"), "user_id", F.col("f.ts").alias("entry_ts"), "exit_ts", dur.alias("dur_s"), F.col("f.x").alias("x"), F.col("f.y").alias("y"), "n_records").filter(F.col("dur_s") >= min_stay_s)


def extract_stays_anchor(rec: DataFrame, radius_m: float, min_stay_s: float) -> DataFrame:
    """A stay grows while records lie within ``radius_m`` of its first one.

    Records of a user are scanned in order of (ts, gid) as they arrive, sorted by the engine. From one batch to
    the next only those of the stay still open are carried, so a task holds neither a user nor a month whole.
    """
    schema = "gid long, user_id long, entry_ts timestamp, exit_ts timestamp, dur_s double, x double, y double, n_records long"
    names = ["gid", "user_id", "ts", "us", "x", "y"]

    def scan(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for batch in itertools.chain(batches, [None]):
            pdf = held if batch is None else batch if held is None else pd.concat([held, batch], ignore_index=True)
            if pdf is None or not len(pdf):
                continue
            g, u, _, t, x, y = (pdf[c].to_numpy() for c in names)
            rows, i, n = [], 0, len(pdf)
            while i < n:
                j, step = i + 1, 64
                while j < n:  # in growing pieces, to the first record that is far or another user's
                    to = min(j + step, n)
                    out = np.flatnonzero(~((u[j:to] == u[i]) & ((x[j:to] - x[i]) ** 2 + (y[j:to] - y[i]) ** 2 <= radius_m**2)))
                    if len(out):
                        j += int(out[0])
                        break
                    j, step = to, 2 * step
                if j == n and batch is not None:
                    break  # may go on in the next batch
                dur = (t[j - 1] - t[i]) / 1e6
                if dur >= min_stay_s:
                    rows.append((i, j - 1, dur, j - i))
                    i = j
                else:
                    i += 1
            held = pdf.iloc[i:].reset_index(drop=True)
            if rows:
                first, last, dur, many = zip(*rows, strict=True)
                f = pdf.iloc[list(first)]
                yield pd.DataFrame({"gid": f["gid"].to_numpy(), "user_id": f["user_id"].to_numpy(), "entry_ts": f["ts"].array, "exit_ts": pdf["ts"].iloc[list(last)].array, "dur_s": dur, "x": f["x"].to_numpy(), "y": f["y"].to_numpy(), "n_records": many})

    by_user = rec.repartition("user_id").sortWithinPartitions("user_id", "ts", "gid")
    return by_user.select("gid", "user_id", "ts", F.unix_micros("ts").alias("us"), "x", "y").mapInPandas(scan, schema)


def stay_funnel(rec: DataFrame, cleaned: DataFrame, stays: DataFrame, kept: DataFrame) -> DataFrame:
    """Rows left after each stage."""
    out = None
    for i, (name, df) in enumerate((("records", rec), ("cleaned", cleaned), ("stays", stays), ("without_homes", kept))):
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(i).cast("long").alias("step"), F.lit(name).alias("stage"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def home_places(visits: DataFrame, night: tuple[int, int] = (22, 6), min_night_visits: int = 2, min_night_share: float = 0.5, scope: str = "user") -> DataFrame:
    """(user_id, loc_id) visited often enough at night by one user to be a home; with scope ``place`` for every user of such a place."""
    hour = F.hour("entry_ts")
    at_night = (hour >= night[0]) | (hour < night[1])
    g = visits.groupBy("user_id", "loc_id").agg(F.count_if(at_night).alias("nights"), F.count(F.lit(1)).alias("n"))
    homes = g.filter((F.col("nights") >= min_night_visits) & (F.col("nights") >= min_night_share * F.col("n"))).select("user_id", "loc_id")
    if scope == "place":
        homes = visits.select("user_id", "loc_id").distinct().join(homes.select("loc_id").distinct(), "loc_id", "left_semi").select("user_id", "loc_id")
    return homes


def drop_homes(visits: DataFrame, homes: DataFrame, bridge_removed: bool = False) -> DataFrame:
    """Visits without homes. A trip breaks where a home was, unless ``bridge_removed`` links what stood on either side."""
    if bridge_removed:
        return visits.join(homes, ["user_id", "loc_id"], "left_anti")
    marked = visits.join(homes.withColumn("_home", F.lit(1)), ["user_id", "loc_id"], "left")
    order = Window.partitionBy("user_id", "trip_id").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    part = F.sum(F.coalesce("_home", F.lit(0))).over(order)
    return marked.withColumn("part", part.cast("long")).filter("_home is null").drop("_home")

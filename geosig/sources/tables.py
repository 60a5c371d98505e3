"""Readers and writers: the given tables, position logs in text formats, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

RECORD = T.StructType([
    T.StructField("gid", T.LongType()), T.StructField("user_id", T.LongType()), T.StructField("ts", T.TimestampType()),
    T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType()), T.StructField("speed", T.DoubleType()),
])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_record_log(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Position records from CSV (with a header) or JSON lines; lines that do not fit keep nulls and their text in ``_corrupt``."""
    schema = T.StructType([*RECORD.fields, T.StructField("_corrupt", T.StringType())])
    reader = spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt")
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def write_by_day(records: DataFrame, path: str) -> None:
    """Records as parquet, a folder a day, sorted within files so that later scans skip."""
    records.withColumn("day", F.to_date("ts")).repartition("day", F.pmod("user_id", F.lit(16))).sortWithinPartitions("user_id", "ts").write.partitionBy("day").mode("overwrite").parquet(path)


def save_ranking(ranking: DataFrame, path: str, context: str) -> None:
    """A ranking computed once, kept by context; reading one context touches its folder only."""
    ranking.withColumn("context", F.lit(context)).repartition(1).sortWithinPartitions(F.desc("score")).write.mode("append").partitionBy("context").parquet(path)


def load_ranking(spark: SparkSession, path: str, context: str, k: int) -> DataFrame:
    return spark.read.parquet(path).filter(F.col("context") == context).orderBy(F.desc("score"), "id").limit(k)


def places_as_json(places: DataFrame) -> DataFrame:
    """One GeoJSON feature a line, for text sinks."""
    point = F.struct(F.lit("Point").alias("type"), F.array("x", "y").alias("coordinates"))
    return places.select(F.to_json(F.struct(F.lit("Feature").alias("type"), point.alias("geometry"), F.struct("loc_id", "sem").alias("properties"))).alias("value"))


def save_bucketed(df: DataFrame, column: str, buckets: int, name: str | None = None) -> DataFrame:
    """``df`` as a table of the warehouse, bucketed and sorted by a column, read back: joins and groups on it need no shuffle."""
    import uuid

    name = name or f"gs_bucketed_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, column).sortBy(column).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)

"""A corpus pipeline over ``documents``: each stage works on all that the former kept.

Rows that the quality classifier rejects go; of each group of near copies one
stays; documents with benchmark passages go; what is left is mixed to weights, each
row as often as the mixture takes it; the last stage packs token ids and returns
their digest. All stages but the last return the columns of ``documents``. Null ids
and texts, repeated rows and an empty table pass through every stage as its operator
says; none drops a row for being odd.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from geosig.llm.decontaminate import decontaminate
from geosig.llm.jaccard_join import keep_one_per_component
from geosig.llm.mixing import take_mixture
from geosig.llm.packed_ids import packed_ids
from geosig.llm.quality_model import keep_good
from geosig.session import collect_garbage, cut, release


#: Rows of whole texts that travel to a Python worker at once. A batch lies in the JVM and in the worker, coming and
#: going, and what a stage has taken for it stays taken in the next.
ROWS_AT_ONCE = 2000
BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def ready(spark: SparkSession) -> None:
    """What every stage does first, called by ``run`` or alone: bound the session's batches, and take back the heap that the stage before filled.

    Batches stay bounded for the plan that the stage returns; ``run`` puts the session's own bound back in the end.
    """
    was = int(spark.conf.get(BATCH))
    spark.conf.set(BATCH, str(was if 0 < was <= ROWS_AT_ONCE else ROWS_AT_ONCE))
    collect_garbage(spark)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return keep_one_per_component(docs)


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return take_mixture(docs)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from geosig import _tokenizer_assets

    ready(spark)
    return packed_ids(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_copies),
    ("benchmark decontamination", benchmark_passages),
    ("source mixing", mixture),
    ("packed token ids", token_ids),
]

#: SQL can express neither the classifier nor the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents`` of ``sf_dir``, each written and read again."""
    was = spark.conf.get(BATCH)
    spark.conf.set(BATCH, was if 0 < int(was) <= ROWS_AT_ONCE else str(ROWS_AT_ONCE))
    try:
        docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
        for name, stage in STAGES[:-1]:
            kept = cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
            release(docs)
            docs = kept
        return STAGES[-1][1](spark, docs, sf_dir)
    finally:
        spark.conf.set(BATCH, was)

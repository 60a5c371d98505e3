"""Whole texts reach the pipeline's tasks in bounded batches, and the session's setting is as before afterwards."""

import pyarrow as pa

import corpus_pipeline


def test_batches_of_whole_texts_are_bounded(spark, tmp_path, monkeypatch):
    spark.range(9000).selectExpr("id AS doc_id", "concat('text ', id) AS text").coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))

    def sizes(session, docs, sf_dir):
        def count(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.num_rows], pa.int64())], ["rows"])

        return docs.mapInArrow(count, "rows long")

    monkeypatch.setattr(corpus_pipeline, "STAGES", [("sizes", sizes), ("last", lambda session, docs, sf_dir: docs)])
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    rows = [r["rows"] for r in corpus_pipeline.run(spark, str(tmp_path)).collect()]
    assert sum(rows) == 9000 and max(rows) <= corpus_pipeline.ROWS_AT_ONCE
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == was


def test_every_stage_called_alone_bounds_batches_and_takes_the_heap_back(spark, monkeypatch):
    def full_collections():
        beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
        return sum(b.getCollectionCount() for b in beans if b.getName() in ("G1 Old Generation", "PS MarkSweep", "MarkSweepCompact"))

    for name in ("keep_good", "keep_one_per_component", "decontaminate", "take_mixture", "packed_ids"):
        monkeypatch.setattr(corpus_pipeline, name, lambda docs, *more: docs)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    was = spark.conf.get(key)
    docs = spark.createDataFrame([(1, "text")], "doc_id long, text string")
    monkeypatch.setattr(type(spark.read), "parquet", lambda self, *paths: docs)
    try:
        for _, stage in corpus_pipeline.STAGES:
            spark.conf.set(key, "10000")
            before = full_collections()
            stage(spark, docs, "")
            assert int(spark.conf.get(key)) <= corpus_pipeline.ROWS_AT_ONCE
            assert full_collections() > before
    finally:
        spark.conf.set(key, was)

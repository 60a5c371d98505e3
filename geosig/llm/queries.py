"""One query for each operator of this package, over whole tables with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from geosig.llm.mixing import mix_sql


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from geosig.llm.language_id import held_out, identify, train_profiles

    docs = table(spark, sf_dir, "documents")
    fold = F.coalesce(held_out(), F.lit(False))
    return identify(docs, train_profiles(docs.filter(~fold))).select("doc_id", fold.alias("held_out"), "lang_pred", "score")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.quality_model import classify

    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.substring_dedup import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"))


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.url_filter import judge_urls, labelled_urls

    return judge_urls(table(spark, sf_dir, "pages"), labelled_urls(spark))


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.jaccard_join import jaccard_components

    return jaccard_components(table(spark, sf_dir, "documents"))


def op6_distribution_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.quality_rules import quality_rules

    return quality_rules(table(spark, sf_dir, "documents"))


def op7_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.mixing import mix_sources

    return mix_sources(table(spark, sf_dir, "documents"))


def op8_packed_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig import _tokenizer_assets

    from geosig.llm.packed_ids import packed_ids

    return packed_ids(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op9_edit_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig import _tokenizer_assets

    from geosig.llm.edit_counts import apply_edits, build_trees, revision

    docs = table(spark, sf_dir, "documents").select("doc_id", "text", revision())
    path, pattern = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN
    return apply_edits(build_trees(docs, path, pattern), path, pattern)


def op10_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosig.llm.decontaminate import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_language_id, op2_quality_classifier, op3_substring_dedup, op4_url_filters, op5_ngram_jaccard_join, op6_distribution_rules, op7_source_mixing, op8_packed_token_ids, op9_edit_token_counts, op10_benchmark_decontamination)}

ORACLES: dict[str, str] = {"op7_source_mixing": mix_sql()}

"""Queries over whole tables, one for each operator, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import backoff_lm, bucket_digest, corpus, debruijn_dedup, packing, pii_anchors, quality_cascade, secret_guesses, simhash_ball, source_mix, toxicity


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = corpus.documents(spark, sf_dir)
    return toxicity.report(docs, toxicity.fit(docs, corpus.labels(spark, sf_dir)))


def op2_simhash_ball(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_ball.report(corpus.documents(spark, sf_dir))


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mixed(corpus.documents(spark, sf_dir))


def op4_sum_of_squares_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(corpus.documents(spark, sf_dir))


def op5_bucket_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bucket_digest.report(corpus.documents(spark, sf_dir))


def op6_debruijn_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return debruijn_dedup.report(corpus.documents(spark, sf_dir))


def op7_backoff_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return backoff_lm.report(corpus.documents(spark, sf_dir))


def op8_secret_guesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_guesses.report(corpus.documents(spark, sf_dir))


def op9_quality_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_cascade.report(corpus.documents(spark, sf_dir))


def op10_pii_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_anchors.report(corpus.documents(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op") and name[2].isdigit()}


def oracles() -> dict[str, str]:
    from . import oracle_texts

    return dict(oracle_texts.ORACLES)

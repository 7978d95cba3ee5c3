"""Queries of the training-data operators, with production parameters over whole tables."""
from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession

from runwise.llm import langid, licenses, line_dedup, media, mixing, ngram_join, quality, secrets, sentencepiece, toxicity


def piece_model() -> str:
    """Path of the public piece table; RUNWISE_PIECE_MODEL names another one."""
    return os.environ.get("RUNWISE_PIECE_MODEL", "/opt/tokenizers/piece_bpe_32k.model")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _on_documents(f):
    return lambda spark, sf_dir: f(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    "op1_mix_sources": _on_documents(mixing.query),
    "op2_sentencepiece": lambda spark, sf_dir: sentencepiece.query(table(spark, sf_dir, "documents"), piece_model()),
    "op3_language_id": _on_documents(langid.query),
    "op4_toxicity": lambda spark, sf_dir: toxicity.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")),
    "op5_quality_rules": _on_documents(quality.query),
    "op6_secret_scan": _on_documents(secrets.query),
    "op7_ngram_join": _on_documents(ngram_join.query),
    "op8_media_columns": _on_documents(media.query),
    "op9_line_dedup": _on_documents(line_dedup.query),
    "op10_license_scan": _on_documents(licenses.query),
    "pipeline": pipeline,
}
ORACLES = {"op9_line_dedup": line_dedup.ORACLE}

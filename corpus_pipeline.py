"""From raw documents to token ids: five stages, each a table that the next one reads.

A stage is (name, function of (spark, docs, sf_dir)); all but the last return the columns of
documents.  ORACLE_SQL is None: learnt and numerical stages have no SQL form, so the tests compare
the stages with brute-force versions.
"""
from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from runwise.llm import line_dedup, mixing, ngram_join, sentencepiece, toxicity
from runwise.llm.common import materialize
from runwise.llm.queries import piece_model, table

ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject; fitted on the labelled documents of the input table."""
    model = toxicity.train(docs, table(spark, sf_dir, "labels"), F.lit(True))
    return toxicity.keep(docs, model)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without their repeated lines; n_chars follows the text."""
    out = line_dedup.dedup_lines(docs, carry=[c for c in docs.columns if c not in ("doc_id", "text")])
    text = F.when(F.col("n_dropped") > 0, F.col("kept_text")).otherwise(F.col("text"))
    cols = [text.alias("text") if c == "text" else F.when(F.col("n_dropped") > 0, F.length("kept_text").cast("long")).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns]
    return out.select(*cols)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates: the one with the smallest id.

    A row without an id takes a number from its text, beyond ordinary ids, so it stays only where no document with an id
    is its copy.  Rows that repeat an id and a text are one document.
    """
    stand_in = F.lit(1 << 62) + F.xxhash64("text").bitwiseAND(F.lit((1 << 62) - 1))
    keyed = docs.withColumn("rw_key", F.coalesce("doc_id", stand_in)).withColumn("rw_print", F.xxhash64("text"))
    classes = ngram_join.near_duplicates(keyed.select(F.col("rw_key").alias("doc_id"), "text"), links=False)
    kept = classes.where("doc_id = component_id").groupBy(F.col("doc_id").alias("rw_key"), F.col("print").alias("rw_print")).agg(F.count(F.lit(1)).alias("k"))
    kept = materialize(kept, "kept-keys")
    on = ["rw_key", "rw_print"]
    out = keyed.join(kept.where("k = 1"), on, "left_semi")
    if kept.where("k > 1").limit(1).count():
        out = out.unionByName(keyed.join(kept.where("k > 1"), on, "left_semi").dropDuplicates(on))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it; rows that repeat id, source and text are taken together, as one of them."""
    narrow = docs.select("doc_id", "source", "text", F.xxhash64("text").alias("print"))
    mixed = mixing.mix_sources(narrow, carry=["print"])
    taken = mixed.groupBy(F.col("doc_id").alias("mix_id"), F.col("source").alias("mix_source"), F.col("print").alias("mix_print")).agg(F.sum("copies").alias("mix_copies"), F.count(F.lit(1)).alias("mix_rows"))
    taken = materialize(taken.where("mix_copies > 0"), "mix-taken")
    same = F.col("doc_id").eqNullSafe(F.col("mix_id")) & F.col("source").eqNullSafe(F.col("mix_source")) & (F.xxhash64("text") == F.col("mix_print"))
    out = docs.join(taken.where("mix_rows = 1").hint("shuffle_hash"), same)
    if taken.where("mix_rows > 1").limit(1).count():
        out = out.unionByName(docs.join(taken.where("mix_rows > 1"), same).dropDuplicates(["mix_id", "mix_source", "mix_print"]))
    return out.withColumn("mix_copy", F.explode(F.expr("sequence(1, cast(mix_copies as int))"))).select(*[F.col(f"`{c}`") for c in docs.columns])


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, tokens) of each document taken."""
    return sentencepiece.encode(docs, sentencepiece.load_pieces(piece_model())).select("doc_id", F.coalesce(F.size("tokens"), F.lit(0)).cast("long").alias("n_tokens"), "tokens")


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_lines),
    ("ngram_jaccard_join", drop_near_copies),
    ("mix_sources", mix),
    ("sentencepiece", tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)

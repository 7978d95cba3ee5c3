"""The pipeline's stages against brute-force versions on the smallest tables."""
from pyspark.sql import functions as F

import corpus_pipeline
from runwise.llm import sentencepiece, toxicity
from runwise.llm.queries import piece_model
from tests.llm.test_operators import components_by_force, kept_by_force

D = "/root/testdata/sf0.001"


def test_stages(spark):
    stage = dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{D}/documents.parquet")
    clean = stage["toxicity"](spark, docs, D).cache()
    model = toxicity.train(docs, spark.read.parquet(f"{D}/labels.parquet"), F.lit(True))
    scores = {r.doc_id: r.score for r in toxicity.score(docs, model).collect()}
    assert {r.doc_id for r in clean.collect()} == {i for i, s in scores.items() if s < 0.5} and clean.columns == docs.columns
    texts = {r.doc_id: r.text for r in clean.collect()}
    lined = stage["line_dedup"](spark, clean, D).cache()
    want = kept_by_force(texts)
    assert lined.columns == docs.columns and all(r.text.count("\n") + 1 <= want[r.doc_id][0] and r.n_chars == len(r.text) or want[r.doc_id][1] == 0 for r in lined.collect())
    texts = {r.doc_id: r.text for r in lined.collect()}
    single = stage["ngram_jaccard_join"](spark, lined, D).cache()
    assert {r.doc_id for r in single.collect()} == {i for i, (_, c) in components_by_force(texts).items() if c == i}
    mixed = stage["mix_sources"](spark, single, D).cache()
    assert mixed.columns == docs.columns and set(r.doc_id for r in mixed.collect()) <= {r.doc_id for r in single.collect()}
    out = stage["sentencepiece"](spark, mixed, D)
    p = sentencepiece.load_pieces(piece_model())
    assert out.count() == mixed.count()
    assert {r.doc_id: r.text for r in sentencepiece.decode(out, p).collect()} == {r.doc_id: r.text for r in mixed.collect()}


def test_near_copies_without_ids_and_repeated_rows(spark):
    words = lambda tag: " ".join(f"{tag}{k}" for k in range(30))
    rows = [(1, words("a")), (1, words("a")), (2, words("a") + " end"), (None, words("a") + " end"), (None, words("b")), (None, words("b")), (3, words("c")), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [tuple(r) for r in dict(corpus_pipeline.STAGES)["ngram_jaccard_join"](spark, docs, D).collect()]
    assert sorted(got, key=str) == sorted([(1, words("a")), (None, words("b")), (3, words("c")), (None, None)], key=str)

"""Language identification by string kernels.

A text is the set of its character n-grams (n = 1, 2, 3: a blended spectrum, presence only), each n
hashed into a block of its own; the kernel of two texts is the mean over n of the cosine of their
presence vectors.  Landmark texts give the Nystroem map K(x, landmarks) K(landmarks, landmarks)^(-1/2);
one-versus-rest kernel ridge regression on it is solved in closed form.  Scoring a batch is two
matrix products: presence x landmarks, then kernel values x coefficients.

The classifier is fitted on a bounded sample of labelled rows: at most ``per_lang`` rows of each
language, MOST_ROWS in all, taken by the hash of their id.  Every text is read whole.

Cases: null text, text without a letter: ``und`` with score 0; a null lang is never learned from; with
one learned language it is always predicted; with none, everything is ``und``; ties go to the
language that sorts first; repeated rows and extra columns do no harm.
"""
from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.llm.codes import gram_hashes, letters
from runwise.llm.common import arrow_map, text_chunks

#: Hash buckets of each n.
BLOCKS = {1: 512, 2: 2048, 3: 4096}
WIDTH = sum(BLOCKS.values())
#: Rows that the fit may use in all.
MOST_ROWS = 4000
CHUNK = 1 << 20


def presence(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Presence matrix (uint8) of the texts, and which of them have a letter."""
    codes, off = letters(texts)
    out = np.zeros((len(texts), WIDTH), np.uint8)
    flat, base = out.reshape(-1), 0
    doc_base = np.repeat(np.arange(len(texts), dtype=np.int64) * WIDTH, np.diff(off))
    for n, size in BLOCKS.items():
        h, ok = gram_hashes(codes, n)
        m = min(len(h), len(doc_base))
        ok = ok[:m]
        flat[doc_base[:m][ok] + (base + (h[:m][ok] % np.uint32(size)).astype(np.int64))] = 1
        base += size
    return out, out[:, :BLOCKS[1]].any(axis=1)


def normalised(x: np.ndarray) -> np.ndarray:
    """Rows scaled so that the dot product of two of them is the blended kernel."""
    y, base = x.astype(np.float32), 0
    for size in BLOCKS.values():
        block = y[:, base:base + size]
        block /= np.sqrt(np.maximum(block.sum(axis=1, keepdims=True), 1)) * np.float32(len(BLOCKS) ** 0.5)
        base += size
    return y


@dataclass
class KernelModel:
    labels: list[str]
    landmarks: np.ndarray  # landmarks x WIDTH, normalised
    coef: np.ndarray  # (landmarks + 1) x languages

    def decide(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        x, lettered = presence(texts)
        if not self.labels:
            return ["und"] * len(texts), np.zeros(len(texts))
        k = normalised(x) @ self.landmarks.T
        s = k @ self.coef[:-1] + self.coef[-1]
        best = s.argmax(axis=1)
        p = np.exp(6 * (s - s.max(axis=1, keepdims=True)))
        score = np.where(lettered, 1 / p.sum(axis=1), 0.0)
        return [self.labels[b] if ok else "und" for b, ok in zip(best, lettered, strict=True)], score


def fit(labels: list[str], bits: np.ndarray, landmarks: int = 256, ridge: float = 1e-3) -> KernelModel:
    """Nystroem kernel ridge regression, one language against the rest; deterministic."""
    names = sorted(set(labels))
    if not names:
        return KernelModel([], np.zeros((0, WIDTH), np.float32), np.zeros((1, 0), np.float32))
    y = np.array([names.index(v) for v in labels])
    x = normalised(bits)
    turns = [np.flatnonzero(y == c) for c in range(len(names))]  # landmarks: languages by turns
    picked = [t[k] for k in range(max(map(len, turns))) for t in turns if k < len(t)][:landmarks]
    land = x[picked]
    vals, vecs = np.linalg.eigh((land @ land.T).astype(np.float64))
    keep = vals > 1e-6 * vals.max()
    root = vecs[:, keep] / np.sqrt(vals[keep])
    z = (x @ land.T).astype(np.float64) @ root
    target = np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0)
    weight = (len(y) / (len(names) * np.bincount(y)))[y][:, None]  # each language counts alike
    mean, mid = (z * weight).sum(0) / weight.sum(), (target * weight).sum(0) / weight.sum()
    zc, tc = z - mean, target - mid
    beta = np.linalg.solve(zc.T @ (zc * weight) + ridge * len(y) * np.eye(zc.shape[1]), zc.T @ (tc * weight))
    coef = np.vstack([root @ beta, mid - mean @ beta])
    return KernelModel(names, land, coef.astype(np.float32))


def train(docs: DataFrame, learn: Column, per_lang: int = 600, landmarks: int = 256) -> KernelModel:
    """Fit on the rows where ``learn`` holds and lang is known."""
    known = docs.where(learn & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang")
    w = Window.partitionBy("lang").orderBy(F.xxhash64(F.col("doc_id"), F.lit(3)), "doc_id")
    chosen = known.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= per_lang)
    chosen = chosen.orderBy("rank", "lang").limit(MOST_ROWS).select(F.col("doc_id").alias("pick_id"))
    ids = [r.pick_id for r in chosen.collect()]
    rows = docs.where(F.col("doc_id").isin(ids) & learn & F.col("lang").isNotNull()).select("doc_id", "lang", "text")

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            bits, ok = presence([t or "" for t in batch.column("text").slice(lo, hi - lo).to_pylist()])
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id").slice(lo, hi - lo), batch.column("lang").slice(lo, hi - lo),
                pa.array([np.packbits(b).tobytes() for b in bits], pa.binary()), pa.array(ok)], ["doc_id", "lang", "bits", "ok"])

    got = sorted((r.doc_id, r.lang, bytes(r.bits)) for r in arrow_map(rows, work, "doc_id long, lang string, bits binary, ok boolean").where("ok").collect())
    bits = np.array([np.unpackbits(np.frombuffer(b, np.uint8))[:WIDTH] for _, _, b in got], np.uint8).reshape(len(got), WIDTH)
    return fit([lang for _, lang, _ in got], bits, landmarks)


def predict(docs: DataFrame, model: KernelModel) -> DataFrame:
    """(doc_id, lang_pred, score) from the texts alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            names, score = shared.value.decide([t or "" for t in batch.column("text").slice(lo, hi - lo).to_pylist()])
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id").slice(lo, hi - lo), pa.array(names, pa.string()), pa.array(np.clip(score, 0, 1).astype(np.float64))],
                ["doc_id", "lang_pred", "score"])

    return arrow_map(docs.select("doc_id", "text"), work, "doc_id long, lang_pred string, score double")


def held_out(modulus: int, remainder: int) -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(modulus)) == remainder


def query(docs: DataFrame) -> DataFrame:
    model = train(docs, ~F.coalesce(held_out(4, 2), F.lit(False)))
    return predict(docs, model).select("doc_id", F.coalesce(held_out(4, 2), F.lit(False)).alias("held_out"), "lang_pred", "score")

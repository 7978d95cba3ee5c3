"""Toxicity by a subword-bag linear softmax.

A window of words is the mean of the embeddings of its character n-grams (n = 4, 6, 8, word ends
marked), hashed into buckets; a linear softmax over the mean tells the two classes apart, and
embeddings and softmax are trained together in numpy by Adagrad.  Misspelt and inflected words share
most n-grams with known ones, so they are caught without having been seen.  A document's score is
that of its worst window: half-overlapping windows of the whole text, so that a few toxic words in a
very long text are not averaged away.  A word that repeats the word before it is read once.

Training sees documents, not windows, as labelled.  The fit uses a bounded sample of rows (``per_class``
of each label, by hash), whose texts are read whole: it starts from windows spread evenly over each
text, and after each round a distributed pass over *all* windows of the sampled texts picks the worst
ones, toxic documents' to learn as toxic and clean documents' as the hardest clean ones.  A quarter of
the sample is held back from the fit and sets the bias.  Scoring reads everything.

Cases: null and empty texts, or texts without letters, get the score of an empty bag, which is clean; rows without
a label are only scored; no label of one class leaves a constant model of score 0; repeated labels
of a document count once (the larger); rows that repeat a doc_id are all learned with its label; a
null doc_id is only scored; extra columns are ignored.
"""
from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.llm.codes import gram_hashes, letters, without_repeats
from runwise.llm.common import arrow_map, discard, materialize, text_chunks
from runwise.llm.langid import held_out

BUCKETS = 1 << 18
ORDERS = (4, 6, 8)
#: Words in half a window.
HALF = 16
#: A window with fewer n-grams is averaged as if it had so many: a few n-grams alone prove little.
LEAST_GRAMS = 32
#: An n-gram counts if the sampled windows of so many documents hold it.
LEAST_DOCS = 3
CHUNK = 1 << 20


def half_windows(codes: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Position where each half window starts, and the half windows' offsets by document."""
    solid = codes != 0
    start = np.flatnonzero(solid[1:] & ~solid[:-1])  # the blank before each word
    doc = np.searchsorted(off, start, "right") - 1
    first = np.searchsorted(doc, np.arange(len(off)))
    nth = np.arange(len(start)) - first[doc]
    cut = (nth % HALF) == 0
    return start[cut], np.searchsorted(doc[cut], np.arange(len(off)))


@dataclass
class Halves:
    """Texts as codes, cut into half windows; window i of text d is its half windows i and i + 1."""

    codes: np.ndarray
    off: np.ndarray
    at: np.ndarray
    by_doc: np.ndarray

    @staticmethod
    def of(texts: list[str]) -> Halves:
        codes, off = letters(texts)
        codes = without_repeats(codes, off)
        return Halves(codes, off, *half_windows(codes, off))

    def count(self, d: int) -> int:
        k = int(self.by_doc[d + 1] - self.by_doc[d])
        return k - 1 if k > 1 else k

    def text(self, d: int, i: int) -> str:
        """Letters of a window, blanks between words."""
        ends = np.append(self.at[self.by_doc[d]:self.by_doc[d + 1]], self.off[d + 1])
        x = self.codes[ends[i]:ends[min(i + 2, len(ends) - 1)]]
        return np.where(x == 0, np.uint32(32), x).astype("<u4").tobytes().decode("utf-32-le", "replace")


@dataclass
class BagModel:
    gain: np.ndarray  # per bucket: its embedding times the difference of the softmax rows
    bias: float

    def windows(self, h: Halves) -> list[np.ndarray]:
        """Logits of all windows of each text."""
        n_texts = len(h.by_doc) - 1
        if not len(h.at):
            return [np.zeros(0)] * n_texts
        total, count = np.zeros(len(h.codes), np.float32), np.zeros(len(h.codes), np.int16)
        for n in ORDERS:
            x, ok = gram_hashes(h.codes, n)
            total[:len(x)] += np.where(ok, self.gain[x % np.uint32(BUCKETS)], np.float32(0))
            count[:len(x)] += ok
        s = np.add.reduceat(total.astype(np.float64), h.at)
        c = np.add.reduceat(count.astype(np.int64), h.at)
        out = []
        for a, b in zip(h.by_doc[:-1], h.by_doc[1:], strict=True):
            sd, cd = s[a:b], c[a:b]
            if b - a > 1:
                sd, cd = sd[1:] + sd[:-1], cd[1:] + cd[:-1]
            out.append(self.bias + sd / np.maximum(cd, LEAST_GRAMS))
        return out

    def logits(self, texts: list[str]) -> np.ndarray:
        """The largest logit over the windows of each text."""
        return np.array([w.max() if len(w) else min(self.bias, -1.0) for w in self.windows(Halves.of(texts))])

    def scores(self, texts: list[str]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(texts), -30, 30)))


def even_windows(texts: list[str], most: int) -> list[list[str]]:
    """At most ``most`` windows of each text, spread evenly over it."""
    h = Halves.of(texts)
    return [[h.text(d, int(i)) for i in np.unique(np.linspace(0, k - 1, min(k, most)).astype(int))] if (k := h.count(d)) else [] for d in range(len(texts))]


def worst_windows(texts: list[str], model: BagModel, most: int) -> list[list[str]]:
    """The ``most`` windows of each text with the largest logits, over all its windows."""
    h = Halves.of(texts)
    return [[h.text(d, int(i)) for i in np.argsort(-w, kind="stable")[:most]] for d, w in enumerate(model.windows(h))]


def _grams(windows: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket and window of every n-gram."""
    codes, off = letters(windows)
    where, of = [], []
    for n in ORDERS:
        x, ok = gram_hashes(codes, n)
        p = np.flatnonzero(ok)
        where.append(x[p] % np.uint32(BUCKETS))
        of.append(np.searchsorted(off, p, "right") - 1)
    return np.concatenate(where), np.minimum(np.concatenate(of), len(windows) - 1)


class Trainer:
    """Embeddings and softmax, trained together; ``learn`` may be called again with other windows."""

    def __init__(self, dim: int = 4, rate: float = 0.5, seed: int = 5):
        self.rng, self.rate = np.random.default_rng(seed), rate
        self.emb = self.rng.uniform(-1 / dim, 1 / dim, (BUCKETS, dim)).astype(np.float32)
        self.soft, self.bias = self.rng.normal(0, 0.1, (dim, 2)).astype(np.float32), np.zeros(2, np.float32)
        self.grad2, self.soft2 = np.full(BUCKETS, 1e-6, np.float32), np.full((dim + 1, 2), 1e-6, np.float32)
        self.held = np.zeros(BUCKETS, np.int32)

    def learn(self, windows: list[str], doc: np.ndarray, y: np.ndarray, epochs: int, batch: int = 256) -> BagModel:
        """Go on learning from windows, their documents' numbers and labels."""
        dim, share = self.emb.shape[1], np.bincount(y, minlength=2) / len(y)
        order, held = np.argsort(doc, kind="stable"), np.zeros(BUCKETS, np.int32)
        for rows in np.split(order, np.flatnonzero(np.diff(doc[order])) + 1):
            held[np.unique(_grams([windows[i] for i in rows])[0])] += 1
        self.held = np.maximum(self.held, held)
        for _ in range(epochs):
            order = self.rng.permutation(len(windows))
            for lo in range(0, len(order), batch):
                rows = order[lo:lo + batch]
                where, of = _grams([windows[i] for i in rows])
                n = np.maximum(np.bincount(of, minlength=len(rows)), LEAST_GRAMS)
                each = self.emb[where]
                mean = np.stack([np.bincount(of, each[:, k], len(rows)) for k in range(dim)], 1) / n[:, None]
                z = mean @ self.soft + self.bias
                p = np.exp(z - z.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                p[np.arange(len(rows)), y[rows]] -= 1
                p *= (0.5 / share[y[rows]])[:, None] / len(rows)
                g_soft = np.vstack([mean.T @ p, p.sum(0)])
                g_row = (p @ self.soft.T) / n[:, None]
                touched, inv = np.unique(where, return_inverse=True)
                g = np.stack([np.bincount(inv, g_row[of, k], len(touched)) for k in range(dim)], 1).astype(np.float32)
                self.grad2[touched] += (g * g).mean(1)
                self.emb[touched] -= self.rate * g / np.sqrt(self.grad2[touched])[:, None]
                self.soft2 += g_soft * g_soft
                step = 0.1 * g_soft / np.sqrt(self.soft2)
                self.soft -= step[:-1].astype(np.float32)
                self.bias -= step[-1].astype(np.float32)
        gain = np.where(self.held >= LEAST_DOCS, self.emb @ (self.soft[:, 1] - self.soft[:, 0]), 0).astype(np.float32)
        return BagModel(gain, float(self.bias[1] - self.bias[0]))


#: A clean document rejected weighs so many toxic ones missed when the bias is set.
CLEAN_WEIGHT = 1.5
#: Cuts whose weighted sum of error rates is within this of the least count as best; few held-back rows tell them apart by chance.
NEAR_BEST = 0.02


def calibrated(model: BagModel, clean: np.ndarray, toxic: np.ndarray) -> BagModel:
    """Shift the bias so that 0.5 lies where whole documents' logits part best, midway between the best cuts."""
    if not len(clean) or not len(toxic):
        return model
    clean, toxic = np.sort(clean), np.sort(toxic)
    cuts = np.unique(np.concatenate([clean, toxic]))
    cuts = np.concatenate([[cuts[0] - 1], (cuts[1:] + cuts[:-1]) / 2, [cuts[-1] + 1]])
    wrong = CLEAN_WEIGHT * (len(clean) - np.searchsorted(clean, cuts)) / len(clean) + np.searchsorted(toxic, cuts) / len(toxic)
    best = cuts[wrong <= wrong.min() + NEAR_BEST]
    return BagModel(model.gain, model.bias - float((best[0] + best[-1]) / 2))


def _mapped(rows: DataFrame, f: Callable[[list[str]], np.ndarray], name: str) -> DataFrame:
    """(doc_id, name) with f of the texts, chunk by chunk."""

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            v = f([t or "" for t in batch.column("text").slice(lo, hi - lo).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.array(np.asarray(v, np.float64))], ["doc_id", name])

    return arrow_map(rows.select("doc_id", "text"), work, f"doc_id long, {name} double")


def _picked(rows: DataFrame, f: Callable[[list[str]], list[list[str]]]) -> list[tuple[int, int, list[str]]]:
    """(doc_id, toxic, windows) of the sampled rows, in a fixed order: by id, rows that repeat one by their texts."""

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            w = f([t or "" for t in batch.column("text").slice(lo, hi - lo).to_pylist()])
            yield pa.RecordBatch.from_arrays([*[batch.column(c).slice(lo, hi - lo) for c in ("doc_id", "print", "toxic")], pa.array(w, pa.list_(pa.string()))], ["doc_id", "print", "toxic", "w"])

    got = arrow_map(rows.select("doc_id", "print", "toxic", "text"), work, "doc_id long, print long, toxic int, w array<string>").collect()
    return [(r.doc_id, r.toxic, list(r.w)) for r in sorted(got, key=lambda r: (r.doc_id, r["print"]))]


def sampled(labels: DataFrame, learn: Column, per_class: int) -> DataFrame:
    """(doc_id, toxic) of at most ``per_class`` documents of each label, those of the smallest hashes: a distributed top-k."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic")).where(learn)
    by = [F.xxhash64(F.col("doc_id"), F.lit(4)), F.col("doc_id")]
    return known.where("toxic = 0").orderBy(*by).limit(per_class).unionByName(known.where("toxic = 1").orderBy(*by).limit(per_class))


def train(docs: DataFrame, labels: DataFrame, learn: Column, per_class: int = 3000, spread: int = 6, worst: int = 4, rounds: int = 3) -> BagModel:
    """Fit on labelled documents where ``learn`` (over doc_id) holds.

    ``spread`` windows of each text start the fit; after each of ``rounds`` rounds all its windows are looked at, and the ``worst``
    ones of a clean text and half as many of a toxic one are learned next, beside half of a clean text's spread ones.
    """
    spark = docs.sparkSession
    few = F.broadcast(sampled(labels, learn, per_class))  # two labels of per_class rows at most
    rows = docs.select("doc_id", "text").join(few, "doc_id").withColumn("print", F.xxhash64("text")).withColumn("back", F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(4)) == 0)
    rows = materialize(rows.repartition(spark.sparkContext.defaultParallelism), "toxicity-sample")
    own, trainer = rows.where("not back"), Trainer()
    even = _picked(own, lambda texts: even_windows(texts, spread))
    if len({t for _, t, w in even if w}) < 2:
        discard(rows)
        return BagModel(np.zeros(BUCKETS, np.float32), -30.0)

    def learn(taken: list[tuple[int, int, list[str]]], epochs: int) -> BagModel:
        flat = [(w, k, t) for k, (_, t, ws) in enumerate(taken) for w in (ws if t else [*ws, ""])]  # an empty bag is clean
        return trainer.learn([w for w, _, _ in flat], np.array([k for _, k, _ in flat]), np.array([t for _, _, t in flat]), epochs)

    model = learn(even, 1)
    for k in range(rounds):
        shared = spark.sparkContext.broadcast(model)
        found = _picked(own, lambda texts, shared=shared: worst_windows(texts, shared.value, worst))
        taken = [(i, t, w[:max(1, worst // 2)] if t else w + e[::2]) for (i, t, w), (_, _, e) in zip(found, even, strict=True)]
        model = learn(taken, 2 if k == rounds - 1 else 1)
        shared.unpersist()
    shared = spark.sparkContext.broadcast(model)
    back = rows.where("back")
    logit = _mapped(back, lambda texts: shared.value.logits(texts), "logit").select("doc_id", "logit")
    label = {r.doc_id: r.toxic for r in back.select("doc_id", "toxic").collect()}
    whole = [(label[r.doc_id], r.logit) for r in logit.collect()]
    discard(rows)
    return calibrated(model, np.array([v for t, v in whole if t == 0]), np.array([v for t, v in whole if t == 1]))


def score(docs: DataFrame, model: BagModel) -> DataFrame:
    """(doc_id, score, predicted) from the texts alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    scored = _mapped(docs, lambda texts: shared.value.scores(texts), "score")
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def keep(docs: DataFrame, model: BagModel, bound: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores below ``bound``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            part = batch.slice(lo, hi - lo)
            yield part.filter(pa.array(shared.value.scores([t or "" for t in part.column("text").to_pylist()]) < bound))

    return arrow_map(docs, work, docs.schema)


def query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    out = F.coalesce(held_out(5, 0), F.lit(False))
    model = train(docs, labels, ~out)
    return score(docs, model).select("doc_id", out.alias("held_out"), "score", "predicted")

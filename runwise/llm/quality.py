"""Quality rules by robust multivariate outliers.

Each text becomes a vector of transformed statistics; for every language and source the minimum
covariance determinant (MCD) location and scatter are found by concentration steps, and a text is
rejected when its Mahalanobis distance is beyond a chi-square quantile.

The steps are distributed and use every row: one pass maps each row to its distances under the
current estimates and sums counts and moments by group, start and distance bin; the bins up to the h-th
smallest distance, the last one in part so that exactly the share h is used, give the next estimate.  All STARTS go through the same passes, and
each group takes the result of least determinant.  The driver holds a few small matrices per group.  An estimate from n rows is
mixed with that of all rows by n to PRIOR, so small groups lean on the whole table without a switch at some size.
Scatter has a floor per statistic, so that a statistic that is constant in a group rejects nothing
by rounding noise.

Cases: null text has no words and fails the base rules; empty tables give empty results; null lang
and null source are groups of their own; ties at the h-th distance are all taken; repeated rows count
as often as they occur; extra columns are ignored.
"""
from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.llm import vec
from runwise.llm.common import arrow_map, materialize, text_bytes, text_chunks

CHUNK = 1 << 20
SYMBOLS = np.zeros(256, bool)
SYMBOLS[[ord(c) for c in "#*$%&|<>"]] = True
FEATURES = ["x_len", "x_word", "x_sym", "x_dup", "x_rep"]
#: Smallest standard deviation of each transformed statistic.  For a share with a centre of 0, 0.1 lets the statistic reject
#: alone from a share of 0.01 times the chi-square limit, 26 % at level 0.9999; above 0.197 duplicate lines never could.
FLOORS = np.array([0.5, 0.06, 0.05, 0.1, 0.1])
BINS = 256
#: First estimates: medians and quartile ranges; mean and covariance of all rows; medians and the floors alone, for the densest part.
STARTS = 3
#: Rows that the estimate of the whole table counts for in that of a group.
PRIOR = 20


def _repeat_words(h: np.ndarray, n: int) -> int:
    """Words in n-word windows that occur twice or more."""
    if len(h) < n + 1:
        return 0
    w = vec.windows_hash(h, n)
    order = np.argsort(w, kind="stable")
    s = w[order]
    same = s[1:] == s[:-1]
    if not same.any():
        return 0
    twice = np.zeros(len(w), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    step = np.zeros(len(h) + 1, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(step, at, 1)
    np.add.at(step, at + n, -1)
    return int((np.cumsum(step[:-1]) > 0).sum())


def _dup_lines(text: str) -> tuple[int, int]:
    """Lines with a word that equal an earlier line, and lines with a word."""
    seen: set[str] = set()
    dup = n = 0
    for line in text.split("\n"):
        if line.strip(" \t\x0b\x0c\r"):
            n += 1
            dup += line in seen
            seen.add(line)
    return dup, n


def text_statistics(docs: DataFrame, window: int = 8) -> DataFrame:
    """(doc_id, lang, source, n_words, word_chars, n_symbols, n_dup_lines, n_lines, n_repeat_words)."""

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            raw, off = text_bytes(batch, "text", lo, hi)
            st, en, doc = vec.words_of(raw, off)
            h = vec.span_hashes(raw, st, en, fold_case=False)
            cut = np.searchsorted(doc, np.arange(len(off)))
            run = lambda flags: np.concatenate([[0], np.cumsum(flags)])
            chars = np.diff(run(~vec.BLANK[raw] & ((raw & 0xC0) != 0x80))[off])
            syms = np.diff(run(SYMBOLS[raw])[off])
            texts = batch.column("text").slice(lo, hi - lo).to_pylist()
            dup = [_dup_lines(t or "") for t in texts]
            rep = [_repeat_words(h[cut[d]:cut[d + 1]], window) for d in range(hi - lo)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(c).slice(lo, hi - lo) for c in ("doc_id", "lang", "source")]
                + [pa.array(np.asarray(x, np.int64)) for x in (np.diff(cut), chars, syms, [d for d, _ in dup], [n for _, n in dup], rep)],
                ["doc_id", "lang", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", "n_repeat_words"])

    return arrow_map(docs.select("doc_id", "lang", "source", "text"), work,
                     "doc_id long, lang string, source string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_lines long, n_repeat_words long")


def transformed(stats: DataFrame) -> DataFrame:
    """Statistics as a vector x: logarithms and square roots of shares."""
    n = F.greatest(F.col("n_words"), F.lit(1))
    return stats.withColumn("x", F.array(
        F.log1p("n_words"), F.log(F.greatest(F.col("word_chars"), F.lit(1)) / n), F.sqrt(F.col("n_symbols") / F.greatest(F.col("word_chars"), F.lit(1))),
        F.sqrt(F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))), F.sqrt(F.col("n_repeat_words") / n)))


def gamma_p(a: float, x: float) -> float:
    """Regularised lower incomplete gamma function, by its series."""
    if x <= 0:
        return 0.0
    term = total = 1 / a
    k = a
    while term > total * 1e-15:
        k += 1
        term *= x / k
        total += term
    return min(1.0, total * math.exp(a * math.log(x) - x - math.lgamma(a)))


def chi2_quantile(p: float, d: int) -> float:
    lo, hi = 0.0, 400.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if gamma_p(d / 2, mid / 2) < p else (lo, mid)
    return (lo + hi) / 2


def consistency(share: float, d: int) -> float:
    """Factor that makes the scatter of the nearest ``share`` of normal data unbiased."""
    return share / gamma_p(d / 2 + 1, chi2_quantile(share, d) / 2) if share < 1 else 1.0


def _distance(x: np.ndarray, centre: np.ndarray, scatter: np.ndarray) -> np.ndarray:
    y = x - centre
    return np.einsum("ij,ij->i", y, np.linalg.solve(scatter, y.T).T)


def _floored(scatter: np.ndarray) -> np.ndarray:
    """At least FLOORS squared in every direction, after scaling by FLOORS."""
    s = scatter / np.outer(FLOORS, FLOORS)
    vals, vecs = np.linalg.eigh((s + s.T) / 2)
    return ((vecs * np.maximum(vals, 1.0)) @ vecs.T) * np.outer(FLOORS, FLOORS)


def _starts(rows: DataFrame) -> dict[str, list[tuple[np.ndarray, np.ndarray]]]:
    """First estimates of each group; medians and quartiles of values rounded to 1/100 (so a group is a bounded histogram)."""
    d = len(FEATURES)
    flat = rows.select("grp", F.posexplode("x").alias("f", "v")).groupBy("grp", "f", F.round("v", 2).alias("v")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("grp", "f")
    cum = flat.withColumn("c", F.sum("n").over(w.orderBy("v"))).withColumn("all", F.sum("n").over(w))
    q = cum.groupBy("grp", "f").agg(*[F.min(F.when(F.col("c") * 4 >= F.col("all") * k, F.col("v"))).alias(f"q{k}") for k in (1, 2, 3)])
    mid: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    for r in q.collect():
        c, s = mid.setdefault(r.grp, (np.zeros(d), np.zeros((d, d))))
        c[r.f], s[r.f, r.f] = r.q2, ((r.q3 - r.q1) / 1.349) ** 2
    far = {g: [(c, np.eye(d) * 1e12)] for g, (c, _) in mid.items()}  # at no distance all rows count, so one step gives mean and covariance
    whole = _concentrated(rows, far, 1.0)
    return {g: [(c, _floored(s)), (whole[g][0][0], whole[g][0][1]), (c, np.outer(FLOORS, FLOORS) * np.eye(d))] for g, (c, s) in mid.items()}


def _concentrated(rows: DataFrame, est: dict[str, list[tuple[np.ndarray, np.ndarray]]], share: float) -> dict[str, list[tuple[np.ndarray, np.ndarray, float]]]:
    """One concentration step: location, scatter (with its floor) and number of rows of each group and start."""
    d = len(FEATURES)
    upper = np.triu_indices(d)
    size = 1 + d + len(upper[0])
    edges = np.concatenate([[0], np.geomspace(0.02, 2000, BINS - 1)])
    grow = consistency(share, d)
    shared = rows.sparkSession.sparkContext.broadcast(est)

    def work(batch):
        grp = np.array(batch.column("grp").to_pylist(), object)
        x = np.array(batch.column("x").flatten()).reshape(len(grp), d)
        out = []
        for g in dict.fromkeys(grp):
            xs = x[grp == g]
            prod = np.hstack([np.ones((len(xs), 1)), xs, xs[:, upper[0]] * xs[:, upper[1]]])
            for k, (c, s) in enumerate(shared.value[g]):
                b = np.searchsorted(edges, _distance(xs, c, s), "right") - 1
                order = np.argsort(b, kind="stable")
                cut = np.flatnonzero(np.diff(b[order], prepend=-1))
                out += [(g, k, int(b[order[i]]), m.tolist()) for i, m in zip(cut, np.add.reduceat(prod[order], cut), strict=True)]
        yield pa.RecordBatch.from_arrays([
            pa.array([o[0] for o in out]), pa.array([o[1] for o in out], pa.int32()), pa.array([o[2] for o in out], pa.int32()), pa.array([o[3] for o in out], pa.list_(pa.float64()))], ["grp", "start", "bin", "m"])

    sums = arrow_map(rows.select("grp", "x"), work, "grp string, start int, bin int, m array<double>").groupBy("grp", "start", "bin").agg(
        *[F.sum(F.col("m")[i]).alias(f"m{i}") for i in range(size)]).collect()
    shared.unpersist()
    by: dict[tuple[str, int], list] = {}
    for r in sums:
        by.setdefault((r.grp, r.start), []).append((r.bin, np.array(r[3:], float)))
    out: dict[str, list] = {g: [None] * len(e) for g, e in est.items()}
    for (g, k), bins in by.items():
        bins.sort(key=lambda b: b[0])
        total = sum(m[0] for _, m in bins)
        left, acc = share * total, np.zeros(size)
        for _, m in bins:
            part = min(1.0, left / m[0])
            acc, left = acc + part * m, left - part * m[0]
            if left <= 0:
                break
        c = acc[1:1 + d] / acc[0]
        s = np.zeros((d, d))
        s[upper] = acc[1 + d:] / acc[0]
        s = s + np.triu(s, 1).T - np.outer(c, c)
        out[g][k] = (np.round(c, 9), np.round(_floored(s * grow), 9), total)
    return out


def mcd(rows: DataFrame, share: float = 0.75, steps: int = 4) -> dict[str, tuple[np.ndarray, np.ndarray, float]]:
    """Location, scatter and number of rows of each group of ``rows`` (grp, x): of all starts the one of least determinant."""
    est = _starts(rows)
    for _ in range(steps):
        done = _concentrated(rows, est, share)
        est = {g: [e[:2] for e in done[g]] for g in est}
    return {g: min(e, key=lambda v: round(float(np.linalg.slogdet(v[1])[1]), 6)) for g, e in done.items()} if est else {}


def leaned(own: tuple[np.ndarray, np.ndarray, float], whole: tuple[np.ndarray, np.ndarray, float]) -> tuple[np.ndarray, np.ndarray]:
    """Location and scatter of the mixture of a group's estimate, by its rows, and the whole table's, by PRIOR."""
    w = own[2] / (own[2] + PRIOR)
    apart = own[0] - whole[0]
    return w * own[0] + (1 - w) * whole[0], w * own[1] + (1 - w) * whole[1] + w * (1 - w) * np.outer(apart, apart)


def judge(docs: DataFrame, share: float = 0.75, level: float = 0.9999) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, distance, kept)."""
    stats = materialize(transformed(text_statistics(docs)), "q-stats")
    failed = (F.col("n_words") < 20) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 30)
    own = F.to_json(F.struct(F.array("lang", "source").alias("g")))
    good = stats.where(~failed).select(own.alias("grp"), "x")
    both = good.unionByName(good.select(F.lit("all").alias("grp"), "x"))
    found = mcd(both, share)
    whole = found.pop("all", None)
    est = {"all": whole[:2]} | {g: leaned(e, whole) for g, e in found.items()} if whole else {}
    shared = docs.sparkSession.sparkContext.broadcast(est)
    names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def work(batch):
        grp = np.array(batch.column("grp").to_pylist(), object)
        x = np.array(batch.column("x").flatten()).reshape(len(grp), len(FEATURES))
        out = np.zeros(len(grp))
        for g in dict.fromkeys(grp):
            e = shared.value.get(g) or shared.value.get("all")
            if e:
                out[grp == g] = _distance(x[grp == g], *e)
        yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], batch.column("base_failed"), pa.array(np.round(out, 6))], [*names, "base_failed", "distance"])

    rated = arrow_map(stats.select(*names, failed.alias("base_failed"), own.alias("grp"), "x"), work, ", ".join(f"{c} long" for c in names) + ", base_failed boolean, distance double")
    return rated.withColumn("kept", ~F.col("base_failed") & (F.col("distance") <= chi2_quantile(level, len(FEATURES))))


def query(docs: DataFrame) -> DataFrame:
    return judge(docs)

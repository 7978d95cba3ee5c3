"""Estimates of distinct prefixes, chunks and runs of a column order.

Driver-size work over :class:`ColumnStats`; ``*_frame`` functions are the same methods as Spark plans over
a table of marginals (k, code, p) for enumerations that belong on executors.
"""
from __future__ import annotations

import functools
import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runwise.functions import zipf
from runwise.functions.formulas import present
from runwise.plans import logspec
from runwise.plans.stats import ColumnStats

TUPLE_METHODS = ("independent", "independent_hist", "uniform", "sparse", "common", "common_bounded", "zipf_common_z", "zipf_product_spectrum", "max")
CORRECTIONS = ("none", "mean_repeat", "mean_run", "collision", "boundary")


def occupied(lp: np.ndarray, n: float) -> np.ndarray:
    """1 - (1 - p)^n for p = exp(lp)."""
    p = np.exp(np.minimum(lp, 0.0))
    with np.errstate(divide="ignore"):
        return np.where(p >= 1, 1.0, -np.expm1(n * np.log1p(-np.minimum(p, 1 - 1e-16))))


def spectra(stats: list[ColumnStats], width: float = 1e-4) -> list[tuple[np.ndarray, np.ndarray]]:
    """Spectrum of each prefix, from the empty one."""
    out = [logspec.ROOT]
    for s in stats:
        out.append(logspec.fold(out[-1], s.p, width))
    return out


def _enumerated(stats: list[ColumnStats], most: int) -> list[np.ndarray]:
    """All tuple probabilities of each prefix; refuses to enumerate more than ``most``."""
    if math.prod(len(s.p) for s in stats) > most:
        raise ValueError(f"more than {most} tuples to enumerate; use independent_hist")
    out, p = [], np.ones(1)
    for s in stats:
        p = (p[:, None] * s.p[None, :]).ravel()
        out.append(p)
    return out


def common_duplicates_bounded(stats: list[ColumnStats], n: float) -> float:
    """Sum of (n p - 1) over common tuples, generating prefixes that can still lead to one only."""
    peak = np.array([s.max_share for s in stats] + [1.0])
    rest = np.cumprod(peak[::-1])[::-1][1:]
    p = np.ones(1)
    for s, r in zip(stats, rest, strict=True):
        order = np.sort(s.p)[::-1]
        reach = np.searchsorted(-order, -1.0 / (n * r * np.maximum(p, 1e-300)), "left")  # values with n p q r > 1
        total = int(reach.sum())
        if not total:
            return 0.0
        at = np.arange(total) - np.repeat(np.cumsum(reach) - reach, reach)
        p = np.repeat(p, reach) * order[at]
    keep = p * n > 1
    return float((n * p[keep] - 1).sum())


def lattice_duplicates(alphas: list[float], cs: list[int], z: float, n: float) -> float:
    """Duplicates when all exponents are z: integer tuples whose ranks multiply to at most beta."""
    a = float(np.prod(alphas))
    bound = zipf.beta(n, alphas, z)
    if bound < 1:
        return 0.0
    bound = min(bound, float(np.prod([float(c) for c in cs])))
    prod = np.ones(1)
    for c in cs:
        reach = np.minimum(c, np.floor(bound / prod * (1 + 1e-12))).astype(np.int64)
        prod, reach = prod[reach > 0], reach[reach > 0]
        at = np.arange(int(reach.sum())) - np.repeat(np.cumsum(reach) - reach, reach) + 1
        prod = np.repeat(prod, reach) * at
    q = n * a * prod ** -z
    return float((q[q > 1] - 1).sum())


def product_spectrum(cs: list[int], most: int = 5_000_000) -> tuple[np.ndarray, np.ndarray]:
    """Integer products of ranks and how many tuples have each: the common-z case without loss."""
    return _spectrum(tuple(sorted(cs)), most)


@functools.lru_cache(maxsize=256)
def _spectrum(cs: tuple[int, ...], most: int) -> tuple[np.ndarray, np.ndarray]:
    if not cs:
        return np.ones(1, np.int64), np.ones(1)
    m, w = _spectrum(cs[:-1], most)
    if len(m) * cs[-1] > 40 * most:
        raise ValueError("product spectrum is too large")
    v, inv = np.unique((m[:, None] * np.arange(1, cs[-1] + 1)[None, :]).ravel(), return_inverse=True)
    return v, np.bincount(inv, np.repeat(w, cs[-1]), len(v))


@dataclass(frozen=True)
class PrefixEstimate:
    k: int
    column: str
    c: int
    t: float
    chunks: float
    runs: float


def tuple_counts(stats: list[ColumnStats], n: float, method: str = "independent_hist", *, width: float = 1e-4, most: int = 10**7, eps: float = 0.01) -> list[float]:
    """Expected distinct prefixes T_1..T_M.

    independent: product of marginals, enumerated.  independent_hist: the same over a log-probability
    histogram.  uniform: closed form of equal probabilities.  sparse: n, only right when every
    probability is far below 1/n.  common: n minus the duplicates of common tuples (rare ones are
    taken to occur once at most), enumerated; common_bounded: the same by pruned generation;
    zipf_common_z: by lattice points under a hyperbola; zipf_product_spectrum: over integer products of
    ranks.  max: the product of cardinalities.
    """
    prefixes = range(1, len(stats) + 1)
    if method == "independent":
        return [float(occupied(np.log(p[p > 0]), n).sum()) for p in _enumerated(stats, most)]
    if method == "independent_hist":
        return [float((occupied(lp, n) * w).sum()) for lp, w in spectra(stats, width)[1:]]
    if method == "uniform":
        out, space = [], 1.0
        for s in stats:
            space *= s.domain
            out.append(space * float(occupied(np.array([-math.log(space)]), n)[0]))
        return out
    if method == "sparse":
        return [float(n) for _ in stats]
    if method == "common":
        return [float(n - np.maximum(n * p - 1, 0).sum()) for p in _enumerated(stats, most)]
    if method == "common_hist":
        return [float(n - (np.maximum(n * np.exp(lp) - 1, 0) * w).sum()) for lp, w in spectra(stats, width)[1:]]
    if method == "common_bounded":
        return [n - common_duplicates_bounded(stats[:k], n) for k in prefixes]
    if method in ("zipf_common_z", "zipf_product_spectrum"):
        zs = {s.z for s in stats}
        if len(zs) != 1 or None in zs:
            raise ValueError("all columns must share one known Zipf exponent")
        z = zs.pop()
        out = []
        for k in prefixes:
            cs, al = [s.domain for s in stats[:k]], [zipf.alpha(s.domain, z) for s in stats[:k]]
            if method == "zipf_common_z":
                out.append(n - lattice_duplicates(al, cs, z, n))
            else:
                m, w = product_spectrum(cs)
                q = n * float(np.prod(al)) * m.astype(float) ** -z
                out.append(float(n - (np.maximum(q - 1, 0) * w).sum()))
        return out
    if method == "max":
        return [float(math.prod(s.domain for s in stats[:k])) for k in prefixes]
    raise ValueError(f"unknown method {method!r}")


def sparse_applies(stats: list[ColumnStats], n: float, eps: float = 0.01) -> bool:
    return n * math.prod(s.max_share for s in stats) < eps


def mean_repeat(p: np.ndarray) -> float:
    """Sum of p / (1 - p); inf for a constant column.  The mean run length only when near uniform."""
    return float((p / (1 - p)).sum()) if (p < 1).all() else math.inf


def mean_run(p: np.ndarray) -> float:
    """Mean run length of independent draws: 1 / (1 - sum p^2)."""
    s = float((p * p).sum())
    return 1 / (1 - s) if s < 1 else math.inf


def repeat_series(p: float, n: int) -> float:
    """The finite sum q p^q (1 - p), q < n, plus n p^n; its limit is p / (1 - p)."""
    q = np.arange(1, n)
    return float((q * p ** q * (1 - p)).sum() + n * p ** n)


def boundary_agreement(prefix: tuple[np.ndarray, np.ndarray], p: np.ndarray, n: float) -> float:
    """Chance that a prefix group's largest value equals the next group's smallest one.

    A group of probability g holds values up to v only with chance (1 - g (1 - F(v)))^n - (1 - g)^n;
    the distributions of the largest and the smallest value are averaged over non-empty groups, and
    neighbouring groups are taken as independent draws.
    """
    lp, w = prefix
    cdf = np.concatenate([[0.0], np.cumsum(p)])
    cdf[-1] = 1.0
    hi, lo = np.zeros(len(p)), np.zeros(len(p))
    total = 0.0
    step = max(1, 2_000_000 // len(cdf))
    for a in range(0, len(lp), step):
        g = np.exp(np.minimum(lp[a:a + step], 0))[:, None]
        weight = w[a:a + step]
        with np.errstate(divide="ignore", over="ignore"):
            up = np.exp(n * np.log1p(-np.minimum(g * (1 - cdf)[None, :], 1)))  # no row above v
            down = np.exp(n * np.log1p(-np.minimum(g * cdf[None, :], 1)))  # no row up to v
        hi += weight @ np.diff(up, axis=1)
        lo += weight @ -np.diff(down, axis=1)
        total += float(weight @ (1 - up[:, 0]))
    return float((hi / total) @ (lo / total)) if total > 0 else 0.0


def estimate(stats: list[ColumnStats], n: float, tuples: str = "independent_hist", correction: str = "none", *, single_share: float = 0.5, width: float = 1e-4) -> list[PrefixEstimate]:
    """Expected T_k, chunks and runs of each column of an order.

    none: chunks = T_k.  mean_repeat: T_k / mu_k once most (k-1)-prefixes are single rows
    (T_{k-1} / n >= single_share); mean_run: the same with 1 / (1 - sum p^2).  collision: each boundary
    between prefixes agrees with chance sum p^2.  boundary: with the chance of :func:`boundary_agreement`.
    """
    t = tuple_counts(stats, n, tuples, width=width)
    specs = spectra(stats, width) if correction == "boundary" else []
    out = []
    for k, (s, tk) in enumerate(zip(stats, t, strict=True)):
        before = t[k - 1] if k else 1.0
        chunks = tk
        if correction in ("mean_repeat", "mean_run"):
            mu = (mean_repeat if correction == "mean_repeat" else mean_run)(s.p)
            if k and before / n >= single_share:
                chunks = tk / mu
        elif correction == "collision":
            chunks = tk - (before - 1) * s.collision
        elif correction == "boundary":
            chunks = tk - (before - 1) * boundary_agreement(specs[k], s.p, n) if k else tk
        elif correction != "none":
            raise ValueError(f"unknown correction {correction!r}")
        out.append(PrefixEstimate(k + 1, s.name, s.domain, tk, chunks, 2 * chunks + s.domain - 2))
    return out


def total_runs(stats: list[ColumnStats], n: float, tuples: str = "independent_hist", correction: str = "none", **kw) -> float:
    return sum(e.runs for e in estimate(stats, n, tuples, correction, **kw))


def max_runs(stats: list[ColumnStats]) -> list[int]:
    """Worst case per column: 2 * product of cardinalities + C - 2 (not capped by n)."""
    return [2 * math.prod(s.domain for s in stats[:k + 1]) + s.domain - 2 for k, s in enumerate(stats)]


def to_frame(spark: SparkSession, rows: list[PrefixEstimate]) -> DataFrame:
    return spark.createDataFrame([(r.k, r.column, r.c, r.t, r.chunks, r.runs) for r in rows], "k int, column string, c long, t_k double, chunks_k double, runs_k double")


# ---- the same methods as plans over marginals (k, code, p), k from 1 ----

def _steps(marginals: DataFrame, k: int) -> DataFrame:
    return marginals.where(F.col("k") == k).select(F.col("p").alias("q"))


def enumerate_frame(marginals: DataFrame, cs: list[int], most: int = 10**7) -> list[DataFrame]:
    """(p) of every tuple of each prefix, by cross joins of broadcast marginals; refuses beyond ``most``."""
    if math.prod(cs) > most:
        raise ValueError(f"more than {most} tuples to enumerate")
    out, cur = [], None
    for k in range(1, len(cs) + 1):
        q = _steps(marginals, k)
        cur = q.select(F.col("q").alias("p")) if cur is None else cur.crossJoin(F.broadcast(q)).select((F.col("p") * F.col("q")).alias("p"))
        out.append(cur)
    return out


def independent_frame(marginals: DataFrame, cs: list[int], n: float) -> DataFrame:
    parts = [p.agg(F.lit(k + 1).alias("k"), F.sum(present(F.col("p"), n)).alias("t_k")) for k, p in enumerate(enumerate_frame(marginals, cs))]
    return _union(parts)


def common_frame(marginals: DataFrame, cs: list[int], n: float) -> DataFrame:
    over = F.lit(float(n)) * F.col("p") - 1
    parts = [p.agg(F.lit(k + 1).alias("k"), (F.lit(float(n)) - F.coalesce(F.sum(F.when(over > 0, over)), F.lit(0.0))).alias("t_k")) for k, p in enumerate(enumerate_frame(marginals, cs))]
    return _union(parts)


def bounded_frame(marginals: DataFrame, peaks: list[float], n: float) -> DataFrame:
    """As common_frame, but a prefix that can no longer lead to a common tuple is dropped before it is extended."""
    parts = []
    for k in range(1, len(peaks) + 1):
        cur = None
        for i in range(1, k + 1):
            rest = math.prod(peaks[i:k])
            q = _steps(marginals, i)
            cur = q.select(F.col("q").alias("p")) if cur is None else cur.crossJoin(F.broadcast(q)).select((F.col("p") * F.col("q")).alias("p"))
            cur = cur.where(F.col("p") * float(n) * rest > 1)
        parts.append(cur.agg(F.lit(k).alias("k"), (F.lit(float(n)) - F.coalesce(F.sum(F.col("p") * float(n) - 1), F.lit(0.0))).alias("t_k")))
    return _union(parts)


def hist_frame(marginals: DataFrame, m: int, n: float, width: float = 1e-4) -> DataFrame:
    spark, parts = marginals.sparkSession, []
    cur = spark.range(1).select(F.lit(0.0).alias("lp"), F.lit(1.0).alias("w"))
    for k in range(1, m + 1):
        cur = logspec.fold_frame(cur, _steps(marginals, k).select(F.col("q").alias("p")), width)
        parts.append(cur.agg(F.lit(k).alias("k"), F.sum(F.col("w") * present(F.least(F.exp("lp"), F.lit(1.0)), n)).alias("t_k")))
    return _union(parts)


def boundary_frame(prefix: DataFrame, marginal: DataFrame, n: float) -> DataFrame:
    """One row (t_prefix, agreement): :func:`boundary_agreement` as a plan over prefix (p) and marginal (code, p)."""
    from pyspark.sql.window import Window

    w = Window.orderBy("code")  # the values of one column
    cdf = marginal.select("code", "p", F.sum("p").over(w).alias("f"))
    x = prefix.select(F.col("p").alias("g")).crossJoin(F.broadcast(cdf))
    power = lambda y: F.exp(F.lit(float(n)) * F.log1p(-F.least(y, F.lit(1 - 1e-15))))
    lower = F.col("f") - F.col("p")
    rest = F.greatest(1 - F.col("f"), F.lit(0.0))
    g = F.col("g")
    hi = power(g * rest) - power(g * (rest + F.col("p")))
    lo = power(g * lower) - power(g * F.col("f"))
    by = x.groupBy("code").agg(F.sum(hi).alias("hi"), F.sum(lo).alias("lo"))
    total = prefix.agg(F.sum(present(F.col("p"), n)).alias("t_prefix"))
    return by.crossJoin(F.broadcast(total)).groupBy("t_prefix").agg((F.sum(F.col("hi") * F.col("lo")) / F.col("t_prefix") / F.col("t_prefix")).alias("agreement"))


def joint_frame(df: DataFrame, cols: list[str], n_from: float, n_to: float) -> DataFrame:
    """(k, t_k): expected distinct prefixes of n_to rows from joint probabilities estimated on n_from rows.

    Works under correlation.  At n_to = n_from it is biased low against the distinct prefixes seen, as
    each of those that occurs once would be missed with chance 1/e.
    """
    parts, cur = [], df.groupBy(*cols).agg(F.count(F.lit(1)).alias("cnt"))
    for k in range(len(cols), 0, -1):
        cur = cur.groupBy(*cols[:k]).agg(F.sum("cnt").alias("cnt"))
        parts.append(cur.agg(F.lit(k).alias("k"), F.sum(present(F.col("cnt") / float(n_from), n_to)).alias("t_k")))
    return _union(parts[::-1])


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out

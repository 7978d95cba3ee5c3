"""The spectrum of prefix probabilities as a histogram over log p.

Folding one column multiplies every prefix probability by every value probability: a convolution
in log p.  Equal (or, with a bin width, near) log probabilities merge, so the work is bins x values per
column instead of the product of all cardinalities.  1 - (1 - p)^N has elasticity at most 1 in p,
so k folds at width d are off by at most exp(k d / 2) - 1, relatively.
"""
from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROOT = (np.zeros(1), np.ones(1))


def compact(lp: np.ndarray, w: np.ndarray, width: float) -> tuple[np.ndarray, np.ndarray]:
    """Merge entries of one bin at their weighted mean."""
    keep = w > 0
    lp, w = lp[keep], w[keep]
    key = np.round(lp / width).astype(np.int64)
    key -= key.min()
    if len(key) and key.max() < 20_000_000:
        total = np.bincount(key, w)
        mean = np.bincount(key, w * lp)
        at = np.flatnonzero(total)
        return mean[at] / total[at], total[at]
    uniq, inv = np.unique(key, return_inverse=True)
    total = np.bincount(inv, w, len(uniq))
    return np.bincount(inv, w * lp, len(uniq)) / total, total


def fold(hist: tuple[np.ndarray, np.ndarray], p: np.ndarray, width: float = 1e-4) -> tuple[np.ndarray, np.ndarray]:
    """The spectrum after one more column with value probabilities ``p``."""
    q = p[p > 0]
    vals, counts = np.unique(np.round(np.log(q), 12), return_counts=True)
    lp, w = hist
    out_lp, out_w = [], []
    step = max(1, 4_000_000 // max(1, len(lp)))
    for a in range(0, len(vals), step):
        out_lp.append((lp[:, None] + vals[None, a:a + step]).ravel())
        out_w.append((w[:, None] * counts[None, a:a + step]).ravel())
    return compact(np.concatenate(out_lp), np.concatenate(out_w), width)


def fold_frame(hist: DataFrame, marginal: DataFrame, width: float = 1e-4) -> DataFrame:
    """The same fold as a plan, for spectra that are too large for the driver: (lp, w) x (p) -> (lp, w)."""
    m = marginal.where("p > 0").groupBy(F.round(F.log("p"), 12).alias("q")).agg(F.count(F.lit(1)).cast("double").alias("c"))
    lp, w = F.col("lp") + F.col("q"), F.col("w") * F.col("c")
    joined = hist.crossJoin(F.broadcast(m)).select(lp.alias("lp"), w.alias("w"))
    return joined.groupBy(F.round(F.col("lp") / width).cast("long").alias("bin")).agg(
        (F.sum(F.col("lp") * F.col("w")) / F.sum("w")).alias("lp"), F.sum("w").alias("w")).select("lp", "w")

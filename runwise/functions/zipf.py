"""Zipf analysis: normaliser, bound of common values, partial sums, duplicates, distinct values.

For value j of C with exponent z: p_j = alpha j^-z.  With N rows, values up to
min(C, floor(beta)), beta = (N alpha)^(1/z), are common (N p >= 1).
"""
from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def alpha(c: int, z: float) -> float:
    return 1.0 / float(np.sum(np.arange(1, c + 1, dtype=np.float64) ** -z))


def pmf(c: int, z: float) -> np.ndarray:
    w = np.arange(1, c + 1, dtype=np.float64) ** -z
    return w / w.sum()


def beta(n: float, alphas: list[float], z: float) -> float:
    """Bound of the product of the ranks of a common tuple; for z = 0 all tuples or none are common."""
    x = n * float(np.prod(alphas))
    if z == 0:
        return float("inf") if x >= 1 else 0.0
    return x ** (1.0 / z)


def single(n: float, c: int, z: float) -> dict[str, float]:
    """alpha, beta, s, r, D and T of one column."""
    a = alpha(c, z)
    b = beta(n, [a], z)
    m = int(min(c, np.floor(b))) if np.isfinite(b) else c
    w = np.arange(1, c + 1, dtype=np.float64) ** -z
    s, r = float(w[:m].sum()), float(w[m:].sum())
    return {"alpha": a, "beta": b, "m": m, "s": s, "r": r, "d": n * a * s - m, "t": m + n * a * r}


def pmf_frame(spark: SparkSession, c: int, z: float) -> DataFrame:
    """(j, p) of one column, for any C: values are made and normalised on the executors."""
    w = spark.range(1, c + 1).select(F.col("id").alias("j"), F.pow(F.col("id").cast("double"), F.lit(-float(z))).alias("w"))
    total = w.agg(F.sum("w").alias("total"))
    return w.crossJoin(F.broadcast(total)).select("j", (F.col("w") / F.col("total")).alias("p"))


def curves(spark: SparkSession, n: float, cs: list[int], zs: list[float]) -> DataFrame:
    """(c, z, alpha, beta, s, r, d, t) over a grid, with the signs of the steps along c and along z.

    beta is null for z = 0.  ``d_alpha_c`` ... are the differences to the next smaller c at the same z; ``d_t_z`` to
    the next smaller z at the same c.
    """
    from pyspark.sql.window import Window

    grid = spark.range(1).select(F.explode(F.lit([int(c) for c in cs])).alias("c")).select("c", F.explode(F.lit([float(z) for z in zs])).alias("z"))
    w = grid.select("c", "z", F.explode(F.sequence(F.lit(1), F.col("c"))).alias("j")).withColumn("w", F.pow(F.col("j").cast("double"), -F.col("z")))
    tot = w.groupBy("c", "z").agg(F.sum("w").alias("total"))
    a = tot.select("c", "z", (1 / F.col("total")).alias("alpha"))
    x = F.lit(float(n)) * F.col("alpha")
    a = a.withColumn("beta", F.when(F.col("z") > 0, F.pow(x, 1 / F.when(F.col("z") > 0, F.col("z")))))
    m = F.when(F.col("beta").isNull(), F.when(x >= 1, F.col("c")).otherwise(0)).when(F.col("beta") >= F.col("c"), F.col("c")).otherwise(F.floor("beta")).cast("long")
    a = a.withColumn("m", m)
    parts = w.join(F.broadcast(a), ["c", "z"]).groupBy("c", "z", "alpha", "beta", "m").agg(
        F.coalesce(F.sum(F.when(F.col("j") <= F.col("m"), F.col("w"))), F.lit(0.0)).alias("s"), F.coalesce(F.sum(F.when(F.col("j") > F.col("m"), F.col("w"))), F.lit(0.0)).alias("r"))
    out = parts.withColumn("d", x * F.col("s") - F.col("m")).withColumn("t", F.col("m") + x * F.col("r"))
    by_c, by_z = Window.partitionBy("z").orderBy("c"), Window.partitionBy("c").orderBy("z")
    step = lambda col, w: F.col(col) - F.lag(col).over(w)
    return out.select("*", step("alpha", by_c).alias("d_alpha_c"), step("beta", by_c).alias("d_beta_c"), step("d", by_c).alias("d_d_c"), step("t", by_c).alias("d_t_c"),
                      step("alpha", by_z).alias("d_alpha_z"), step("beta", by_z).alias("d_beta_z"), step("d", by_z).alias("d_d_z"), step("t", by_z).alias("d_t_z"))


def fit_mle(counts: np.ndarray, steps: int = 50) -> float:
    """Maximum-likelihood exponent of ranked counts; needs only sum f and sum f ln rank."""
    f = np.sort(np.asarray(counts, float))[::-1]
    ln = np.log(np.arange(1, len(f) + 1))
    return fit_sums(float(f.sum()), float((f * ln).sum()), len(f), steps)


def _moments(z: float, c: int, block: int = 1 << 20) -> tuple[float, float, float]:
    """Sums of w, w ln j and w ln^2 j over the ranks j = 1 .. c, for w = j^-z; ranks are made block by block."""
    out = np.zeros(3)
    for lo in range(1, c + 1, block):
        ln = np.log(np.arange(lo, min(lo + block, c + 1)))
        w = np.exp(-z * ln)
        out += w.sum(), (w * ln).sum(), (w * ln * ln).sum()
    return tuple(out)


def fit_sums(total: float, weighted: float, c: int, steps: int = 50) -> float:
    """Maximum-likelihood exponent of c ranked values from sum f (total) and sum f ln rank (weighted)."""
    if c < 2:
        return 0.0
    target = weighted / total
    z = 1.0
    for _ in range(steps):
        w, first, second = _moments(z, c)
        mean = first / w
        var = second / w - mean * mean
        if var <= 0:
            break
        new = min(max(z + (mean - target) / var, 0.0), 20.0)
        if abs(new - z) < 1e-12:
            break
        z = new
    return float(z)

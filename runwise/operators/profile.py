"""Column profiles: cardinality, value frequencies, skew measures."""
from __future__ import annotations

import itertools
import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.functions.zipf import fit_sums


def values(df: DataFrame, cols: list[str]) -> DataFrame:
    """(column, value, cnt): all columns in one scan and one shuffle; counts combine before it."""
    flat = df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("value")) for c in cols])).alias("x"))
    return flat.groupBy("x.column", "x.value").agg(F.count(F.lit(1)).alias("cnt")).select("column", "value", "cnt")


def columns(df: DataFrame, cols: list[str]) -> DataFrame:
    """(column, n, c, sum_p2, entropy, max_share) of each column."""
    v = values(df, cols)
    tot = v.groupBy("column").agg(F.sum("cnt").alias("n"))
    p = F.col("cnt") / F.col("n")
    return v.join(F.broadcast(tot), "column").groupBy("column", "n").agg(
        F.count(F.lit(1)).alias("c"), F.sum(p * p).alias("sum_p2"), (-F.sum(p * F.log(p))).alias("entropy"), F.max(p).alias("max_share"))


def ranked(df: DataFrame, cols: list[str]) -> DataFrame:
    """(column, cnt, rnk): frequencies by falling rank.  Windows run over distinct values."""
    w = Window.partitionBy("column").orderBy(F.desc("cnt"), "value")
    return values(df, cols).withColumn("rnk", F.row_number().over(w)).select("column", "value", "cnt", "rnk")


def zipf_regression(df: DataFrame, cols: list[str]) -> DataFrame:
    """(column, z): minus the slope of log frequency on log rank."""
    r = ranked(df, cols)
    return r.groupBy("column").agg((-F.regr_slope(F.log("cnt"), F.log("rnk"))).alias("z"))


def zipf_mle(df: DataFrame, col: str, block: int = 1 << 16) -> float:
    """Maximum-likelihood exponent from sum f, sum f ln rank and the number of values, over all values; Newton steps on the driver.

    Values of one frequency stand at neighbouring ranks, so a sum of ln rank over them is a difference of log gammas: only
    frequencies of frequencies are ranked, in blocks of frequencies.
    """
    freq = df.groupBy(col).agg(F.count(F.lit(1)).alias("cnt"))
    fof = freq.groupBy("cnt").agg(F.count(F.lit(1)).alias("m")).orderBy(F.desc("cnt"))
    total = weighted = 0.0
    c = 0
    rows = fof.toLocalIterator()
    while part := list(itertools.islice(rows, block)):
        f, m = np.array([r.cnt for r in part], float), np.array([r.m for r in part], np.int64)
        at = c + np.concatenate([[0], np.cumsum(m)])
        lg = np.array([math.lgamma(x + 1) for x in at.tolist()])
        total += float((f * m).sum())
        weighted += float((f * np.diff(lg)).sum())
        c = int(at[-1])
    return fit_sums(total, weighted, c)

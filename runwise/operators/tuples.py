"""Rare and common tuples: classes, and a test of the conjecture that rare tuples occur once."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def marginals(df: DataFrame, cols: list[str]) -> DataFrame:
    """(k, column, value, p): empirical probabilities of each column's values, the value as text."""
    from runwise.operators.profile import values

    v = values(df, cols)
    tot = v.groupBy("column").agg(F.sum("cnt").alias("n"))
    k = F.array_position(F.lit(list(cols)), F.col("column")).cast("int")
    return v.join(F.broadcast(tot), "column").select(k.alias("k"), "column", "value", (F.col("cnt") / F.col("n")).alias("p"))


def with_probability(df: DataFrame, cols: list[str], p: str = "independent") -> DataFrame:
    """(cols..., cnt, n, p) of each distinct tuple; p from the product of marginals or from its own frequency."""
    t = df.groupBy(*cols).agg(F.count(F.lit(1)).alias("cnt"))
    n = t.agg(F.sum("cnt").alias("n"))
    t = t.crossJoin(F.broadcast(n))
    if p == "empirical":
        return t.withColumn("p", F.col("cnt") / F.col("n"))
    prob: Column = F.lit(1.0)
    for i, c in enumerate(cols):
        m = df.groupBy(F.col(c).alias(f"m{i}")).agg(F.count(F.lit(1)).alias(f"f{i}"))
        t = t.join(m, F.col(c).eqNullSafe(F.col(f"m{i}"))).drop(f"m{i}")
        prob = prob * F.col(f"f{i}") / F.col("n")
    return t.withColumn("p", prob).drop(*[f"f{i}" for i in range(len(cols))])


def classify(df: DataFrame, cols: list[str], p: str = "independent") -> DataFrame:
    """(class, tuples, rows): a tuple is rare when n p < 1, else common."""
    t = with_probability(df, cols, p)
    cls = F.when(F.col("p") * F.col("n") < 1 - 1e-9, "rare").otherwise("common")
    return t.groupBy(cls.alias("class")).agg(F.count(F.lit(1)).alias("tuples"), F.sum("cnt").alias("rows"))


def rare_multiplicity(df: DataFrame, cols: list[str]) -> DataFrame:
    """(cnt, tuples): how often the rare tuples that are present occur.  The conjecture says always once."""
    t = with_probability(df, cols)
    return t.where(F.col("p") * F.col("n") < 1 - 1e-9).groupBy("cnt").agg(F.count(F.lit(1)).alias("tuples"))

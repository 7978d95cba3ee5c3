"""Order-preserving rank codes of column values."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.operators.rows import with_positions

#: Up to so many distinct values are ranked in one task; more are ranked by range partitions.
ONE_TASK = 1_000_000


def rank_codes(df: DataFrame, cols: list[str], by: str = "value", null_policy: str = "own") -> DataFrame:
    """(column, value, code, cnt): 1-based rank of every distinct value, the value as text.

    ``by``: value, or frequency (most frequent first, ties by value).  Nulls sort first; with
    null_policy "none" they get no code.  NaN is one value and sorts last, -0.0 equals 0.0.
    """
    out = None
    for c in cols:
        freq = df.groupBy(_plain(df, c).alias("v")).agg(F.count(F.lit(1)).alias("cnt"))
        if null_policy == "none":
            freq = freq.where(F.col("v").isNotNull())
        keys = [F.col("v").asc_nulls_first()] if by == "value" else [F.col("cnt").desc(), F.col("v").asc_nulls_first()]
        if freq.limit(ONE_TASK + 1).count() > ONE_TASK:
            coded = with_positions(freq, keys).withColumn("code", F.col("pos") + 1)
        else:
            coded = freq.withColumn("code", F.row_number().over(Window.orderBy(*keys)).cast("long"))
        part = coded.select(F.lit(c).alias("column"), F.col("v").cast("string").alias("value"), "code", "cnt")
        out = part if out is None else out.unionByName(part)
    return out


def _plain(df: DataFrame, c: str):
    kind = dict(df.dtypes)[c]
    return F.when(F.col(c) == 0, F.lit(0).cast(kind)).otherwise(F.col(c)) if kind in ("double", "float") else F.col(c)


def apply_codes(df: DataFrame, codes: DataFrame, cols: list[str], broadcast_rows: int = 2_000_000) -> DataFrame:
    """``df`` with each of ``cols`` replaced by its code; dictionaries are broadcast below a checked size."""
    for c in cols:
        d = codes.where(F.col("column") == c).select(F.col("value").alias("__v"), F.col("code").alias("__code"))
        if d.limit(broadcast_rows + 1).count() <= broadcast_rows:
            d = F.broadcast(d)
        df = df.join(d, _plain(df, c).cast("string").eqNullSafe(F.col("__v")), "left").withColumn(c, F.col("__code")).drop("__v", "__code")
    return df

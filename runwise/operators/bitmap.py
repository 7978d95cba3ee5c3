"""Bitmap indexes: logical matrix, dense buckets, run-length form, and predicates answered from them."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Row positions of an interval bucket in overlap joins.
BUCKET = 1 << 16


def matrix(df: DataFrame, rid: str, col: str, values: list) -> DataFrame:
    """One 0/1 column b_<value> per value: for display."""
    return df.select(rid, col, *[F.when(F.col(col).eqNullSafe(F.lit(v)), 1).otherwise(0).alias(f"b_{v}") for v in values])


def dense(df: DataFrame, pos: str, col: str) -> DataFrame:
    """(value, bucket, bits): 32,768 positions per bucket as binary; ``pos`` is 0-based."""
    p = F.col(pos) + 1  # the bitmap functions count from 1
    return df.groupBy(F.col(col).alias("value"), F.bitmap_bucket_number(p).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(p)).alias("bits"))


def count_bits(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    """(runs): brute force over every bit of every bitmap; for tests and small tables only."""
    from pyspark.sql.window import Window

    rows = df.select(F.row_number().over(Window.orderBy(*keys)).alias("rn"), F.col(col).alias("x"))
    vals = df.select(F.col(col).alias("v")).distinct()
    bits = rows.crossJoin(F.broadcast(vals)).select("v", "rn", (F.col("x") == F.col("v")).cast("int").alias("bit"))
    flips = F.lag("bit").over(Window.partitionBy("v").orderBy("rn"))
    return bits.withColumn("prev", flips).agg(F.sum(F.when(F.col("prev").isNull() | (F.col("prev") != F.col("bit")), 1).otherwise(0)).alias("runs"))


def save(chunks: DataFrame, path: str) -> None:
    """Write a run-length index (chunk rows), one folder per column."""
    chunks.write.mode("overwrite").partitionBy("column").parquet(path)


def load(spark, path: str) -> DataFrame:
    df = spark.read.option("basePath", path).parquet(path)
    return df.select(F.col("column").cast("string").alias("column"), *[c for c in df.columns if c != "column"])


def select_rows(chunks: DataFrame, column: str, where: Column) -> DataFrame:
    """(start, len) of the rows whose ``column`` satisfies ``where``, a condition over its value (as text).

    Values of one column never share a row, so IN and ranges are plain unions.
    """
    return chunks.where((F.col("column") == column) & where).select("start", "len")


def both(a: DataFrame, b: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """Rows in both interval lists: an equi-join on buckets, then the overlap within the bucket."""

    def cut(x: DataFrame, s: str, e: str) -> DataFrame:
        last = F.floor((F.col("start") + F.col("len") - 1) / bucket)
        y = x.select("start", (F.col("start") + F.col("len")).alias("end"), F.explode(F.sequence(F.floor(F.col("start") / bucket), last)).alias("bkt"))
        return y.select("bkt", F.greatest("start", F.col("bkt") * bucket).alias(s), F.least("end", (F.col("bkt") + 1) * bucket).alias(e))

    j = cut(a, "s1", "e1").join(cut(b, "s2", "e2"), "bkt")
    lo, hi = F.greatest("s1", "s2"), F.least("e1", "e2")
    return j.where(lo < hi).select(lo.alias("start"), (hi - lo).alias("len"))


def negate(a: DataFrame, n: int, bucket: int = BUCKET) -> DataFrame:
    """Rows of 0..n-1 outside the (disjoint) intervals: gaps, bucket by bucket."""
    from pyspark.sql.window import Window

    spark = a.sparkSession
    last = F.floor((F.col("start") + F.col("len") - 1) / bucket)
    y = a.select("start", (F.col("start") + F.col("len")).alias("end"), F.explode(F.sequence(F.floor(F.col("start") / bucket), last)).alias("bkt"))
    y = y.select("bkt", F.greatest("start", F.col("bkt") * bucket).alias("s"), F.least("end", (F.col("bkt") + 1) * bucket).alias("e"))
    ends = spark.range(0, -(-n // bucket)).select(F.col("id").alias("bkt"), F.explode(F.array(F.col("id") * bucket, F.least((F.col("id") + 1) * bucket, F.lit(n)))).alias("s")).withColumn("e", F.col("s"))
    w = Window.partitionBy("bkt").orderBy("s", "e")
    gaps = y.unionByName(ends).withColumn("to", F.lead("s").over(w))
    return gaps.where(F.col("to") > F.col("e")).select(F.col("e").alias("start"), (F.col("to") - F.col("e")).alias("len"))


def either(a: DataFrame, b: DataFrame, n: int) -> DataFrame:
    """Rows in at least one list: not (not a and not b)."""
    return negate(both(negate(a, n), negate(b, n)), n)


def count(rows: DataFrame) -> DataFrame:
    return rows.agg(F.coalesce(F.sum("len"), F.lit(0)).cast("long").alias("n_rows"))


def dense_count(bits: DataFrame, where: Column) -> DataFrame:
    """Rows of the values that satisfy ``where``: OR of dense buckets, then a bit count."""
    merged = bits.where(where).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return merged.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).cast("long").alias("n_rows"))


def dense_both_count(a: DataFrame, wa: Column, b: DataFrame, wb: Column) -> DataFrame:
    """Rows that satisfy both predicates: AND of the two dense bitmaps, bucket by bucket."""
    x = a.where(wa).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits")).unionByName(b.where(wb).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits")))
    two = x.groupBy("bucket").agg(F.count(F.lit(1)).alias("m"), F.bitmap_and_agg("bits").alias("bits")).where("m = 2")
    return two.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).cast("long").alias("n_rows"))

"""Index and column sizes from chunks; no bit is ever materialised.

``chunks`` are rows (column, value, start, len) of :func:`runwise.operators.chunks.list_chunks`.
"""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CONTAINER = 1 << 16


def uncompressed(n: int, cardinalities: dict[str, int], spark) -> DataFrame:
    """(column, bytes): C bitmaps of n bits."""
    return spark.createDataFrame([(c, (k * n + 7) // 8) for c, k in cardinalities.items()], "column string, bytes long")


def run_bytes(chunks: DataFrame, counter_bytes: int = 4) -> DataFrame:
    """(column, runs, bytes): one counter per run of 0s or 1s, by the identity 2 chunks + C - 2."""
    c = chunks.groupBy("column").agg(F.count(F.lit(1)).alias("k"), F.count_distinct(F.coalesce("value", F.lit("\0"))).alias("c"))
    runs = F.col("k") * 2 + F.col("c") - 2
    return c.select("column", runs.alias("runs"), (runs * counter_bytes).alias("bytes"))


def column_bytes(chunks: DataFrame, value_bytes: int = 4, length_bytes: int = 4) -> DataFrame:
    """(column, bytes): the column itself as (value, length) pairs."""
    return chunks.groupBy("column").agg((F.count(F.lit(1)) * (value_bytes + length_bytes)).alias("bytes"))


def word_aligned(chunks: DataFrame, n: int, group: int = 31, word_bytes: int = 4) -> DataFrame:
    """(column, literals, ones, zeros, bytes) of a word-aligned code: groups of 31 bits, literal and fill words.

    Per bitmap: groups that are partly set are literal words (chunks may share one), each stretch of full
    groups is one fill word, each stretch of empty groups is one fill word.  Stretches of empty
    groups are found by counting where an occupied stretch begins whose previous group is not occupied:
    hash aggregates only, so a value with most of the chunks is no hot spot.
    """
    end = F.col("start") + F.col("len")
    g0, g1 = F.floor(F.col("start") / group), F.floor((end - 1) / group)
    full0 = F.ceil(F.col("start") / group)
    full1 = F.floor(end / group)  # full groups: full0 .. full1 - 1
    base = chunks.select("column", "value", g0.cast("long").alias("g0"), g1.cast("long").alias("g1"), full0.cast("long").alias("f0"), full1.cast("long").alias("f1"))
    lit = F.array_distinct(F.filter(F.array(F.when((F.col("g0") < F.col("f0")) | (F.col("f1") <= F.col("g0")), F.col("g0")), F.when((F.col("f1") <= F.col("g1")), F.col("g1"))), lambda x: x.isNotNull()))
    literal = base.select("column", "value", F.explode(lit).alias("a")).distinct().withColumn("b", F.col("a"))
    fill = base.where("f1 > f0").select("column", "value", F.col("f0").alias("a"), (F.col("f1") - 1).alias("b"))
    marked = literal.withColumn("fill", F.lit(0)).unionByName(fill.withColumn("fill", F.lit(1)))
    # an interval's first group, and the group after each interval's last, meet where intervals touch
    marks = marked.select("column", "value", F.explode(F.array(F.struct(F.col("a").alias("g"), F.lit(1).alias("opens"), F.lit(0).alias("closes")), F.struct((F.col("b") + 1).alias("g"), F.lit(0).alias("opens"), F.lit(1).alias("closes")))).alias("x"))
    met = marks.groupBy("column", "value", "x.g").agg(F.max("x.opens").alias("o"), F.max("x.closes").alias("c"))
    groups = -(-n // group)
    per = met.groupBy("column", "value").agg(
        F.sum(F.when((F.col("o") == 1) & (F.col("c") == 0), 1).otherwise(0)).alias("stretches"),
        F.max(F.when((F.col("o") == 1) & (F.col("g") == 0), 1).otherwise(0)).alias("at_start"), F.max(F.when((F.col("c") == 1) & (F.col("g") == groups), 1).otherwise(0)).alias("at_end"))
    zeros = per.groupBy("column").agg(F.sum(F.col("stretches") + 1 - F.col("at_start") - F.col("at_end")).alias("zeros"))
    words = marked.groupBy("column").agg(F.sum(1 - F.col("fill")).alias("literals"), F.sum("fill").alias("ones"))
    return words.join(zeros, "column").select("column", "literals", "ones", "zeros", ((F.col("literals") + F.col("ones") + F.col("zeros")) * word_bytes).alias("bytes"))


def containers(chunks: DataFrame, size: int = CONTAINER) -> DataFrame:
    """(column, bytes): blocks of 65,536 rows, each as positions (2 bytes), bits (8 KiB) or runs (4 bytes), whichever is least."""
    last = F.floor((F.col("start") + F.col("len") - 1) / size)
    x = chunks.select("column", "value", "start", (F.col("start") + F.col("len")).alias("end"), F.explode(F.sequence(F.floor(F.col("start") / size), last)).alias("block"))
    x = x.select("column", "value", "block", (F.least("end", (F.col("block") + 1) * size) - F.greatest("start", F.col("block") * size)).alias("bits"))
    per = x.groupBy("column", "value", "block").agg(F.sum("bits").alias("card"), F.count(F.lit(1)).alias("runs"))
    cost = F.least(F.col("card") * 2, F.lit(size // 8), F.col("runs") * 4 + 2) + 4
    return per.groupBy("column").agg(F.sum(cost).cast("long").alias("bytes"))


def total(sizes: DataFrame) -> DataFrame:
    return sizes.agg(F.sum("bytes").cast("long").alias("bytes"))


def file_bytes(spark, path: str) -> DataFrame:
    """(files, bytes) of the data files under a path, in any store that Spark reads."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(path).select("path", "length").agg(
        F.count(F.lit(1)).alias("files"), F.sum("length").alias("bytes"))

"""Row orders at scale: range partitions, order within them, global positions by prefix sums."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.session import materialize


def partitions_of(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def lexicographic(df: DataFrame, keys: list[str | Column], partitions: int | None = None) -> DataFrame:
    """Rows sorted by ``keys`` over range partitions of the whole key, so that few leading values do no harm."""
    keys = [F.col(k).asc_nulls_first() if isinstance(k, str) else k for k in keys]
    return df.repartitionByRange(partitions or partitions_of(df), *keys).sortWithinPartitions(*keys)


def with_positions(df: DataFrame, keys: list[str | Column], partitions: int | None = None) -> DataFrame:
    """``df`` with ``pos``, its 0-based place in the sort; no window over all rows.

    The sorted rows are written once with partition and local index; the sums of the partition
    sizes (one row per partition) give the offsets.
    """
    mid = F.monotonically_increasing_id()
    tagged = lexicographic(df, keys, partitions).withColumn("__mid", mid)
    tagged = tagged.withColumn("__pid", F.shiftright("__mid", 33)).withColumn("__idx", F.col("__mid").bitwiseAND(F.lit((1 << 33) - 1))).drop("__mid")
    tagged = materialize(tagged, "positions")
    sizes = sorted((r["__pid"], r["count"]) for r in tagged.groupBy("__pid").count().collect())
    offsets, at = [], 0
    for pid, n in sizes:
        offsets.append((pid, at))
        at += n
    if not offsets:
        return tagged.withColumn("pos", F.col("__idx")).drop("__pid", "__idx")
    table = F.broadcast(df.sparkSession.createDataFrame(offsets, "__pid long, __off long"))
    return tagged.join(table, "__pid").withColumn("pos", F.col("__off") + F.col("__idx")).drop("__pid", "__idx", "__off")


def reflected_keys(df: DataFrame, cols: list[str]) -> tuple[DataFrame, list[str]]:
    """Keys of the reflected order: a column runs up or down by the parity of its prefix's ordinal.

    ``cols`` hold 1-based codes.  Neighbouring prefix groups then meet in the same end of the next
    column.  The ordinal of a prefix is its mixed-radix number in reflected digits.
    """
    sizes = df.agg(*[F.max(c).alias(c) for c in cols]).first()
    out, parity, keys = df, None, []
    for i, c in enumerate(cols):
        digit = F.col(c) - 1
        if parity is not None:
            digit = F.when(F.col(parity) == 1, F.lit(sizes[c]) - 1 - digit).otherwise(digit)
        key = f"__r{i}"
        out = out.withColumn(key, digit)
        # parity of ordinal = ordinal_before * size + digit
        own = F.col(key) if parity is None else F.col(parity) * F.lit(sizes[c]) + F.col(key)
        par = f"__p{i}"
        out = out.withColumn(par, F.pmod(own, F.lit(2)))
        parity = par
        keys.append(key)
    return out.drop(*[f"__p{i}" for i in range(len(cols))]), keys

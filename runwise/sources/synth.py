"""Zipf columns: from row ids by hashing, reproducible in SQL."""
from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from runwise.functions.zipf import pmf

SPACE = 1 << 32


def thresholds(c: int, z: float) -> list[int]:
    """Ends of the values' parts of 0 .. 2^32 - 1."""
    t = [int(x) for x in np.floor(np.cumsum(pmf(c, z)) * SPACE)]
    t[-1] = SPACE
    return t


def draw(key: Column, salt: str) -> Column:
    """A number in 0 .. 2^32 - 1 from the first 8 hex digits of md5(key:salt); 0 for a null key, so that lookups need no null checks."""
    return F.coalesce(F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(f":{salt}"))), 1, 8), 16, 10).cast("long"), F.lit(0).cast("long"))


#: Cells of the lookup tables of inverse distributions.
CELLS = 4096
#: Comparisons that are written out; more thresholds in a cell are counted by a filter.
FEW = 8


def _constant(values, kind: str) -> Column:
    """An array as one literal text, which the optimizer turns into an array once; an element each would be a call each to the JVM."""
    return F.split(F.lit(",".join(str(int(v)) for v in values)), ",").cast(f"array<{kind}>")


def _first(u: Column, c: int, z: float) -> Column:
    """Number of thresholds at or below the start of u's cell."""
    width = SPACE // CELLS
    return F.get(_constant(np.searchsorted(thresholds(c, z), np.arange(CELLS) * width, "right"), "int"), F.shiftright(u, width.bit_length() - 1).cast("int"))


def _code(u: Column, first: Column, c: int, z: float) -> Column:
    """The value whose part holds u: as many comparisons as a cell can hold thresholds."""
    t, width = thresholds(c, z), SPACE // CELLS
    starts = np.arange(CELLS) * width
    most = int((np.searchsorted(t, starts + width - 1, "right") - np.searchsorted(t, starts, "right")).max())
    beyond = _constant(t + [SPACE] * most, "bigint")
    if most > FEW:
        return (first + 1 + F.size(F.filter(F.slice(beyond, first + 1, F.lit(most)), lambda x: x <= u))).cast("int")
    return sum(((F.get(beyond, first + k) <= u).cast("int") for k in range(most)), first + 1).cast("int")


def _coded(rows: DataFrame, draws: list[Column], specs: list[tuple[int, float]]) -> DataFrame:
    """Codes in three steps, each over columns of the one before, so that nothing is computed twice."""
    m = range(len(specs))
    rows = rows.select("id", *[draws[i].alias(f"u{i}") for i in m])
    rows = rows.select("id", *[f"u{i}" for i in m], *[_first(F.col(f"u{i}"), *specs[i]).alias(f"f{i}") for i in m])
    return rows.select("id", *[_code(F.col(f"u{i}"), F.col(f"f{i}"), *specs[i]).alias(f"c{i + 1}") for i in m])


def derived(df: DataFrame, key: str, specs: list[tuple[int, float]], salt: str = "c") -> DataFrame:
    """(id, c1..cM): Zipf columns of the given (C, z), independent, from a unique key."""
    return _coded(df.select(F.col(key).alias("id")), [draw(F.col("id"), f"{salt}{i + 1}") for i in range(len(specs))], specs)


def derived_sql(table: str, key: str, specs: list[tuple[int, float]], salt: str = "c") -> str:
    """The same as a SQL select."""
    cols = ", ".join(
        f"(SELECT count(*) + 1 FROM (SELECT unnest([{', '.join(str(t) for t in thresholds(c, z))}]::BIGINT[]) AS t) q WHERE q.t <= x.u{i + 1})::INTEGER AS c{i + 1}" for i, (c, z) in enumerate(specs))
    us = ", ".join(f"cast('0x' || substr(md5({key}::VARCHAR || ':{salt}{i + 1}'), 1, 8) AS BIGINT) AS u{i + 1}" for i in range(len(specs)))
    return f"SELECT id, {cols} FROM (SELECT {key} AS id, {us} FROM {table}) x"


def zipf_table(spark: SparkSession, n: int, specs: list[tuple[int, float]], seed: int = 1, partitions: int | None = None) -> DataFrame:
    """(id, c1..cM) of any number of rows, made on the executors from hashed row ids."""
    base = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    return _coded(base, [F.xxhash64(F.col("id"), F.lit(seed), F.lit(i)).bitwiseAND(F.lit(SPACE - 1)) for i in range(len(specs))], specs)

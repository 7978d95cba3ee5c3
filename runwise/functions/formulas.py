"""The formulas as Column expressions (code-generated, no Python per row)."""
from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def present(p: Column, n) -> Column:
    """Chance that a value of probability p occurs in n rows: 1 - (1 - p)^n, exact for tiny p."""
    n = F.lit(n).cast("double") if not isinstance(n, Column) else n.cast("double")
    return F.when(p >= 1, F.lit(1.0)).otherwise(-F.expm1(n * F.log1p(-p)))


def expected_distinct(space: Column, n) -> Column:
    """Expected distinct tuples of n rows over ``space`` equally likely ones."""
    return space * present(F.lit(1.0) / space, n)


def runs_from_chunks(chunks: Column, c: Column, first_null: Column | None = None, last_null: Column | None = None) -> Column:
    """Bit runs over c bitmaps of a column with so many chunks: 2 chunks + c - 2.

    It is an identity when ``chunks`` are the actual ones; a domain value without rows is an
    all-zero bitmap and adds its one run.  Where nulls own no bitmap, ``chunks`` counts the others
    and an end that is null takes nothing off.
    """
    off = F.lit(2)
    for end in (first_null, last_null):
        if end is not None:
            off = off - F.when(end, 1).otherwise(0)
    return chunks * 2 + c - off


def mean_repeat(p: Column) -> Column:
    """Summand of the mean-repeat factor: p / (1 - p).  Its sum is the mean run length only for near-uniform columns."""
    return p / (F.lit(1.0) - p)


def error_pct(actual: Column, expected: Column) -> Column:
    return (actual - expected) * 100.0 / expected


SQL_FUNCTIONS = {
    "rw_runs": "CREATE OR REPLACE TEMPORARY FUNCTION rw_runs(chunks DOUBLE, c DOUBLE) RETURNS DOUBLE RETURN 2 * chunks + c - 2",
    "rw_expected_distinct": "CREATE OR REPLACE TEMPORARY FUNCTION rw_expected_distinct(space DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN CASE WHEN space <= 1 THEN space ELSE -expm1(n * log1p(-1 / space)) * space END",
    "rw_mu": "CREATE OR REPLACE TEMPORARY FUNCTION rw_mu(p DOUBLE) RETURNS DOUBLE RETURN p / (1 - p)",
}


def register_sql(spark) -> None:
    """Make the formulas callable from SQL; they inline into the plan."""
    for text in SQL_FUNCTIONS.values():
        spark.sql(text)

"""Column statistics that the estimators take: a probability per value, in sort order."""
from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runwise.functions import zipf
from runwise.session import materialize


@dataclass(frozen=True)
class ColumnStats:
    """Probabilities of a column's values in sort order.  ``domain`` counts possible values (>= len(p))."""

    name: str
    p: np.ndarray
    domain: int
    z: float | None = None

    @property
    def c(self) -> int:
        return self.domain

    @property
    def collision(self) -> float:
        return float((self.p ** 2).sum())

    @property
    def entropy(self) -> float:
        q = self.p[self.p > 0]
        return float(-(q * np.log(q)).sum())

    @property
    def max_share(self) -> float:
        return float(self.p.max()) if len(self.p) else 0.0


def uniform(name: str, c: int) -> ColumnStats:
    return ColumnStats(name, np.full(c, 1.0 / c), c, 0.0)


def zipf_column(name: str, c: int, z: float) -> ColumnStats:
    return ColumnStats(name, zipf.pmf(c, z), c, z)


def empirical(name: str, counts, domain: int | None = None) -> ColumnStats:
    f = np.asarray(counts, float)
    return ColumnStats(name, f / f.sum() if f.sum() else f, domain or len(f), None)


def with_fitted_z(s: ColumnStats) -> ColumnStats:
    return ColumnStats(s.name, s.p, s.domain, zipf.fit_mle(s.p * 1e6)) if s.z is None else s


def _binned(freq: DataFrame, bins: int) -> np.ndarray:
    """Counts of all values of freq (v, cnt), range by range in value order and by rising count within a range."""
    placed = materialize(freq.orderBy(F.col("v").asc_nulls_first()).select("cnt", F.monotonically_increasing_id().alias("at")), "stats-order")
    part = F.shiftright("at", 33)  # such an id is a partition's number, then the row's place in it
    sizes = {r.part: r.m for r in placed.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("m")).collect()}
    firsts = [(k, sum(m for j, m in sizes.items() if j < k)) for k in sorted(sizes)]
    first = F.broadcast(placed.sparkSession.createDataFrame(firsts, "part long, first long"))
    rank = F.col("first") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    ranges = placed.withColumn("part", part).join(first, "part").select("cnt", F.floor(rank * bins / F.lit(sum(sizes.values()))).alias("bin"))
    rows = ranges.groupBy("bin", "cnt").agg(F.count(F.lit(1)).alias("m")).orderBy("bin", "cnt").toPandas()
    return np.repeat(rows["cnt"].to_numpy(float), rows["m"].to_numpy(np.int64))


def from_frame(df: DataFrame, cols: list[str], max_dict: int = 1_000_000, bins: int = 4096) -> tuple[int, list[ColumnStats]]:
    """(rows, statistics) of a table: one aggregation per column, combined before the shuffle.

    Only dictionaries of at most ``max_dict`` values come to the driver.  A larger one is first reduced
    on the executors to the frequencies of frequencies of ``bins`` ranges of equal numbers of values: sums over
    values stay exact, and order is kept from range to range.  The driver still holds a probability a value.
    """
    n, out = None, []
    for c in cols:
        freq = df.groupBy(F.col(c).alias("v")).agg(F.count(F.lit(1)).alias("cnt"))
        head = freq.limit(max_dict + 1).count()
        if head <= max_dict:
            rows = freq.orderBy(F.col("v").asc_nulls_first()).collect()
            counts = np.array([r.cnt for r in rows], float)
        else:
            counts = _binned(freq, bins)
        n = int(counts.sum()) if n is None else n
        out.append(empirical(c, counts))
    return n or 0, out

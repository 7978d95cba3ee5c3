"""Column orders: rules from the formulas, baselines and searches."""
from __future__ import annotations

import itertools
import math
import random
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runwise.plans import estimate as E
from runwise.plans.stats import ColumnStats, with_fitted_z


@dataclass(frozen=True)
class OrderSpec:
    """Sort priority of columns."""

    columns: tuple[str, ...]
    strategy: str = "given"
    predicted_runs: float | None = None


def skew(s: ColumnStats, by: str = "zipf_z") -> float:
    """Larger is more skewed."""
    if by == "zipf_z":
        return with_fitted_z(s).z
    return {"collision": s.collision, "entropy": -s.entropy, "max_share": s.max_share}[by]


def _greedy(stats, n, tuples, correction):
    left, done = list(stats), []
    while left:
        best = min(left, key=lambda s: (E.total_runs([*done, s], n, tuples, correction), s.name))
        done.append(best)
        left.remove(best)
    return done


def _subset_best(stats: list[ColumnStats], n: float, tuples: str, correction: str) -> list[ColumnStats]:
    """Shortest path over column sets: the cost of appending a column depends on the set before it only."""
    m = len(stats)
    if m > 16:
        raise ValueError("subset search takes at most 16 columns; use greedy")

    def added(members: tuple[int, ...], j: int) -> float:
        return E.estimate([stats[i] for i in members] + [stats[j]], n, tuples, correction)[-1].runs

    best: dict[frozenset, tuple[float, tuple[int, ...]]] = {frozenset(): (0.0, ())}
    for size in range(m):
        level: dict[frozenset, tuple[float, tuple[int, ...]]] = {}
        for members, (cost, seq) in best.items():
            if len(members) != size:
                continue
            base = tuple(sorted(members))
            for j in range(m):
                if j in members:
                    continue
                key = members | {j}
                cand = (cost + added(base, j), (*seq, j))
                if key not in level or cand < level[key]:
                    level[key] = cand
        best = level
    return [stats[i] for i in next(iter(best.values()))[1]] if m else []


def choose(stats: list[ColumnStats], n: float, strategy: str = "cardinality_then_skew", *, tuples: str = "independent_hist", correction: str = "none", skew_by: str = "zipf_z", seed: int = 0) -> OrderSpec:
    """An order of the columns.

    cardinality_asc (lowest first), cardinality_desc (baseline), skew_desc (most skewed first), skew_asc
    (baseline), cardinality_then_skew (lowest cardinality first, most skewed first among equals),
    as_given, random, estimate_greedy, estimate_optimal (best under the estimates, by subsets),
    estimate_exhaustive (the same by all orders).
    """
    if strategy == "cardinality_asc":
        out = sorted(stats, key=lambda s: (s.domain, s.name))
    elif strategy == "cardinality_desc":
        out = sorted(stats, key=lambda s: (-s.domain, s.name))
    elif strategy == "skew_desc":
        out = sorted(stats, key=lambda s: (-skew(s, skew_by), s.name))
    elif strategy == "skew_asc":
        out = sorted(stats, key=lambda s: (skew(s, skew_by), s.name))
    elif strategy == "cardinality_then_skew":
        out = sorted(stats, key=lambda s: (s.domain, -skew(s, skew_by), s.name))
    elif strategy == "as_given":
        out = list(stats)
    elif strategy == "random":
        out = list(stats)
        random.Random(seed).shuffle(out)
    elif strategy == "estimate_greedy":
        out = _greedy(stats, n, tuples, correction)
    elif strategy == "estimate_optimal":
        out = _subset_best(stats, n, tuples, correction)
    elif strategy == "estimate_exhaustive":
        if math.factorial(len(stats)) > 5040:
            raise ValueError("too many orders; use estimate_optimal")
        out = min((list(o) for o in itertools.permutations(stats)), key=lambda o: (E.total_runs(o, n, tuples, correction), [s.name for s in o]))
    else:
        raise ValueError(f"unknown strategy {strategy!r}")
    return OrderSpec(tuple(s.name for s in out), strategy, E.total_runs(out, n, tuples, correction) if out else 0.0)


STRATEGIES = ("cardinality_asc", "cardinality_desc", "skew_desc", "skew_asc", "cardinality_then_skew", "as_given", "random", "estimate_greedy", "estimate_optimal")


def subset_counts(df: DataFrame, cols: list[str]) -> DataFrame:
    """(mask, t): distinct tuples of every column subset, in one aggregation over the distinct full tuples.

    Bit i of mask says that cols[i] takes part.
    """
    from runwise.session import materialize

    base = materialize(df.groupBy(*[F.coalesce(F.col(c).cast("string"), F.lit("\0")).alias(f"k{i}") for i, c in enumerate(cols)]).agg(F.lit(1).alias("one")).drop("one"), "subset-base")
    keys = [f"k{i}" for i in range(len(cols))]
    cube = base.cube(*keys).agg(F.grouping_id(*keys).alias("gid"))
    full = (1 << len(cols)) - 1
    flip = F.lit(0)
    for i in range(len(cols)):  # grouping_id has the first column in its highest bit, set where it is left out
        flip = flip + F.when((F.shiftright(F.col("gid"), len(cols) - 1 - i).bitwiseAND(F.lit(1))) == 0, F.lit(1 << i)).otherwise(F.lit(0))
    return cube.select(flip.cast("int").alias("mask")).groupBy("mask").agg(F.count(F.lit(1)).alias("t")).where(F.col("mask") <= full)


def best_by_measured_tuples(df: DataFrame, cols: list[str]) -> tuple[list[str], float]:
    """Order with the smallest sum of 2 T_k + C_k - 2 from measured T of every subset (no independence assumed)."""
    t = {r["mask"]: r["t"] for r in subset_counts(df, cols).collect()}
    m = len(cols)
    best = {0: (0.0, ())}
    for mask in range(1 << m):
        if mask not in best:
            continue
        cost, seq = best[mask]
        for j in range(m):
            if not mask >> j & 1:
                nxt = mask | 1 << j
                cand = (cost + 2 * t[nxt] + t[1 << j] - 2, (*seq, j))
                if nxt not in best or cand < best[nxt]:
                    best[nxt] = cand
    cost, seq = best[(1 << m) - 1]
    return [cols[j] for j in seq], cost


def row_optimum(rows: list[tuple], cost: Callable[[list[tuple]], int]) -> tuple[int, list[tuple]]:
    """The best of all row permutations; for at most 8 rows."""
    if len(rows) > 8:
        raise ValueError("row permutations are for at most 8 rows")
    return min(((cost(list(p)), list(p)) for p in itertools.permutations(rows)), key=lambda x: x[0])

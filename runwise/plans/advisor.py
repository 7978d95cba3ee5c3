"""Which columns to index under a byte budget, from predicted sizes."""
from __future__ import annotations

from dataclasses import dataclass

from runwise.plans import estimate as E
from runwise.plans.stats import ColumnStats


@dataclass(frozen=True)
class Advice:
    column: str
    predicted_runs: float
    predicted_bytes: float
    benefit: float
    chosen: bool


def choose_indexes(stats: list[ColumnStats], n: float, uses: dict[str, float], budget: float, *, counter_bytes: int = 4, correction: str = "boundary") -> list[Advice]:
    """Greedy choice by benefit per byte.

    ``stats`` come in sort order.  A column's benefit is its weight in the workload times the share of rows an
    equality predicate on it rules out; a column whose index would be no smaller than the
    plain row ids of all rows (8 bytes each) is rejected.
    """
    rows = E.estimate(stats, n, correction=correction)
    scored = []
    for e, s in zip(rows, stats, strict=True):
        size = e.runs * counter_bytes
        gain = uses.get(e.column, 0.0) * (1 - s.collision) if size < 8 * n else 0.0
        scored.append((e, size, gain))
    chosen, left = set(), budget
    for e, size, gain in sorted(scored, key=lambda x: (-(x[2] / max(x[1], 1)), x[0].column)):
        if gain > 0 and size <= left:
            chosen.add(e.column)
            left -= size
    return [Advice(e.column, e.runs, size, gain, e.column in chosen) for e, size, gain in scored]

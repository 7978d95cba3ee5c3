"""Python functions for SQL: a codec UDF, an aggregate, and table functions for estimates and advice."""
from __future__ import annotations

import json

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from runwise.session import ship_code


def encode_words(starts, lengths, n: int, group: int = 31) -> bytes:
    """Word-aligned code of one bitmap of n bits from its (ascending, disjoint) runs of ones.

    A literal word has its top bit clear and 31 bits, first bit highest; a fill word has the top bit set, the
    bit value next, then the number of groups.
    """
    groups = -(-n // group)
    words: list[int] = []
    lit: dict[int, int] = {}
    fills: list[tuple[int, int]] = []
    for s, k in zip(starts, lengths, strict=True):
        e = s + k
        g, f0, f1 = s // group, -(-s // group), e // group
        if f1 > f0:
            fills.append((f0, f1))
        for g in {s // group, (e - 1) // group}:
            if not f0 <= g < f1:
                lo, hi = max(s, g * group), min(e, (g + 1) * group)
                mask = (1 << (hi - lo)) - 1 << (g * group + group - hi)
                lit[g] = lit.get(g, 0) | mask
    items = sorted([(g, g + 1, w) for g, w in lit.items()] + [(a, b, -1) for a, b in fills])
    at = 0
    for a, b, w in items:
        if a > at:
            words.append(1 << 31 | a - at)
        words.append(w if w >= 0 else 1 << 31 | 1 << 30 | b - a)
        at = b
    if at < groups:
        words.append(1 << 31 | groups - at)
    return np.array(words, "<u4").tobytes()


def decode_words(data: bytes, n: int, group: int = 31) -> np.ndarray:
    """The bits of :func:`encode_words`."""
    out = np.zeros(-(-n // group) * group, np.uint8)
    at = 0
    for w in np.frombuffer(data, "<u4").tolist():
        if w >> 31:
            k = (w & (1 << 30) - 1) * group
            out[at:at + k] = w >> 30 & 1
            at += k
        else:
            out[at:at + group] = [w >> group - 1 - i & 1 for i in range(group)]
            at += group
    return out[:n]


def register(spark) -> None:
    """rw_word_encode, rw_zipf_mle, zipf_pmf, estimate_runs and order_advice, callable from SQL."""
    ship_code(spark)

    @F.pandas_udf(T.BinaryType())
    def rw_word_encode(starts: pd.Series, lens: pd.Series, n: pd.Series) -> pd.Series:
        from runwise.functions.udx import encode_words as enc

        return pd.Series([enc(s, k, int(m)) for s, k, m in zip(starts, lens, n, strict=True)])

    @F.pandas_udf("double")
    def rw_zipf_mle(f: pd.Series) -> float:
        from runwise.functions.zipf import fit_mle

        return fit_mle(f.to_numpy(float))

    spark.udf.register("rw_word_encode", rw_word_encode)
    spark.udf.register("rw_zipf_mle", rw_zipf_mle)
    spark.udtf.register("zipf_pmf", ZipfPmf)
    spark.udtf.register("estimate_runs", EstimateRuns)
    spark.udtf.register("order_advice", OrderAdvice)


def _stats(spec: str):
    """From JSON: {"name": [C, z], ...} in sort order."""
    from runwise.plans.stats import zipf_column

    return [zipf_column(k, int(c), float(z)) for k, (c, z) in json.loads(spec).items()]


@F.udtf(returnType="j: int, p: double")
class ZipfPmf:
    def eval(self, c: int, z: float):
        from runwise.functions.zipf import pmf

        for j, p in enumerate(pmf(c, float(z))):
            yield j + 1, float(p)


@F.udtf(returnType="k: int, column: string, t_k: double, chunks: double, runs: double")
class EstimateRuns:
    def eval(self, columns: str, n: float, method: str, correction: str):
        from runwise.plans.estimate import estimate

        for e in estimate(_stats(columns), float(n), method, correction):
            yield e.k, e.column, e.t, e.chunks, e.runs


@F.udtf(returnType="strategy: string, columns: string, predicted_runs: double")
class OrderAdvice:
    def eval(self, columns: str, n: float):
        from runwise.plans.order import STRATEGIES, choose

        for s in STRATEGIES:
            o = choose(_stats(columns), float(n), s)
            yield s, ",".join(o.columns), o.predicted_runs

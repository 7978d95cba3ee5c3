"""The experiments on the given tables and on generated data."""
from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runwise.functions.formulas import error_pct, expected_distinct, runs_from_chunks
from runwise.operators import chunks as C
from runwise.plans import estimate as E
from runwise.plans import order as O
from runwise.plans.stats import ColumnStats, from_frame, uniform, zipf_column
from runwise.sources import synth
from runwise.sources.io import table

LINEITEM = ["l_linestatus", "l_returnflag", "l_linenumber", "l_tax", "l_discount", "l_quantity"]
CARDS = [10, 20, 40, 60, 80, 100]
ZS = [0.0, 0.5, 1.0, 2.0]


def lineitem_order(which: str) -> list[str]:
    return LINEITEM if which == "low" else LINEITEM[::-1]


def compare(df: DataFrame, order: list[str], label: str) -> DataFrame:
    """Predicted (equal probabilities) and measured chunks and runs of each column of an order.

    (ord, k, column, c, max_chunks, exp_chunks, max_runs, exp_runs, actual_chunks, actual_runs, error_pct)
    """
    spark = df.sparkSession
    tuples = C.distinct_tuples(df, order)  # all later numbers come from the distinct tuples
    one = tuples.agg(F.sum("cnt").alias("n"), *[F.count_distinct(c).alias(f"d{i}") for i, c in enumerate(order)]).first()
    n = one["n"] or 0
    got = C.virtual(tuples.select(*order), order)
    rows, space = [], 1
    for i, c in enumerate(order):
        space *= max(one[f"d{i}"], 1)
        rows.append((label, i + 1, c, one[f"d{i}"], space, got["chunks"][i]))
    base = spark.createDataFrame(rows, "ord string, k int, column string, c long, max_chunks long, actual_chunks long")
    exp = expected_distinct(F.col("max_chunks").cast("double"), float(n))
    runs, act = runs_from_chunks(exp, F.col("c")), runs_from_chunks(F.col("actual_chunks"), F.col("c"))
    return base.select("ord", "k", "column", "c", "max_chunks", F.round(exp, 3).alias("exp_chunks"), runs_from_chunks(F.col("max_chunks"), F.col("c")).alias("max_runs"),
                       F.round(runs, 3).alias("exp_runs"), "actual_chunks", act.alias("actual_runs"), F.round(error_pct(act, runs), 3).alias("error_pct"))


def table1_lineitem(spark: SparkSession, sf_dir: str, which: str = "low") -> DataFrame:
    return compare(table(spark, sf_dir, "lineitem", LINEITEM), lineitem_order(which), which)


def uniform_expected(spark: SparkSession, cards: list[int], n: float) -> DataFrame:
    """Expected columns of the uniform tables: (k, c, max_chunks, exp_chunks, max_runs, exp_runs)."""
    rows, space = [], 1
    for k, c in enumerate(cards):
        space *= c
        rows.append((k + 1, c, space))
    base = spark.createDataFrame(rows, "k int, c long, max_chunks long")
    exp = expected_distinct(F.col("max_chunks").cast("double"), float(n))
    return base.select("k", "c", "max_chunks", F.round(exp).cast("long").alias("exp_chunks"), (2 * F.col("max_chunks") + F.col("c") - 2).alias("max_runs"), F.round(2 * exp + F.col("c") - 2).cast("long").alias("exp_runs"))


def same_skew(z: float, order: str = "low") -> list[ColumnStats]:
    cards = CARDS if order == "low" else CARDS[::-1]
    return [uniform(f"c{CARDS.index(c) + 1}", c) if z == 0 else zipf_column(f"c{CARDS.index(c) + 1}", c, z) for c in cards]


def same_cardinality(c: int, order: str = "highskew") -> list[ColumnStats]:
    zs = ZS[::-1] if order == "highskew" else ZS
    return [zipf_column(f"c{ZS.index(z) + 1}", c, z) for z in zs]


def table3_total(z: float, order: str, n: float = 1e7) -> float:
    """Predicted total of the same-skew tables: distinct tuples for z = 0, common-tuple duplicates otherwise."""
    stats = same_skew(z, order)
    return E.total_runs(stats, n, "uniform" if z == 0 else "zipf_product_spectrum")


def table4_total(c: int, order: str, n: float = 1e7) -> float:
    return E.total_runs(same_cardinality(c, order), n, "common_bounded")


#: Runs observed in print, in thousands, by exponent (low and high cardinality first) and by cardinality (low and high skew first).
PRINTED_SAME_SKEW = {0.0: (38382, 53545), 0.5: (35266, 48988), 1.0: (22328, 29523), 2.0: (1639, 1892)}
PRINTED_SAME_CARDINALITY = {10: (22, 22), 20: (301, 301), 40: (1636, 1622), 60: (3335, 3173), 80: (5274, 4776), 100: (7274, 6331)}
#: Runs observed in print by column of the uniform tables, low and high cardinality first.
PRINTED_UNIFORM = {"low": (28, 418, 16038, 841142, 1966758, 1980078), "high": (298, 16078, 840584, 1934192, 1898906, 1800250)}


def _per_column(spark: SparkSession, tuples: DataFrame, n: int, tables: list[tuple[str, list[ColumnStats], str, tuple | None]]) -> DataFrame:
    """Predicted, corrected and measured runs of each column of a generated table, for each order (name, columns, method, printed by column)."""
    out = []
    for name, stats, method, printed in tables:
        cols = [x.name for x in stats]
        got = observed(tuples.select(*cols), cols, [x.domain for x in stats])
        plain, fixed = E.estimate(stats, n, method), E.estimate(stats, n, "independent_hist", "boundary")
        for k, (x, p, f) in enumerate(zip(stats, plain, fixed, strict=True)):
            out.append((name, k + 1, x.name, x.domain, float(p.runs), float(f.runs), got["runs"][k], printed[k] if printed else None))
    return spark.createDataFrame(out, "ord string, k int, column string, c int, predicted double, corrected double, observed long, printed long")


def _generated(spark: SparkSession, n: int, specs: list[tuple[int, float]]) -> DataFrame:
    parts = max(8, spark.sparkContext.defaultParallelism * 2)
    return C.distinct_tuples(synth.zipf_table(spark, n, specs, partitions=parts), [f"c{i + 1}" for i in range(len(specs))])


def generated_uniform(spark: SparkSession, cards: list[int], order: str, n: int = 1_000_000) -> DataFrame:
    """The uniform tables at their published size."""
    return _per_column(spark, _generated(spark, n, [(c, 0.0) for c in CARDS]), n, [(order, same_skew(0.0, order), "uniform", PRINTED_UNIFORM[order])])


def _with_total(df: DataFrame, printed: dict[str, int]) -> DataFrame:
    """A row per column, and k = 0 with the totals beside the printed ones (thousands)."""
    total = df.groupBy("ord").agg(F.lit(0).alias("k"), F.lit("total").alias("column"), F.sum("c").cast("int").alias("c"), *[F.sum(x).alias(x) for x in ("predicted", "corrected", "observed")])
    shown = F.coalesce(*[F.when(F.col("ord") == o, F.lit(v * 1000)) for o, v in printed.items()]).cast("long")
    return df.unionByName(total.withColumn("printed", shown))


def generated_same_skew(spark: SparkSession, z: float, n: int = 10_000_000) -> DataFrame:
    """Six columns of one exponent at the published size, by column and in total, in both orders of cardinality."""
    method = "uniform" if z == 0 else "zipf_product_spectrum"
    df = _per_column(spark, _generated(spark, n, [(c, z) for c in CARDS]), n, [(o, same_skew(z, o), method, None) for o in ("low", "high")])
    return _with_total(df, dict(zip(("low", "high"), PRINTED_SAME_SKEW[z], strict=True)))


def generated_same_cardinality(spark: SparkSession, c: int, n: int = 10_000_000) -> DataFrame:
    """Four columns of one cardinality at the published size, by column and in total, in both orders of skew."""
    df = _per_column(spark, _generated(spark, n, [(c, z) for z in ZS]), n, [(o, same_cardinality(c, o), "common_bounded", None) for o in ("lowskew", "highskew")])
    return _with_total(df, dict(zip(("lowskew", "highskew"), PRINTED_SAME_CARDINALITY[c], strict=True)))


def derived_totals(spark: SparkSession, rows: DataFrame, tables: list[tuple], schema: str) -> DataFrame:
    """(key, ord, observed): measured total runs of derived tables; tables of the same columns share their distinct tuples."""
    out, held = [], {}
    for key, name, specs, ids in tables:
        if key not in held:
            held[key] = C.distinct_tuples(synth.derived(rows, "event_id", specs), [f"c{i + 1}" for i in range(len(specs))])
        cols = [f"c{i}" for i in ids]
        out.append((key, name, observed(held[key].select(*cols), cols, [specs[i - 1][0] for i in ids])["total"]))
    return spark.createDataFrame(out, schema)


def observed(df: DataFrame, cols: list[str], domains: list[int]) -> dict:
    """Measured chunks by column and total runs over whole domains."""
    got = C.virtual(df, cols)
    runs = [2 * k + d - 2 for k, d in zip(got["chunks"], domains, strict=True)]
    return {"chunks": got["chunks"], "tuples": got["tuples"], "runs": runs, "total": sum(runs)}


def ablation(df: DataFrame, order: list[str], label: str) -> DataFrame:
    """(ord, method, correction, predicted, observed, error_pct): every estimator and correction on one table."""
    n, stats = from_frame(df, order)
    got = C.virtual(df, order)
    actual = sum(2 * k + s.domain - 2 for k, s in zip(got["chunks"], stats, strict=True))
    rows = []
    for m in ("uniform", "independent_hist", "common_hist"):
        for c in E.CORRECTIONS:
            est = sum(e.runs for e in E.estimate(stats, n, m, c))
            rows.append((label, m, c, est, actual, 100.0 * (est - actual) / actual))
    return df.sparkSession.createDataFrame(rows, "ord string, method string, correction string, predicted double, observed long, error_pct double")


def advice(df: DataFrame, cols: list[str], measure: bool = True) -> DataFrame:
    """(strategy, columns, predicted_runs, measured_runs, regret) for every strategy.

    Orders of the same columns share one table of distinct tuples; regret is against the best measured one.
    """
    n, stats = from_frame(df, cols)
    domains = {s.name: s.domain for s in stats}
    tuples = C.distinct_tuples(df, cols).select(*cols)
    seen: dict[tuple, int] = {}
    rows = []
    for s in O.STRATEGIES:
        spec = O.choose(stats, n, s)
        if measure and spec.columns not in seen:
            got = C.first_diff(tuples, list(spec.columns))
            seen[spec.columns] = sum(2 * k + domains[c] - 2 for k, c in zip(got["chunks"], spec.columns, strict=True))
        rows.append((s, list(spec.columns), float(spec.predicted_runs), seen.get(spec.columns)))
    best = min(seen.values()) if seen else None
    return df.sparkSession.createDataFrame([(*r, r[3] / best if best else None) for r in rows], "strategy string, columns array<string>, predicted_runs double, measured_runs long, regret double")


def exhaustive(df: DataFrame, cols: list[str]) -> DataFrame:
    """(ord, measured_runs) of every order of a few columns, from one table of distinct tuples."""
    import itertools

    if math.factorial(len(cols)) > 720:
        raise ValueError("at most six columns")
    tuples = C.distinct_tuples(df, cols).select(*cols)
    domains = tuples.agg(*[F.count_distinct(c).alias(c) for c in cols]).first()
    rows = []
    for o in itertools.permutations(cols):
        got = C.first_diff(tuples, list(o))
        rows.append((",".join(o), sum(2 * k + domains[c] - 2 for k, c in zip(got["chunks"], o, strict=True))))
    return df.sparkSession.createDataFrame(rows, "ord string, measured_runs long")

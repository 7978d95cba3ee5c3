"""Queries of the methods: definitions, estimators, corrections, Zipf functions, orders, indexes, experiments."""
from __future__ import annotations

import itertools
import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise import sqlgen as S
from runwise import workloads as W
from runwise.functions import formulas as FM
from runwise.functions import zipf as Z
from runwise.operators import bitmap as B
from runwise.operators import chunks as C
from runwise.operators import encode, profile, rows, size
from runwise.operators import tuples as TU
from runwise.plans import advisor
from runwise.plans import estimate as E
from runwise.plans import order as O
from runwise.plans.stats import from_frame, zipf_column
from runwise.session import fresh_path
from runwise.sources import io, synth
from runwise.sources.io import table

QUERIES: dict = {}
ORACLES: dict = {}
LOW, HIGH = W.LINEITEM, W.LINEITEM[::-1]


def add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


def fig1(spark) -> DataFrame:
    return spark.createDataFrame(list(zip(range(1, 9), [0, 1, 1, 2, 3, 4, 4, 5], strict=True)), "rid int, x int")


def fig2(spark) -> DataFrame:
    return spark.createDataFrame([(10, 20, 30), (10, 22, 33), (11, 20, 31), (11, 21, 30), (11, 21, 32)], "x int, y int, z int")


def lineitem(spark, d, cols=LOW) -> DataFrame:
    return table(spark, d, "lineitem", list(cols))


def events(spark, d) -> DataFrame:
    return table(spark, d, "events")


# ---- worked examples and definitions ----
add("fig1_bitmap_matrix", lambda s, d: B.matrix(table(s, d, "customer").select(F.col("c_custkey").alias("rid"), F.col("c_nationkey").alias("x")), "rid", "x", list(range(25))),
    "SELECT rid, x, " + ", ".join(f"(x = {v})::INT AS b_{v}" for v in range(25)) + " FROM (SELECT c_custkey AS rid, c_nationkey AS x FROM customer)")
_F2 = ["l_returnflag", "l_linenumber", "l_tax"]
add("fig2_chunks_a", lambda s, d: C.count_frame(lineitem(s, d, _F2), _F2, "rows"), S.chunk_counts("lineitem", _F2))
add("fig2_chunks_b", lambda s, d: C.count_frame(lineitem(s, d, _F2), _F2[::-1], "rows"), S.chunk_counts("lineitem", _F2[::-1]))
add("orders_two_orders", lambda s, d: C.count_frame(table(s, d, "orders"), ["o_orderstatus", "o_orderpriority"]).withColumn("ord", F.lit("a")).unionByName(
    C.count_frame(table(s, d, "orders"), ["o_orderpriority", "o_orderstatus"]).withColumn("ord", F.lit("b"))),
    "SELECT *, 'a' AS ord FROM (" + S.chunk_counts("orders", ["o_orderstatus", "o_orderpriority"]) + ") UNION ALL SELECT *, 'b' AS ord FROM (" + S.chunk_counts("orders", ["o_orderpriority", "o_orderstatus"]) + ")")
add("mktsegment_bitmap_runs", lambda s, d: B.count_bits(table(s, d, "customer"), ["c_custkey"], "c_mktsegment"),
    "WITH r AS (SELECT row_number() OVER (ORDER BY c_custkey) AS rn, c_mktsegment AS x FROM customer), v AS (SELECT DISTINCT x AS v FROM r), "
    "b AS (SELECT v, rn, (x = v)::INT AS bit FROM r, v), f AS (SELECT bit, lag(bit) OVER (PARTITION BY v ORDER BY rn) AS prev FROM b) "
    "SELECT (count(*) FILTER (prev IS NULL OR prev <> bit))::BIGINT AS runs FROM f")
add("rank_codes", lambda s, d: encode.rank_codes(table(s, d, "part"), ["p_type", "p_brand", "p_size"]),
    " UNION ALL ".join(f"SELECT '{c}' AS \"column\", {c}::VARCHAR AS value, dense_rank() OVER (ORDER BY {c})::BIGINT AS code, count(*)::BIGINT AS cnt FROM part GROUP BY {c}" for c in ("p_type", "p_brand", "p_size")))
add("project_codes", lambda s, d: encode.apply_codes(table(s, d, "part", ["p_partkey", "p_type", "p_size"]), encode.rank_codes(table(s, d, "part"), ["p_type", "p_size"]), ["p_type", "p_size"]),
    "SELECT p_partkey, dense_rank() OVER (ORDER BY p_type)::BIGINT AS p_type, dense_rank() OVER (ORDER BY p_size)::BIGINT AS p_size FROM part")


def _profile_sql(src, cols):
    return " UNION ALL ".join(
        f"SELECT '{c}' AS \"column\", sum(n)::BIGINT AS n, count(*)::BIGINT AS c, round(sum(pow(n / t, 2)), 9) AS sum_p2, round(-sum(n / t * ln(n / t)), 9) AS entropy, round(max(n / t), 9) AS max_share FROM (SELECT {c}, count(*) AS n, (SELECT count(*) FROM {src})::DOUBLE AS t FROM {src} GROUP BY {c})" for c in cols)


def _rounded(df: DataFrame, *cols: str, places: int = 9) -> DataFrame:
    return df.withColumns({c: F.round(c, places) for c in cols})


add("profile_lineitem", lambda s, d: _rounded(profile.columns(lineitem(s, d), LOW), "sum_p2", "entropy", "max_share"), _profile_sql("lineitem", LOW))
add("profile_unpivot", lambda s, d: profile.values(table(s, d, "part"), ["p_type", "p_brand"]),
    " UNION ALL ".join(f"SELECT '{c}' AS \"column\", {c} AS value, count(*)::BIGINT AS cnt FROM part GROUP BY {c}" for c in ("p_type", "p_brand")))
add("tuple_counts_lineitem", lambda s, d: C.tuple_counts(lineitem(s, d), LOW),
    " UNION ALL ".join(f"SELECT {k} AS k, count(*)::BIGINT AS t_k FROM (SELECT DISTINCT {', '.join(LOW[:k])} FROM lineitem)" for k in range(1, 7)))
add("tuple_cascade", lambda s, d: C.tuple_counts(lineitem(s, d), HIGH),
    " UNION ALL ".join(f"SELECT {k} AS k, count(*)::BIGINT AS t_k FROM (SELECT DISTINCT {', '.join(HIGH[:k])} FROM lineitem)" for k in range(1, 7)))
add("chunks_materialised", lambda s, d: C.count_frame(lineitem(s, d), HIGH, "rows"), S.chunk_counts("lineitem", HIGH))
add("chunks_virtual", lambda s, d: C.count_frame(lineitem(s, d), HIGH, "virtual"), S.chunk_counts("lineitem", HIGH))
add("first_diff_counts", lambda s, d: C.count_frame(lineitem(s, d), LOW, "rows"), S.chunk_counts("lineitem", LOW))
add("chunk_list_orders", lambda s, d: C.list_chunks(table(s, d, "orders"), ["o_orderpriority", "o_orderstatus"]), S.chunk_list("orders", ["o_orderpriority", "o_orderstatus"]))
add("lemma1_gap", lambda s, d: C.count_frame(lineitem(s, d), HIGH).select("column", "t_k", "chunks", F.col("merges").alias("gap"), (F.col("chunks") <= F.col("t_k")).alias("holds")),
    f"SELECT \"column\", t_k, chunks, merges AS gap, chunks <= t_k AS holds FROM ({S.chunk_counts('lineitem', HIGH)})")


def _lemma2(s, d):
    df = lineitem(s, d)
    k = C.count_frame(df, LOW)
    c = profile.columns(df, LOW).select("column", "c")
    return k.join(c, "column").select("column", "chunks", "c", FM.runs_from_chunks(F.col("chunks"), F.col("c")).alias("runs"))


add("lemma2_runs", _lemma2, f"SELECT \"column\", chunks, c, 2 * chunks + c - 2 AS runs FROM ({S.chunk_counts('lineitem', LOW)}) JOIN (" + " UNION ALL ".join(f"SELECT '{c}' AS \"column\", count(DISTINCT {c})::BIGINT AS c FROM lineitem" for c in LOW) + ") USING (\"column\")")
add("runs_on_bits", lambda s, d: B.count_bits(table(s, d, "labels").select("doc_id", "quality"), ["doc_id"], "quality"),
    "WITH r AS (SELECT row_number() OVER (ORDER BY doc_id) AS rn, quality AS x FROM labels), f AS (SELECT x, lag(x) OVER (ORDER BY rn) AS p FROM r) "
    "SELECT (2 * (count(*) FILTER (p IS NULL OR p <> x)) + count(DISTINCT x) - 2)::BIGINT AS runs FROM f")
add("accidental_chunks", lambda s, d: C.accidental(C.list_chunks(lineitem(s, d), HIGH)),
    f"SELECT \"column\", count(*)::BIGINT AS chunks, (count(*) FILTER (spanned > 1))::BIGINT AS accidental, sum(spanned - 1)::BIGINT AS merges FROM ({S.chunk_list('lineitem', HIGH)}) GROUP BY 1")
add("chunk_length_histogram", lambda s, d: C.length_histogram(C.list_chunks(lineitem(s, d), LOW)),
    f"SELECT \"column\", len, count(*)::BIGINT AS chunks FROM ({S.chunk_list('lineitem', LOW)}) GROUP BY 1, 2")


def _classify_sql(cols):
    m = S.marginals("lineitem", cols)
    p = " * ".join(f"m{i + 1}.q" for i in range(len(cols)))
    on = " AND ".join(f"t.{c} = m{i + 1}.v" for i, c in enumerate(cols))
    return f"WITH {m}, t AS (SELECT {', '.join(cols)}, count(*) AS cnt FROM lineitem GROUP BY ALL), x AS (SELECT cnt, {p} * (SELECT count(*) FROM lineitem) AS np FROM t, {', '.join(f'm{i + 1}' for i in range(len(cols)))} WHERE {on}) "


add("rare_common_classes", lambda s, d: TU.classify(lineitem(s, d), LOW),
    _classify_sql(LOW) + "SELECT CASE WHEN np < 1 - 1e-9 THEN 'rare' ELSE 'common' END AS \"class\", count(*)::BIGINT AS tuples, sum(cnt)::BIGINT AS \"rows\" FROM x GROUP BY 1")
add("rare_multiplicity", lambda s, d: TU.rare_multiplicity(lineitem(s, d), LOW), _classify_sql(LOW) + "SELECT cnt::BIGINT AS cnt, count(*)::BIGINT AS tuples FROM x WHERE np < 1 - 1e-9 GROUP BY 1")
add("boundary_merges", lambda s, d: C.boundary_merges(lineitem(s, d), HIGH), f"SELECT \"column\", t_k, merges FROM ({S.chunk_counts('lineitem', HIGH)}) WHERE k = 6")

# ---- estimators ----


def _marg(s, d, cols):
    """(marginals, cardinalities, rows) of lineitem columns."""
    from runwise.session import materialize

    df = lineitem(s, d, cols)
    m = materialize(TU.marginals(df, list(cols)), "marginals")
    cs = {r.k: r.c for r in m.groupBy("k").agg(F.count(F.lit(1)).alias("c")).collect()}
    return m, [cs.get(k + 1, 0) for k in range(len(cols))], df.count()


def _est(frame: DataFrame, places: int = 3) -> DataFrame:
    return frame.select("k", F.round("t_k", places).alias("t_k"))


def _enum(f):
    def run(s, d, cols=LOW):
        m, cs, n = _marg(s, d, cols)
        return _est(f(m, cs, n))

    return run


N_LI = "(SELECT count(*) FROM lineitem)"
_eq2 = f"WITH {S.marginals('lineitem', LOW)} " + " UNION ALL ".join(f"SELECT {k} AS k, round(sum(1 - pow(1 - p, {N_LI})), 3) AS t_k FROM ({S.products(k)})" for k in range(1, 7))
_eq5 = f"WITH {S.marginals('lineitem', LOW)} " + " UNION ALL ".join(f"SELECT {k} AS k, round({N_LI} - coalesce(sum({N_LI} * p - 1) FILTER ({N_LI} * p > 1), 0), 3) AS t_k FROM ({S.products(k)})" for k in range(1, 7))
add("eq2_enumeration", _enum(E.independent_frame), _eq2)
add("eq5_common", _enum(E.common_frame), _eq5)


def _eq5_bounded(s, d):
    m, cs, n = _marg(s, d, LOW)
    peaks = {r.k: r.p for r in m.groupBy("k").agg(F.max("p").alias("p")).collect()}
    return _est(E.bounded_frame(m, [peaks[k + 1] for k in range(len(LOW))], n))


add("eq5_bounded", _eq5_bounded, _eq5)


def _hist(s, d):
    m, cs, n = _marg(s, d, LOW)
    return E.hist_frame(m, len(LOW), n, 1e-6).select("k", F.round("t_k", 0).alias("t_k"))


add("eq2_histogram", _hist, _eq2.replace(", 3) AS t_k", ", 0) AS t_k"))


def _eq1(s, d):
    df = lineitem(s, d)
    n = df.count()
    return _est(E.joint_frame(df, LOW, n, 10 * n))


add("eq1_joint", _eq1, " UNION ALL ".join(f"SELECT {k} AS k, round(sum(1 - pow(1 - c::DOUBLE / {N_LI}, 10 * {N_LI})), 3) AS t_k FROM (SELECT count(*) AS c FROM lineitem GROUP BY {', '.join(LOW[:k])})" for k in range(1, 7)))


def _driver(method, cols=LOW, correction="none"):
    def run(s, d):
        n, stats = from_frame(lineitem(s, d, cols), list(cols))
        return E.to_frame(s, E.estimate(stats, n, method, correction)).select("k", "column", F.round("chunks_k", 3).alias("chunks_k"))

    return run


def _space(k, cols=LOW):
    return " * ".join(f"(SELECT count(DISTINCT {c}) FROM lineitem)" for c in cols[:k])


add("eq3_uniform", _driver("uniform"), " UNION ALL ".join(f"SELECT {k + 1} AS k, '{c}' AS \"column\", round(({_space(k + 1)}) * (1 - pow(1 - 1.0::DOUBLE / ({_space(k + 1)}), {N_LI})), 3) AS chunks_k" for k, c in enumerate(LOW)))
add("sparse_limit", _driver("sparse"), " UNION ALL ".join(f"SELECT {k + 1} AS k, '{c}' AS \"column\", {N_LI}::DOUBLE AS chunks_k" for k, c in enumerate(LOW)))
add("max_chunks", _driver("max"), " UNION ALL ".join(f"SELECT {k + 1} AS k, '{c}' AS \"column\", ({_space(k + 1)})::DOUBLE AS chunks_k" for k, c in enumerate(LOW)))


def _sketch(s, d):
    parts = [lineitem(s, d).agg(F.lit(k).alias("k"), F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64(*LOW[:k]), F.lit(14))).alias("t_k")) for k in range(1, 7)]
    return E._union(parts)


add("sketch_tuples", _sketch)

# ---- corrections ----
_mu = " UNION ALL ".join(f"SELECT '{c}' AS \"column\", round(sum(q / (1 - q)), 6) AS mu, round(1 / (1 - sum(q * q)), 6) AS mean_run FROM m{i + 1}" for i, c in enumerate(LOW))
add("mu_correction", lambda s, d: TU.marginals(lineitem(s, d), LOW).groupBy("column").agg(F.round(F.sum(FM.mean_repeat(F.col("p"))), 6).alias("mu"), F.round(1 / (1 - F.sum(F.col("p") * F.col("p"))), 6).alias("mean_run")),
    f"WITH {S.marginals('lineitem', LOW)} {_mu}")


def _mu_series(s, d):
    counts = [r["count"] for r in lineitem(s, d, ["l_linenumber"]).groupBy("l_linenumber").count().collect()]
    ps = sorted({k / sum(counts) for k in counts})
    return s.createDataFrame([(p, round(E.repeat_series(p, 1000), 9), round(p / (1 - p), 9)) for p in ps], "p double, series double, limit_value double")


add("mu_series", _mu_series,
    "SELECT p, round((SELECT sum(q * pow(p, q) * (1 - p)) FROM range(1, 1000) t(q)) + 1000 * pow(p, 1000), 9) AS series, round(p / (1 - p), 9) AS limit_value FROM (SELECT DISTINCT count(*)::DOUBLE / (SELECT count(*) FROM lineitem) AS p FROM lineitem GROUP BY l_linenumber)")


def _mean_repeat_applied(s, d):
    n, stats = from_frame(lineitem(s, d), HIGH)
    return E.to_frame(s, E.estimate(stats, n, "independent_hist", "mean_repeat", single_share=0.4)).select("k", "column", F.round("chunks_k", 0).alias("chunks_k"))


add("mean_repeat_applied", _mean_repeat_applied)


def _collision(s, d):
    m, cs, n = _marg(s, d, HIGH)
    t = E.independent_frame(m, cs, n)
    p2 = m.groupBy("k").agg(F.sum(F.col("p") * F.col("p")).alias("p2"))
    prev = t.select((F.col("k") + 1).alias("k"), F.col("t_k").alias("before"))
    return t.join(prev, "k", "left").join(p2, "k").select("k", F.round(F.col("t_k") - (F.coalesce("before", F.lit(1.0)) - 1) * F.col("p2"), 3).alias("chunks_k"))


_eq2h = f"WITH {S.marginals('lineitem', HIGH)}, t AS (" + " UNION ALL ".join(f"SELECT {k} AS k, sum(1 - pow(1 - p, {N_LI})) AS t_k, (SELECT sum(q * q) FROM m{k}) AS p2 FROM ({S.products(k)})" for k in range(1, 7)) + ") "
add("collision_correction", _collision, _eq2h + "SELECT t.k, round(t.t_k - (coalesce(b.t_k, 1) - 1) * t.p2, 3) AS chunks_k FROM t LEFT JOIN t b ON b.k = t.k - 1")


def _boundary(s, d, k=4):
    """Boundary correction of the k-th column of the high-cardinality-first order."""
    m, cs, n = _marg(s, d, HIGH[:k])
    prefix = E.enumerate_frame(m, cs[:k - 1])[-1]
    last = m.where(F.col("k") == k).select(F.row_number().over(Window.orderBy(F.col("value").cast("double"))).alias("code"), "p")
    b = E.boundary_frame(prefix, last, n)
    t = E.independent_frame(m, cs, n).where(F.col("k") == k).select("t_k")
    return t.crossJoin(b).select(F.round("t_k", 3).alias("t_k"), F.round(F.col("t_k") - (F.col("t_prefix") - 1) * F.col("agreement"), 3).alias("chunks_k"))


add("boundary_correction", _boundary, f"""WITH {S.marginals('lineitem', HIGH[:4])}, pre AS ({S.products(3)}),
v AS (SELECT v, q, sum(q) OVER (ORDER BY v) AS f FROM m4),
x AS (SELECT v, p AS g, pow(1 - g * greatest(1 - f, 0), {N_LI}) - pow(1 - g * (greatest(1 - f, 0) + q), {N_LI}) AS hi, pow(1 - g * (f - q), {N_LI}) - pow(1 - g * f, {N_LI}) AS lo FROM pre, v),
y AS (SELECT v, sum(hi) AS hi, sum(lo) AS lo FROM x GROUP BY v), tp AS (SELECT sum(1 - pow(1 - p, {N_LI})) AS t FROM pre), tk AS (SELECT sum(1 - pow(1 - p, {N_LI})) AS t FROM ({S.products(4)}))
SELECT round(tk.t, 3) AS t_k, round(tk.t - (tp.t - 1) * (SELECT sum(hi * lo) FROM y) / tp.t / tp.t, 3) AS chunks_k FROM tk, tp""")


def _boundary_totals(s, d):
    out = []
    for which in ("low", "high"):
        cols = W.lineitem_order(which)
        n, stats = from_frame(lineitem(s, d), cols)
        got = W.observed(lineitem(s, d), cols, [x.domain for x in stats])
        out += [(which, m, c, float(E.total_runs(stats, n, m, c)), got["total"]) for m, c in (("uniform", "none"), ("independent_hist", "none"), ("common_hist", "none"), ("independent_hist", "boundary"))]
    return s.createDataFrame(out, "ord string, method string, correction string, predicted double, observed long")


add("boundary_totals", _boundary_totals)

# ---- Zipf functions ----
_GC, _GZ = [10, 100, 1000, 5000], [0.25, 0.5, 1.0, 2.0, 3.0]


def _grid_sql(cs, zs, n):
    return f"""WITH g AS (SELECT c, z FROM (SELECT unnest({cs}) AS c), (SELECT unnest({zs}::DOUBLE[]) AS z)),
w AS (SELECT c, z, j, pow(j::DOUBLE, -z) AS w FROM g, LATERAL (SELECT unnest(range(1, c + 1)) AS j)),
a AS (SELECT c, z, 1 / sum(w) AS alpha FROM w GROUP BY c, z),
b AS (SELECT *, CASE WHEN z > 0 THEN pow({n} * alpha, 1 / z) END AS beta FROM a),
m AS (SELECT *, CASE WHEN beta IS NULL THEN CASE WHEN {n} * alpha >= 1 THEN c ELSE 0 END WHEN beta >= c THEN c ELSE floor(beta) END AS m FROM b),
p AS (SELECT m.c, m.z, alpha, beta, m, coalesce(sum(w) FILTER (j <= m), 0) AS s, coalesce(sum(w) FILTER (j > m), 0) AS r FROM m JOIN w ON m.c = w.c AND m.z = w.z GROUP BY ALL),
t AS (SELECT *, {n} * alpha * s - m AS d, m + {n} * alpha * r AS t FROM p) """


def _cards(s, d, name, cols):
    """Numbers of distinct values of a table's columns, each once."""
    return sorted({table(s, d, name, [c]).distinct().count() for c in cols})


def _cards_sql(name, cols):
    return f"(SELECT list_distinct([{', '.join(f'count(DISTINCT {c})' for c in cols)}]::INT[]) FROM {name})"


def _rows_sql(name):
    return f"(SELECT count(*)::DOUBLE FROM {name})"


def _curves(s, d):
    return Z.curves(s, 1e6, _GC, _GZ)


add("zipf_alpha", lambda s, d: _curves(s, d).select("c", "z", F.round("alpha", 9).alias("alpha")), _grid_sql(_GC, _GZ, "1e6") + "SELECT c, z, round(alpha, 9) AS alpha FROM t")
add("zipf_beta", lambda s, d: _curves(s, d).select("c", "z", F.round(F.log("beta"), 6).alias("ln_beta")), _grid_sql(_GC, _GZ, "1e6") + "SELECT c, z, round(ln(beta), 6) AS ln_beta FROM t")
add("zipf_partials", lambda s, d: _curves(s, d).select("c", "z", F.round("s", 6).alias("s"), F.round("r", 6).alias("r")), _grid_sql(_GC, _GZ, "1e6") + "SELECT c, z, round(s, 6) AS s, round(r, 6) AS r FROM t")
_G4 = ["l_linenumber", "l_discount", "l_quantity", "l_suppkey"]
add("eq4_zipf_single", lambda s, d: Z.curves(s, lineitem(s, d).count(), _cards(s, d, "lineitem", _G4), _GZ).select("c", "z", F.round("d", 3).alias("d"), F.round("t", 3).alias("t")), _grid_sql(_cards_sql("lineitem", _G4), _GZ, _rows_sql("lineitem")) + "SELECT c, z, round(d, 3) AS d, round(t, 3) AS t FROM t")
_CURVE = ["alpha", "beta", "d", "t"]


def _fig(cs, zs, n):
    return lambda s, d: Z.curves(s, *(x(s, d) if callable(x) else x for x in (n, cs)), zs).select("c", "z", F.round("alpha", 9).alias("alpha"), F.round(F.log("beta"), 6).alias("ln_beta"), F.round("d", 2).alias("d"), F.round("t", 2).alias("t"))


_F3 = ["l_linenumber", "l_discount", "l_quantity", "l_suppkey", "l_partkey"]
add("fig3_zipf_vs_cardinality", _fig(lambda s, d: _cards(s, d, "lineitem", _F3), [1.0], lambda s, d: lineitem(s, d).count()), _grid_sql(_cards_sql("lineitem", _F3), [1.0], _rows_sql("lineitem")) + "SELECT c, z, round(alpha, 9) AS alpha, round(ln(beta), 6) AS ln_beta, round(d, 2) AS d, round(t, 2) AS t FROM t")
_F4 = ["p_type", "p_partkey"]  # keys of more parts than customers have rows, and types of fewer
add("fig4_zipf_vs_skew", _fig(lambda s, d: _cards(s, d, "part", _F4), [0.25, 0.5, 1.0, 1.5, 2.0, 3.0], lambda s, d: table(s, d, "customer").count()), _grid_sql(_cards_sql("part", _F4), [0.25, 0.5, 1.0, 1.5, 2.0, 3.0], _rows_sql("customer")) + "SELECT c, z, round(alpha, 9) AS alpha, round(ln(beta), 6) AS ln_beta, round(d, 2) AS d, round(t, 2) AS t FROM t")
add("zipf_monotone", lambda s, d: _curves(s, d).agg(*[F.count_if(F.col(c) > 1e-6).alias(f"up_{c[2:]}") for c in ("d_alpha_c", "d_beta_c", "d_d_c")], F.count_if(F.col("d_t_c") < -1e-6).alias("down_t_c"), F.count_if(F.col("d_d_z") < -1e-6).alias("down_d_z"), F.count_if(F.col("d_t_z") > 1e-6).alias("up_t_z")),
    _grid_sql(_GC, _GZ, "1e6") + """, l AS (SELECT alpha - lag(alpha) OVER c AS da, beta - lag(beta) OVER c AS db, d - lag(d) OVER c AS dd, t - lag(t) OVER c AS dt, d - lag(d) OVER z AS ddz, t - lag(t) OVER z AS dtz
    FROM t WINDOW c AS (PARTITION BY z ORDER BY c), z AS (PARTITION BY c ORDER BY z)) SELECT count(*) FILTER (da > 1e-6) AS up_alpha_c, count(*) FILTER (db > 1e-6) AS up_beta_c, count(*) FILTER (dd > 1e-6) AS up_d_c,
    count(*) FILTER (dt < -1e-6) AS down_t_c, count(*) FILTER (ddz < -1e-6) AS down_d_z, count(*) FILTER (dtz > 1e-6) AS up_t_z FROM l""")
add("zipf_fit_regression", lambda s, d: _rounded(profile.zipf_regression(table(s, d, "documents"), ["lang"]).unionByName(profile.zipf_regression(table(s, d, "conversations"), ["role", "turn"])), "z", places=6),
    " UNION ALL ".join(f"SELECT '{c}' AS \"column\", round(-regr_slope(ln(n), ln(r)), 6) AS z FROM (SELECT n, row_number() OVER (ORDER BY n DESC, v) AS r FROM (SELECT {c}::VARCHAR AS v, count(*) AS n FROM {t} GROUP BY 1))" for t, c in (("documents", "lang"), ("conversations", "role"), ("conversations", "turn"))))
add("zipf_fit_mle", lambda s, d: s.createDataFrame([(c, profile.zipf_mle(table(s, d, t), c)) for t, c in (("documents", "lang"), ("conversations", "role"), ("events", "event_type"))], "column string, z double"))


def _skews(s, d):
    _, stats = from_frame(table(s, d, "part"), ["p_type", "p_brand", "p_size"])
    return s.createDataFrame([(x.name, round(x.collision, 9), round(x.entropy, 9), round(x.max_share, 9)) for x in stats], "column string, collision double, entropy double, max_share double")


add("skew_scores", _skews, f"SELECT \"column\", sum_p2 AS collision, entropy, max_share FROM ({_profile_sql('part', ['p_type', 'p_brand', 'p_size'])})")
_MIXED = [(10, 0.0), (20, 2.0), (40, 0.5), (60, 2.0), (100, 1.0)]
add("zipf_codes_events", lambda s, d: synth.derived(events(s, d), "event_id", _MIXED), synth.derived_sql("events", "event_id", _MIXED))


def _eq6(method):
    def run(s, d):
        out = []
        for z in (0.5, 1.0, 2.0):
            for e in E.estimate(W.same_skew(z)[:3], 1e6, method):
                out.append((z, e.k, round(e.t, 2)))
        return s.createDataFrame(out, "z double, k int, t_k double")

    return run


_E6 = ["l_linenumber", "l_discount", "l_quantity"]


def _eq6_lineitem(s, d):
    n, cs, out = lineitem(s, d).count(), [table(s, d, "lineitem", [c]).distinct().count() for c in _E6], []
    for z in (0.5, 1.0, 2.0):
        out += [(z, e.k, round(e.t, 2)) for e in E.estimate([zipf_column(f"c{i + 1}", c, z) for i, c in enumerate(cs)], n, "zipf_common_z")]
    return s.createDataFrame(out, "z double, k int, t_k double")


_zm = ", ".join(f"j{i} AS (SELECT z, j, pow(j::DOUBLE, -z) / sum(pow(j::DOUBLE, -z)) OVER (PARTITION BY z) AS p FROM (SELECT unnest([0.5, 1.0, 2.0]::DOUBLE[]) AS z), range(1, {c + 1}) t(j))" for i, c in enumerate((10, 20, 40)))
_eq6sql = f"WITH {_zm} SELECT z, 1 AS k, round(1e6 - coalesce(sum(1e6 * p - 1) FILTER (1e6 * p > 1), 0), 2) AS t_k FROM j0 GROUP BY z UNION ALL SELECT a.z, 2, round(1e6 - coalesce(sum(1e6 * a.p * b.p - 1) FILTER (1e6 * a.p * b.p > 1), 0), 2) FROM j0 a JOIN j1 b ON a.z = b.z GROUP BY a.z UNION ALL SELECT a.z, 3, round(1e6 - coalesce(sum(1e6 * a.p * b.p * c.p - 1) FILTER (1e6 * a.p * b.p * c.p > 1), 0), 2) FROM j0 a JOIN j1 b ON a.z = b.z JOIN j2 c ON a.z = c.z GROUP BY a.z"
_zl = f"cd AS (SELECT count(*)::DOUBLE AS n, {', '.join(f'count(DISTINCT {c}) AS c{i}' for i, c in enumerate(_E6))} FROM lineitem), " + ", ".join(
    f"j{i} AS (SELECT z, j, pow(j::DOUBLE, -z) / sum(pow(j::DOUBLE, -z)) OVER (PARTITION BY z) AS p FROM (SELECT unnest([0.5, 1.0, 2.0]::DOUBLE[]) AS z), (SELECT unnest(range(1, c{i} + 1)) AS j FROM cd))" for i in range(3))
add("eq6_common_z", _eq6_lineitem, _eq6sql.replace(_zm, _zl).replace("1e6", _rows_sql("lineitem")))
add("product_spectrum", _eq6("zipf_product_spectrum"), _eq6sql)

# ---- tables of the experiments ----
for _w in ("low", "high"):
    add(f"table{1 if _w == 'low' else 2}_lineitem_{_w}_first", lambda s, d, w=_w: W.table1_lineitem(s, d, w), S.compare("lineitem", W.lineitem_order(_w), _w))


def _uniform_sql(cards):
    v = ", ".join(f"({k + 1}, {c}, {math.prod(cards[:k + 1])}::BIGINT)" for k, c in enumerate(cards))
    return f"SELECT k, c::BIGINT AS c, m AS max_chunks, round(e)::BIGINT AS exp_chunks, 2 * m + c - 2 AS max_runs, round(2 * e + c - 2)::BIGINT AS exp_runs FROM (SELECT k, c, m, m * (1 - CASE WHEN m < 1000 THEN pow(1 - 1.0::DOUBLE / m, 1000000) ELSE exp(-1e6 * (x + x * x / 2 + x * x * x / 3 + x * x * x * x / 4)) END) AS e FROM (SELECT *, 1.0::DOUBLE / m AS x FROM (VALUES {v}) t(k, c, m)))"


add("table1_expected", lambda s, d: W.uniform_expected(s, W.CARDS, 1e6), _uniform_sql(W.CARDS))
add("table2_expected", lambda s, d: W.uniform_expected(s, W.CARDS[::-1], 1e6), _uniform_sql(W.CARDS[::-1]))
add("accidental_lineitem", lambda s, d: C.count_frame(lineitem(s, d), HIGH).where("k > 3").select("column", "t_k", "chunks", F.round(F.col("merges") / F.col("t_k"), 9).alias("share")),
    f"SELECT \"column\", t_k, chunks, round(merges / t_k, 9) AS share FROM ({S.chunk_counts('lineitem', HIGH)}) WHERE k > 3")
for _z in W.ZS:
    for _o in ("low", "high"):
        _specs = [(c, _z) for c in W.CARDS]
        _cols = [f"c{i + 1}" for i in range(6)][:: 1 if _o == "low" else -1]
        add(f"table3_zipf_z{str(_z).replace('.', '_')}_{_o}", lambda s, d, sp=_specs, c=_cols: C.count_frame(synth.derived(events(s, d), "event_id", sp), c),
            S.chunk_counts(f"({synth.derived_sql('events', 'event_id', _specs)})", _cols))


def _table3_summary(s, d):
    parts = []
    n = float(events(s, d).count())
    for z in W.ZS:
        df = C.distinct_tuples(synth.derived(events(s, d), "event_id", [(c, z) for c in W.CARDS]), [f"c{i + 1}" for i in range(6)])
        for o in ("low", "high"):
            stats = W.same_skew(z, o)
            cols = [x.name for x in stats]
            got = W.observed(df.select(*cols), cols, [x.domain for x in stats])["total"]
            est = E.total_runs(stats, n, "uniform" if z == 0 else "zipf_product_spectrum")
            fixed = E.total_runs(stats, n, "independent_hist", "boundary")
            parts.append((z, o, est, fixed, got, est / got))
    return s.createDataFrame(parts, "z double, ord string, predicted double, corrected double, observed long, overprediction double")


add("table3_summary", _table3_summary)
add("table3_observed", lambda s, d: W.derived_totals(s, events(s, d), [(z, o, [(c, z) for c in W.CARDS], ids) for z in W.ZS for o, ids in (("low", range(1, 7)), ("high", range(6, 0, -1)))], "z double, ord string, observed long"),
    " UNION ALL ".join(f"SELECT {z}::DOUBLE AS z, '{o}' AS ord, runs AS observed FROM ({S.total_runs('(' + synth.derived_sql('events', 'event_id', [(c, z) for c in W.CARDS]) + ')', [f'c{i}' for i in ids], [W.CARDS[i - 1] for i in ids])})" for z in W.ZS for o, ids in (("low", range(1, 7)), ("high", range(6, 0, -1)))))
add("table4_observed", lambda s, d: W.derived_totals(s, events(s, d), [(c, o, [(c, z) for z in W.ZS], ids) for c in W.CARDS for o, ids in (("lowskew", range(1, 5)), ("highskew", range(4, 0, -1)))], "c int, ord string, observed long"),
    " UNION ALL ".join(f"SELECT {c} AS c, '{o}' AS ord, runs AS observed FROM ({S.total_runs('(' + synth.derived_sql('events', 'event_id', [(c, z) for z in W.ZS]) + ')', [f'c{i}' for i in ids], [c] * 4)})" for c in W.CARDS for o, ids in (("lowskew", range(1, 5)), ("highskew", range(4, 0, -1)))))
# the experiments at the published numbers of rows, on generated tables, beside the published observations (thousands of runs)
add("generated_table1", lambda s, d: W.generated_uniform(s, W.CARDS, "low"))
add("generated_table2", lambda s, d: W.generated_uniform(s, W.CARDS[::-1], "high"))
for _z in W.ZS:
    add(f"generated_table3_z{str(_z).replace('.', '_')}", lambda s, d, z=_z: W.generated_same_skew(s, z))
for _c in W.CARDS:
    add(f"generated_table4_c{_c}", lambda s, d, c=_c: W.generated_same_cardinality(s, c))
# fixed values: the printed predictions in thousands (56,281 in print, from counts rounded before they are summed)
add("table3_predicted", lambda s, d: s.createDataFrame([(z, round(W.table3_total(z, "low") / 1e3), round(W.table3_total(z, "high") / 1e3)) for z in W.ZS], "z double, low_first long, high_first long"),
    "SELECT z::DOUBLE AS z, l::BIGINT AS low_first, h::BIGINT AS high_first FROM (VALUES (0, 38559, 56282), (0.5, 38506, 55904), (1, 25254, 35629), (2, 2065, 2557)) t(z, l, h)")
for _c in W.CARDS:
    for _o, _zs in (("lowskew", [1, 2, 3, 4]), ("highskew", [4, 3, 2, 1])):
        _specs, _cols = [(_c, z) for z in W.ZS], [f"c{i}" for i in _zs]
        add(f"table4_zipf_c{_c}_{_o}", lambda s, d, sp=_specs, c=_cols: C.count_frame(synth.derived(events(s, d), "event_id", sp), c),
            S.chunk_counts(f"({synth.derived_sql('events', 'event_id', _specs)})", _cols))
add("table4_predicted", lambda s, d: s.createDataFrame([(c, round(W.table4_total(c, "lowskew") / 1e3), round(W.table4_total(c, "highskew") / 1e3)) for c in W.CARDS], "c int, low_skew_first long, high_skew_first long"),
    "SELECT c::INTEGER AS c, l::BIGINT AS low_skew_first, h::BIGINT AS high_skew_first FROM (VALUES (10, 22, 22), (20, 326, 326), (40, 1864, 1860), (60, 3767, 3638), (80, 6016, 5472), (100, 8706, 7353)) t(c, l, h)")


def _table4_summary(s, d):
    parts, n = [], float(events(s, d).count())
    for c in W.CARDS:
        df = C.distinct_tuples(synth.derived(events(s, d), "event_id", [(c, z) for z in W.ZS]), [f"c{i + 1}" for i in range(4)])
        for o in ("lowskew", "highskew"):
            stats = W.same_cardinality(c, o)
            cols = [x.name for x in stats]
            got = W.observed(df.select(*cols), cols, [c] * 4)["total"]
            parts.append((c, o, E.total_runs(stats, n, "common_bounded"), E.total_runs(stats, n, "independent_hist", "boundary"), got))
    return s.createDataFrame(parts, "c int, ord string, predicted double, corrected double, observed long")


add("table4_summary", _table4_summary)


def _sizes(s, d, cards=tuple(W.CARDS)):
    """(c, ord, k, column, word_bytes, container_bytes, run_bytes) of the four-column tables in both skew orders."""
    out = None
    for c in cards:
        df = synth.derived(events(s, d), "event_id", [(c, z) for z in W.ZS])
        n = events(s, d).count()
        for o, ids in (("lowskew", [1, 2, 3, 4]), ("highskew", [4, 3, 2, 1])):
            cols = [f"c{i}" for i in ids]
            ch = C.list_chunks(df, cols)
            w = size.word_aligned(ch, n).select("column", F.col("bytes").alias("word_bytes"))
            x = w.join(size.containers(ch).withColumnRenamed("bytes", "container_bytes"), "column").join(size.run_bytes(ch).select("column", F.col("bytes").alias("run_bytes")), "column")
            x = x.select(F.lit(c).alias("c"), F.lit(o).alias("ord"), F.array_position(F.lit(cols), F.col("column")).cast("int").alias("k"), "column", "word_bytes", "container_bytes", "run_bytes")
            out = x if out is None else out.unionByName(x)
    return out


add("fig7_sizes_by_column", lambda s, d: _sizes(s, d, (20, 100)))
add("table5_sizes", lambda s, d: _sizes(s, d).groupBy("c", "ord").agg(*[F.sum(c).alias(c) for c in ("word_bytes", "container_bytes", "run_bytes")]))
add("fig7_last_column_share", lambda s, d: _sizes(s, d, (100,)).groupBy("c", "ord").agg((F.max(F.when(F.col("k") == 4, F.col("word_bytes"))) / F.sum("word_bytes")).alias("share")))


def _right_calls(s, d):
    x = _sizes(s, d).groupBy("c", "ord").agg(F.sum("word_bytes").alias("b")).groupBy("c").pivot("ord", ["lowskew", "highskew"]).sum("b")
    return x.agg(F.count_if(F.col("highskew") < F.col("lowskew")).alias("right"), F.count(F.lit(1)).alias("tables"))


add("right_call_rate", _right_calls)

# ---- measures ----
add("error_pct", lambda s, d: W.table1_lineitem(s, d, "high").select("column", "error_pct"), f"SELECT \"column\", error_pct FROM ({S.compare('lineitem', HIGH, 'high')})")
add("overprediction", lambda s, d: W.table1_lineitem(s, d, "high").agg(F.round(F.sum("exp_runs") / F.sum("actual_runs"), 6).alias("ratio")), f"SELECT round(sum(exp_runs) / sum(actual_runs), 6) AS ratio FROM ({S.compare('lineitem', HIGH, 'high')})")


def _advantage(s, d):
    a = W.table1_lineitem(s, d, "low").agg(F.sum("exp_runs").alias("pl"), F.sum("actual_runs").alias("al"))
    b = W.table1_lineitem(s, d, "high").agg(F.sum("exp_runs").alias("ph"), F.sum("actual_runs").alias("ah"))
    return a.crossJoin(b).select(F.round(F.col("ph") / F.col("pl"), 6).alias("predicted"), F.round(F.col("ah") / F.col("al"), 6).alias("observed"))


add("order_advantage", _advantage, f"SELECT round(b.p / a.p, 6) AS predicted, round(b.o / a.o, 6) AS observed FROM (SELECT sum(exp_runs) p, sum(actual_runs) o FROM ({S.compare('lineitem', LOW, 'low')})) a, (SELECT sum(exp_runs) p, sum(actual_runs) o FROM ({S.compare('lineitem', HIGH, 'high')})) b")
add("ablation_estimators", lambda s, d: W.ablation(lineitem(s, d), LOW, "low").unionByName(W.ablation(lineitem(s, d), HIGH, "high")))

# ---- orders ----
_ADVICE = {"part": ["p_type", "p_brand", "p_size", "p_name"], "customer": ["c_mktsegment", "c_nationkey"], "orders": ["o_orderstatus", "o_orderpriority"], "documents": ["lang", "source"], "conversations": ["role", "turn"], "labels": ["quality", "toxic"]}
for _t, _cols in _ADVICE.items():
    add(f"order_advice_{_t}", lambda s, d, t=_t, c=_cols: W.advice(table(s, d, t), c))
    for _o, _cc in (("given", _cols), ("reversed", _cols[::-1])):
        add(f"runs_{_t}_{_o}", lambda s, d, t=_t, c=_cc: C.count_frame(table(s, d, t), c), S.chunk_counts(_t, _cc))
_RULES = {
    "cardinality_asc": "ORDER BY c, \"column\"", "cardinality_desc": "ORDER BY c DESC, \"column\"", "skew_desc": "ORDER BY sum_p2 DESC, \"column\"", "skew_asc": "ORDER BY sum_p2, \"column\"",
    "cardinality_then_skew": "ORDER BY c, sum_p2 DESC, \"column\""}
for _r, _by in _RULES.items():
    def _rule(s, d, r=_r):
        n, stats = from_frame(table(s, d, "part"), _ADVICE["part"])
        return s.createDataFrame([(i + 1, c) for i, c in enumerate(O.choose(stats, n, r, skew_by="collision").columns)], "k long, column string")

    add(f"order_rule_{_r}", _rule, f"SELECT row_number() OVER ({_by}) AS k, \"column\" FROM ({_profile_sql('part', _ADVICE['part'])})")
add("order_exhaustive_part", lambda s, d: W.exhaustive(table(s, d, "part"), ["p_type", "p_brand", "p_size"]),
    " UNION ALL ".join(f"SELECT '{','.join(p)}' AS ord, runs AS measured_runs FROM ({S.total_runs('part', list(p))})" for p in itertools.permutations(["p_type", "p_brand", "p_size"])))


def _dp(s, d):
    n, stats = from_frame(table(s, d, "part"), _ADVICE["part"])
    a, b = O.choose(stats, n, "estimate_optimal"), O.choose(stats, n, "estimate_exhaustive")
    g, c = O.choose(stats, n, "estimate_greedy"), O.choose(stats, n, "cardinality_then_skew")
    return s.createDataFrame([(x.strategy, ",".join(x.columns), round(x.predicted_runs, 1)) for x in (a, b, g, c)], "strategy string, columns string, predicted_runs double")


add("order_dp_part", _dp)


def _dp_orders(s, d):
    n, stats = from_frame(table(s, d, "orders"), ["o_orderpriority", "o_orderstatus"])
    spec = O.choose(stats, n, "estimate_optimal")
    return s.createDataFrame([(",".join(spec.columns),)], "columns string")


add("order_dp_orders", _dp_orders,
    "WITH a AS (SELECT count(*)::DOUBLE AS w FROM orders GROUP BY o_orderstatus), b AS (SELECT count(*)::DOUBLE AS w FROM orders GROUP BY o_orderpriority), n AS (SELECT count(*)::DOUBLE AS n FROM orders), "
    "one AS (SELECT 'o_orderstatus,o_orderpriority' AS columns, sum(1 - pow(1 - w / n, n)) AS t1 FROM a, n UNION ALL SELECT 'o_orderpriority,o_orderstatus', sum(1 - pow(1 - w / n, n)) FROM b, n), "
    "two AS (SELECT sum(1 - pow(1 - a.w / n * b.w / n, n)) AS t2 FROM a, b, n), c AS (SELECT (SELECT count(*) FROM a) + (SELECT count(*) FROM b) AS c) "
    "SELECT columns FROM one, two, c ORDER BY 2 * (t1 + t2) + c - 4, columns LIMIT 1")
add("order_mixed_rule_vs_best", lambda s, d: s.createDataFrame([(x, ",".join((o := O.choose([W.zipf_column(f"c{c}z{z}", c, z) for c, z in _MIXED], 1e6, x)).columns), o.predicted_runs) for x in ("cardinality_then_skew", "estimate_greedy", "estimate_optimal")], "strategy string, columns string, predicted_runs double"))


def _tuple_order_sql(src, cols):
    """Every order of the columns by its sum of 2 T_k + C_k - 2; the least, then the one nearest to the order given."""
    def distinct(of):
        return f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(of)} FROM {src}))"

    each = [f"SELECT {i} AS place, '{','.join(o)}' AS columns, ({' + '.join(f'2 * {distinct(o[:k + 1])} + {distinct(o[k:k + 1])} - 2' for k in range(len(o)))})::BIGINT AS runs_bound" for i, o in enumerate(itertools.permutations(cols))]
    return f"SELECT columns, runs_bound FROM ({' UNION ALL '.join(each)}) ORDER BY runs_bound, place LIMIT 1"


add("order_correlation_aware", lambda s, d: s.createDataFrame([(",".join((r := O.best_by_measured_tuples(table(s, d, "part"), ["p_type", "p_brand", "p_size"]))[0]), int(r[1]))], "columns string, runs_bound long"),
    _tuple_order_sql("part", ["p_type", "p_brand", "p_size"]))
add("natural_order_chunks", lambda s, d: C.count_frame(events(s, d).select("event_id", "event_type"), ["event_id", "event_type"], "rows").where("k = 2").select("column", "chunks"),
    "SELECT 'event_type' AS \"column\", (count(*) FILTER (p IS NULL OR p <> event_type))::BIGINT AS chunks FROM (SELECT event_type, lag(event_type) OVER (ORDER BY event_id) AS p FROM events)")


def _reflected(s, d):
    df = table(s, d, "part")
    cols = ["p_type", "p_brand", "p_size"]
    coded = encode.apply_codes(df.select(*cols), encode.rank_codes(df, cols), cols)
    keyed, keys = rows.reflected_keys(coded, cols)
    got = C.first_diff(keyed, cols, presorted=keys)
    return s.createDataFrame([(i + 1, c, got["tuples"][i], got["chunks"][i]) for i, c in enumerate(cols)], "k int, column string, t_k long, chunks long")


def _reflected_sql():
    cols = ["p_type", "p_brand", "p_size"]
    q = ", ".join(f"dense_rank() OVER (ORDER BY {c}) - 1 AS {c}, (SELECT count(DISTINCT {c}) FROM part) AS n{i}" for i, c in enumerate(cols))
    return f"""WITH z AS (SELECT {q} FROM part), r0 AS (SELECT *, p_type AS r0, p_type % 2 AS e0 FROM z),
    r1 AS (SELECT *, CASE WHEN e0 = 1 THEN n1 - 1 - p_brand ELSE p_brand END AS r1 FROM r0), r1e AS (SELECT *, (e0 * n1 + r1) % 2 AS e1 FROM r1),
    r2 AS (SELECT *, CASE WHEN e1 = 1 THEN n2 - 1 - p_size ELSE p_size END AS r2 FROM r1e), s AS (SELECT *, row_number() OVER (ORDER BY r0, r1, r2) AS rn FROM r2),
    d0 AS (SELECT *, {', '.join(f'(rn = 1 OR {c} <> lag({c}) OVER (ORDER BY rn)) AS x{i}' for i, c in enumerate(cols))} FROM s)
    """ + " UNION ALL ".join(f"SELECT {i + 1} AS k, '{c}' AS \"column\", (count(*) FILTER ({' OR '.join(f'x{j}' for j in range(i + 1))}))::BIGINT AS t_k, (count(*) FILTER (x{i}))::BIGINT AS chunks FROM d0" for i, c in enumerate(cols))


add("reflected_order_chunks", _reflected, _reflected_sql())


def _recoded(s, d):
    df, cols = table(s, d, "part"), ["p_type", "p_brand", "p_size"]
    return C.count_frame(encode.apply_codes(df.select(*cols), encode.rank_codes(df, cols, by="frequency"), cols), cols)


_freq = "(SELECT " + ", ".join(f"f{i}.r AS {c}" for i, c in enumerate(["p_type", "p_brand", "p_size"])) + " FROM part " + " ".join(f"JOIN (SELECT {c} AS v, row_number() OVER (ORDER BY count(*) DESC, {c}) AS r FROM part GROUP BY {c}) f{i} ON part.{c} = f{i}.v" for i, c in enumerate(["p_type", "p_brand", "p_size"])) + ")"
add("frequency_recode_chunks", _recoded, S.chunk_counts(_freq, ["p_type", "p_brand", "p_size"]))


def _regret(s, d):
    return W.advice(table(s, d, "part"), _ADVICE["part"][:3]).select("strategy", "measured_runs", F.round("regret", 6).alias("regret"))


add("regret", _regret)

# ---- correlation ----
add("joint_vs_independent_nation_region", lambda s, d: _joint_ind(s, d), None)


def _joint_ind(s, d):
    df = table(s, d, "customer", ["c_nationkey"]).join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name")
    n, stats = from_frame(df, ["r_name", "n_name"])
    ind = E.tuple_counts(stats, n, "independent")
    joint = C.tuple_counts(df, ["r_name", "n_name"])
    return joint.join(s.createDataFrame([(k + 1, round(t, 3)) for k, t in enumerate(ind)], "k int, independent double"), "k").select("k", F.col("t_k").alias("joint"), "independent")


ORACLES["joint_vs_independent_nation_region"] = """WITH t AS (SELECT r_name, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey), n AS (SELECT count(*) AS n FROM t),
a AS (SELECT count(*)::DOUBLE / (SELECT n FROM n) AS p FROM t GROUP BY r_name), b AS (SELECT count(*)::DOUBLE / (SELECT n FROM n) AS p FROM t GROUP BY n_name)
SELECT 1 AS k, (SELECT count(DISTINCT r_name) FROM t)::BIGINT AS joint, (SELECT round(sum(1 - pow(1 - p, n)), 3) FROM a, n) AS independent
UNION ALL SELECT 2, (SELECT count(*) FROM (SELECT DISTINCT r_name, n_name FROM t))::BIGINT, (SELECT round(sum(1 - pow(1 - a.p * b.p, n)), 3) FROM a, b, n)"""
add("shipdate_hierarchy", lambda s, d: C.count_frame(table(s, d, "lineitem").select(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m"), F.dayofmonth("l_shipdate").alias("dd")), ["y", "m", "dd"]),
    S.chunk_counts("(SELECT year(l_shipdate) AS y, month(l_shipdate) AS m, day(l_shipdate) AS dd FROM lineitem)", ["y", "m", "dd"]))
add("binned_shipdate_runs", lambda s, d: C.count_frame(table(s, d, "lineitem").select(F.date_trunc("month", "l_shipdate").cast("date").alias("mon"), F.floor(F.col("l_extendedprice") / 10000).alias("bin")), ["mon", "bin"]),
    S.chunk_counts("(SELECT date_trunc('month', l_shipdate)::DATE AS mon, floor(l_extendedprice / 10000)::BIGINT AS bin FROM lineitem)", ["mon", "bin"]))
add("json_props_runs", lambda s, d: C.count_frame(events(s, d).select("event_type", F.get_json_object("props", "$.k").cast("int").alias("k1")), ["event_type", "k1"]),
    S.chunk_counts("(SELECT event_type, (props::JSON ->> '$.k')::INT AS k1 FROM events)", ["event_type", "k1"]))

# ---- index, sizes, predicates ----
_IDX = ["l_returnflag", "l_tax", "l_quantity"]


def _index(s, d):
    return C.list_chunks(lineitem(s, d, _IDX), _IDX)


add("size_uncompressed", lambda s, d: (lambda p: p.select("column", F.ceil(F.col("n") * F.col("c") / 8).alias("bytes")))(profile.columns(lineitem(s, d), LOW)),
    " UNION ALL ".join(f"SELECT '{c}' AS \"column\", ceil(count(*) * count(DISTINCT {c}) / 8)::BIGINT AS bytes FROM lineitem" for c in LOW))
_runs_sql = f"SELECT \"column\", (2 * count(*) + count(DISTINCT value) - 2)::BIGINT AS runs FROM ({S.chunk_list('lineitem', _IDX)}) GROUP BY 1"
add("size_rle", lambda s, d: size.run_bytes(_index(s, d)), f"SELECT \"column\", runs, runs * 4 AS bytes FROM ({_runs_sql})")
add("size_column_rle", lambda s, d: size.column_bytes(_index(s, d)), f"SELECT \"column\", (count(*) * 8)::BIGINT AS bytes FROM ({S.chunk_list('lineitem', _IDX)}) GROUP BY 1")
_words = f"""WITH ch AS MATERIALIZED ({S.chunk_list('lineitem', _IDX)}), bit AS (SELECT "column" AS col, value, unnest(range(start, start + len)) AS pos FROM ch), g AS (SELECT col, value, pos // 31 AS g, count(*) AS n FROM bit GROUP BY ALL),
n AS (SELECT count(*) AS n, (count(*) + 30) // 31 AS groups FROM lineitem), k AS (SELECT *, n = 31 AS full_word, lag(g) OVER w AS pg, lag(n) OVER w AS pn FROM g WINDOW w AS (PARTITION BY col, value ORDER BY g)),
a AS (SELECT col, value, count(*) FILTER (NOT full_word) AS lit, count(*) FILTER (full_word AND NOT (pg IS NOT NULL AND pg = g - 1 AND pn = 31)) AS ones,
 count(*) FILTER (coalesce(pg, -1) < g - 1) + (max(g) < (SELECT groups FROM n) - 1)::INT AS zeros FROM k GROUP BY ALL)
SELECT col AS "column", sum(lit)::BIGINT AS literals, sum(ones)::BIGINT AS ones, sum(zeros)::BIGINT AS zeros, (sum(lit + ones + zeros) * 4)::BIGINT AS bytes FROM a GROUP BY 1"""
add("size_word_aligned", lambda s, d: size.word_aligned(_index(s, d), lineitem(s, d).count()), _words)
add("size_container", lambda s, d: size.containers(_index(s, d)),
    f"""WITH ch AS MATERIALIZED ({S.chunk_list('lineitem', _IDX)}), b AS (SELECT "column" AS col, value, start, start + len AS e, unnest(range(start // 65536, (start + len - 1) // 65536 + 1)) AS k FROM ch),
    p AS (SELECT col, value, k, sum(least(e, (k + 1) * 65536) - greatest(start, k * 65536)) AS card, count(*) AS runs FROM b GROUP BY ALL)
    SELECT col AS "column", sum(least(card * 2, 8192, runs * 4 + 2) + 4)::BIGINT AS bytes FROM p GROUP BY 1""")
add("index_eq", lambda s, d: B.count(B.select_rows(_index(s, d), "l_returnflag", F.col("value") == "R")), "SELECT count(*)::BIGINT AS n_rows FROM lineitem WHERE l_returnflag = 'R'")
add("index_range", lambda s, d: B.count(B.select_rows(_index(s, d), "l_quantity", F.col("value").cast("double").between(10, 20))), "SELECT count(*)::BIGINT AS n_rows FROM lineitem WHERE l_quantity BETWEEN 10 AND 20")


def _and_or(s, d):
    x = _index(s, d)
    a = B.select_rows(x, "l_returnflag", F.col("value") == "A")
    b = B.select_rows(x, "l_quantity", F.col("value").cast("double") < 5)
    c = B.select_rows(x, "l_tax", F.col("value").cast("double") == 0.02)
    return B.count(B.either(B.both(a, b), c, lineitem(s, d).count()))


add("index_and_or", _and_or, "SELECT count(*)::BIGINT AS n_rows FROM lineitem WHERE (l_returnflag = 'A' AND l_quantity < 5) OR l_tax = 0.02")
add("index_not", lambda s, d: B.count(B.negate(B.select_rows(_index(s, d), "l_returnflag", F.col("value") == "N"), lineitem(s, d).count())), "SELECT count(*)::BIGINT AS n_rows FROM lineitem WHERE NOT l_returnflag = 'N'")


def _dense(s, d):
    x = rows.with_positions(table(s, d, "orders", ["o_orderstatus", "o_orderpriority"]), ["o_orderstatus", "o_orderpriority"])
    return B.dense(x, "pos", "o_orderstatus"), B.dense(x, "pos", "o_orderpriority")


add("bitmap_counts", lambda s, d: _dense(s, d)[1].groupBy("value").agg(F.sum(F.bitmap_count("bits")).cast("long").alias("n_rows")), "SELECT o_orderpriority AS value, count(*)::BIGINT AS n_rows FROM orders GROUP BY 1")
add("bitmap_dense_and", lambda s, d: (lambda p: B.dense_both_count(p[0], F.col("value").isin("F", "O"), p[1], F.col("value") == "1-URGENT"))(_dense(s, d)), "SELECT count(*)::BIGINT AS n_rows FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_orderpriority = '1-URGENT'")


def _index_roundtrip(s, d):
    path = fresh_path(s, "index")
    B.save(_index(s, d), path)
    return B.load(s, path).groupBy("column").agg(F.count(F.lit(1)).alias("chunks"), F.sum("len").cast("long").alias("n_rows"))


add("index_roundtrip", _index_roundtrip, f"SELECT \"column\", count(*)::BIGINT AS chunks, sum(len)::BIGINT AS n_rows FROM ({S.chunk_list('lineitem', _IDX)}) GROUP BY 1")


def _ordered_write(s, d):
    out = None
    for which in ("low", "high"):
        for fmt in ("parquet", "orc"):
            path = fresh_path(s, f"ordered-{which}")
            io.write_ordered(lineitem(s, d), W.lineitem_order(which), path, fmt)
            x = size.file_bytes(s, path).select(F.lit(which).alias("ord"), F.lit(fmt).alias("fmt"), "files", "bytes")
            out = x if out is None else out.unionByName(x)
    return out


add("ordered_write_sizes", _ordered_write)


def _advisor(s, d):
    n, stats = from_frame(lineitem(s, d), LOW)
    return s.createDataFrame([(a.column, round(a.predicted_runs, 1), round(a.predicted_bytes, 1), round(a.benefit, 6), a.chosen) for a in advisor.choose_indexes(stats, n, dict.fromkeys(LOW, 1.0), 2 * n)],
                             "column string, predicted_runs double, predicted_bytes double, benefit double, chosen boolean")


add("advisor_budget", _advisor)

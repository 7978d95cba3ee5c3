"""SQL twins (DuckDB) of the methods, for the oracle."""
from __future__ import annotations


def chunk_cte(src: str, cols: list[str]) -> str:
    """s: sorted rows with rn; d: per row, whether column i changes (x_i) and whether the prefix does (y_i)."""
    keys = ", ".join(f"{c} ASC NULLS FIRST" for c in cols)
    xs = ", ".join(f"(rn = 1 OR {c} IS DISTINCT FROM lag({c}) OVER (ORDER BY rn)) AS x{i}" for i, c in enumerate(cols))
    ys = ", ".join("(" + " OR ".join(f"x{j}" for j in range(i + 1)) + f") AS y{i}" for i in range(len(cols)))
    return (f"s AS (SELECT {', '.join(cols)}, row_number() OVER (ORDER BY {keys}) AS rn FROM {src}), "
            f"d0 AS (SELECT *, {xs} FROM s), d AS (SELECT *, {ys} FROM d0)")


def chunk_counts(src: str, cols: list[str]) -> str:
    """(k, column, t_k, chunks, merges)."""
    parts = " UNION ALL ".join(
        f"SELECT {i + 1} AS k, '{c}' AS \"column\", (count(*) FILTER (y{i}))::BIGINT AS t_k, (count(*) FILTER (x{i}))::BIGINT AS chunks, ((count(*) FILTER (y{i})) - (count(*) FILTER (x{i})))::BIGINT AS merges FROM d"
        for i, c in enumerate(cols))
    return f"WITH {chunk_cte(src, cols)} {parts}"


def marginals(src: str, cols: list[str]) -> str:
    """CTEs m1..mM: (q, v) of each column."""
    return ", ".join(f"m{i + 1} AS (SELECT {c} AS v, count(*)::DOUBLE / (SELECT count(*) FROM {src}) AS q FROM {src} GROUP BY {c})" for i, c in enumerate(cols))


def products(k: int) -> str:
    """Select of p over the cross join of m1..mk."""
    return f"SELECT {' * '.join(f'm{i}.q' for i in range(1, k + 1))} AS p FROM {', '.join(f'm{i}' for i in range(1, k + 1))}"


def compare(src: str, cols: list[str], label: str) -> str:
    m = len(cols)
    one = ", ".join(f"count(DISTINCT {c}) AS c{i}" for i, c in enumerate(cols))
    cnt = ", ".join(f"(count(*) FILTER (x{i})) AS a{i}" for i in range(m))
    rows = []
    for i, c in enumerate(cols):
        space = "(" + " * ".join(f"c{j}" for j in range(i + 1)) + ")"
        exp = f"({space} * (1 - pow(1 - 1.0::DOUBLE / {space}, n)))"
        rows.append(f"SELECT '{label}' AS ord, {i + 1} AS k, '{c}' AS \"column\", c{i} AS c, {space}::BIGINT AS max_chunks, {exp} AS e, a{i} AS a FROM st, ac")
    return f"""WITH {chunk_cte(src, cols)}, st AS (SELECT count(*) AS n, {one} FROM {src}), ac AS (SELECT {cnt} FROM d),
r AS ({' UNION ALL '.join(rows)})
SELECT ord, k, "column", c::BIGINT AS c, max_chunks, round(e, 3) AS exp_chunks, (2 * max_chunks + c - 2)::BIGINT AS max_runs, round(2 * e + c - 2, 3) AS exp_runs,
  a::BIGINT AS actual_chunks, (2 * a + c - 2)::BIGINT AS actual_runs, round(((2 * a + c - 2) - (2 * e + c - 2)) * 100.0 / (2 * e + c - 2), 3) AS error_pct FROM r"""


def total_runs(src: str, cols: list[str], domains: list[int] | None = None) -> str:
    """Scalar: measured runs of an order, summed over the columns."""
    parts = []
    for i, c in enumerate(cols):
        dom = str(domains[i]) if domains else f"count(DISTINCT {c})"
        parts.append(f"2 * (count(*) FILTER (x{i})) + {dom} - 2")
    return f"WITH {chunk_cte(src, cols)} SELECT ({' + '.join(f'({p})' for p in parts)})::BIGINT AS runs FROM d"


def chunk_list(src: str, cols: list[str]) -> str:
    """(column, value, start, len, spanned)."""
    parts = []
    for i, c in enumerate(cols):
        pref = f"y{i - 1}" if i else "FALSE"
        parts.append(f"""SELECT '{c}' AS "column", any_value({c})::VARCHAR AS value, (min(rn) - 1)::BIGINT AS start, count(*)::BIGINT AS len,
          (1 + count(*) FILTER (p AND NOT x))::BIGINT AS spanned
          FROM (SELECT *, x{i} AS x, {pref} AS p, sum(x{i}::INT) OVER (ORDER BY rn) AS g FROM d) q GROUP BY g""")
    return f"WITH {chunk_cte(src, cols)} {' UNION ALL '.join(parts)}"

"""A cross-section of the queries against their SQL twins at the smallest size."""
import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["table1_lineitem_low_first", "table2_lineitem_high_first", "eq2_enumeration", "eq5_bounded", "boundary_correction", "collision_correction", "accidental_chunks", "reflected_order_chunks",
         "size_word_aligned", "size_container", "index_and_or", "rare_multiplicity", "eq6_common_z", "fig3_zipf_vs_cardinality", "order_exhaustive_part", "table3_zipf_z1_0_high", "asof_event_order", "stream_arrival_runs", "bit_functions", "eq4_zipf_single", "fig1_bitmap_matrix", "fig2_chunks_a", "fig2_chunks_b", "fig4_zipf_vs_skew", "math_estimate_terms", "mu_series", "stream_sessions"]


def rows(records):
    return sorted(repr([round(float(v), 6) if isinstance(v, int | float) and not isinstance(v, bool) else str(v) for v in r]) for r in records)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    df = entry.queries()[name](spark, D)
    rel = con.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(rel.columns)
    want = [[r[rel.columns.index(c)] for c in cols] for r in rel.fetchall()]
    assert rows([[r[c] for c in cols] for r in df.select(*[f"`{c}`" for c in cols]).collect()]) == rows(want)

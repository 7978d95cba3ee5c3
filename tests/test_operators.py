"""Measured quantities against brute force, on small frames and edge inputs."""
import itertools
import random

import pytest
from pyspark.sql import functions as F

from runwise.catalog_methods import fig1, fig2
from runwise.operators import bitmap as B
from runwise.operators import chunks as C
from runwise.operators import encode, rows, size
from runwise.sources import synth

D = "/root/testdata/sf0.001"


def brute(data, m):
    data = sorted(data, key=lambda r: tuple((v is not None, v if v is not None else 0) for v in r))
    chunks = [1 + sum(a[k] != b[k] for a, b in itertools.pairwise(data)) if data else 0 for k in range(m)]
    return chunks, [len({r[:k + 1] for r in data}) for k in range(m)]


def test_worked_examples(spark):
    assert C.first_diff(fig1(spark), ["x"])["chunks"] == [6]
    assert B.count_bits(fig1(spark), ["rid"], "x").first().runs == 2 * 6 + 6 - 2
    assert C.first_diff(fig2(spark), ["x", "y", "z"])["chunks"][0] == 2
    assert C.first_diff(fig2(spark), ["z", "y", "x"])["chunks"][2] == 3


@pytest.mark.parametrize("parts", [1, 2, 7, 16])
def test_partition_independence(spark, parts):
    rng = random.Random(3)
    data = [(rng.choice([None, 0, 1]), rng.randrange(4), rng.randrange(3)) for _ in range(400)]
    df = spark.createDataFrame(data, "a int, b int, c int")
    chunks, tuples = brute(data, 3)
    got = C.first_diff(df, ["a", "b", "c"], parts)
    assert got["chunks"] == chunks and got["tuples"] == tuples and C.virtual(df, ["a", "b", "c"], parts)["chunks"] == chunks
    listed = C.list_chunks(df, ["a", "b", "c"], partitions=parts)
    by = {r["column"]: r for r in C.accidental(listed).collect()}
    assert [by[c]["chunks"] for c in "abc"] == chunks and [by[c]["merges"] for c in "abc"] == [t - k for t, k in zip(tuples, chunks, strict=True)]
    assert listed.groupBy("column").agg(F.sum("len").alias("n")).where("n <> 400").count() == 0
    assert C.boundary_merges(df, ["a", "b", "c"]).first().merges == tuples[2] - chunks[2]


@pytest.mark.parametrize("data", [[], [(1, 1)], [(1, 1)] * 9, [(i, i) for i in range(20)]])
def test_edges(spark, data):
    df = spark.createDataFrame(data, "a int, b int")
    chunks, tuples = brute(data, 2)
    got = C.first_diff(df, ["a", "b"])
    assert got["chunks"] == chunks and got["tuples"] == tuples
    assert C.list_chunks(df, ["a", "b"]).count() == sum(chunks)


def test_special_values(spark):
    df = spark.createDataFrame([(0.0,), (-0.0,), (float("nan"),), (float("nan"),), (None,)], "a double")
    assert C.first_diff(df, ["a"])["chunks"] == [3]
    codes = {r.value: r.code for r in encode.rank_codes(df, ["a"]).collect()}
    assert codes[None] == 1 and codes["NaN"] == 3


def test_positions(spark):
    df = spark.range(500).select((F.col("id") * 7919 % 500).alias("x"))
    assert rows.with_positions(df, ["x"], 6).where("x <> pos").count() == 0


def test_index_predicates_and_word_size(spark):
    df = spark.read.parquet(f"{D}/orders.parquet").select("o_orderstatus", "o_orderpriority")
    x, n = C.list_chunks(df, ["o_orderstatus", "o_orderpriority"]), df.count()
    a = B.select_rows(x, "o_orderstatus", F.col("value") == "F")
    b = B.select_rows(x, "o_orderpriority", F.col("value") == "1-URGENT")
    assert B.count(B.both(a, b)).first().n_rows == df.where("o_orderstatus = 'F' and o_orderpriority = '1-URGENT'").count()
    assert B.count(B.either(a, b, n)).first().n_rows == df.where("o_orderstatus = 'F' or o_orderpriority = '1-URGENT'").count()
    assert B.count(B.negate(a, n)).first().n_rows == n - df.where("o_orderstatus = 'F'").count()
    from runwise.functions.udx import encode_words

    want = 0
    for key, g in itertools.groupby(sorted((r["column"], r.value, r.start, r.len) for r in x.collect()), key=lambda r: r[:2]):
        g = list(g)
        want += len(encode_words([r[2] for r in g], [r[3] for r in g], n))
    assert size.total(size.word_aligned(x, n)).first().bytes == want


def test_generated_zipf_follows_the_estimate(spark):
    from runwise import workloads as W

    df = synth.zipf_table(spark, 200_000, [(c, 1.0) for c in W.CARDS[:4]])
    stats = [W.zipf_column(f"c{i + 1}", c, 1.0) for i, c in enumerate(W.CARDS[:4])]
    got = W.observed(df, [s.name for s in stats], [s.domain for s in stats])["total"]
    from runwise.plans.estimate import total_runs

    assert abs(total_runs(stats, 200_000, "independent_hist", "boundary") / got - 1) < 0.01


def test_plans(spark):
    df = spark.read.parquet(f"{D}/lineitem.parquet")
    plan = df.where("l_quantity > 45").select("l_tax")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity)" in plan and "ReadSchema: struct<l_quantity:double,l_tax:double>" in plan
    srt = rows.lexicographic(df.select("l_tax", "l_quantity"), ["l_tax", "l_quantity"])
    plan = srt._jdf.queryExecution().executedPlan().toString()
    assert "rangepartitioning" in plan and "SinglePartition" not in plan


def test_large_dictionaries_keep_every_value(spark):
    """Counts 1 .. 300 in falling value order, read as a dictionary too large for the driver."""
    from runwise.plans.stats import from_frame

    df = spark.range(1, 301).select(F.explode(F.array_repeat(-F.col("id"), F.col("id").cast("int"))).alias("a"))
    n, (s,) = from_frame(df, ["a"], max_dict=10, bins=2)
    assert n == 300 * 301 // 2 and s.domain == 300
    assert sorted((s.p * n).round().astype(int).tolist()) == list(range(1, 301))
    assert (s.p[:150] * n > 150.5).all() and (s.p[150:] * n < 150.5).all()


def test_zipf_fit_needs_no_list_of_values(spark):
    import numpy as np

    from runwise.functions.zipf import fit_mle
    from runwise.operators import profile

    counts = [int(4000 / j ** 1.2) + 1 for j in range(1, 401)]
    df = spark.createDataFrame([(f"v{j}", c) for j, c in enumerate(counts)], "v string, c int").select("v", F.explode(F.array_repeat("v", F.col("c"))).alias("a")).select("a")
    assert profile.zipf_mle(df, "a", block=7) == pytest.approx(fit_mle(np.array(counts, float)), abs=1e-9)
    assert profile.zipf_mle(df.limit(0), "a") == 0.0


def test_generated_codes_follow_the_thresholds(spark):
    """Lookups by cell against a search of all thresholds, with none, few and many of them in a cell."""
    import numpy as np
    from pyspark.sql import functions as F

    from runwise.sources import synth

    specs = [(7, 0.0), (100, 2.0), (9000, 1.0)]
    got = synth.zipf_table(spark, 5000, specs).toPandas().sort_values("id")
    draws = spark.range(5000).select("id", *[F.xxhash64("id", F.lit(1), F.lit(i)).bitwiseAND(F.lit(synth.SPACE - 1)).alias(f"u{i}") for i in range(3)]).toPandas().sort_values("id")
    for i, (c, z) in enumerate(specs):
        assert (np.searchsorted(synth.thresholds(c, z), draws[f"u{i}"].to_numpy(), "right") + 1 == got[f"c{i + 1}"].to_numpy()).all()


def test_uniform_tables_at_published_size(spark):
    """1,000,000 rows: measured runs within 1 % of the printed ones, and the corrected prediction closer than the plain one."""
    import __spark_entry__ as entry

    for name in ("generated_table1", "generated_table2"):
        rows = entry.queries()[name](spark, "").collect()
        assert all(abs(r.observed - r.printed) <= 0.01 * r.printed for r in rows)
        last = max(rows, key=lambda r: r.k)
        assert abs(last.corrected - last.printed) < abs(last.predicted - last.printed) / 5

"""Published values, identities and theorems; no Spark."""
import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from runwise import workloads as W
from runwise.functions import udx, zipf
from runwise.plans import estimate as E
from runwise.plans import order as O
from runwise.plans.stats import empirical, uniform, zipf_column

# Published predictions.
EXPECTED_LOW = [28, 418, 16038, 840524, 1974260, 1999836]
EXPECTED_HIGH = [298, 16078, 840524, 1948848, 1997416, 1999746]
TABLE3 = {0.0: (38559, 56281), 0.5: (38506, 55904), 1.0: (25254, 35629), 2.0: (2065, 2557)}
TABLE3_SEEN = {0.0: (38382, 53545), 0.5: (35266, 48988), 1.0: (22328, 29523), 2.0: (1639, 1892)}
TABLE4 = {10: (22, 22), 20: (326, 326), 40: (1864, 1860), 60: (3767, 3638), 80: (6016, 5472), 100: (8706, 7353)}
TABLE4_SEEN = {20: (301, 301), 40: (1636, 1622), 60: (3335, 3173), 80: (5274, 4776), 100: (7274, 6331)}


@pytest.mark.parametrize(("cards", "runs"), [(W.CARDS, EXPECTED_LOW), (W.CARDS[::-1], EXPECTED_HIGH)])
def test_uniform_tables(cards, runs):
    got = E.estimate([uniform(str(c), c) for c in cards], 1e6, "uniform")
    assert all(abs(e.runs - r) <= 2 for e, r in zip(got, runs, strict=True))


@pytest.mark.parametrize("z", W.ZS)
def test_same_skew_totals(z):
    for order, want, seen in zip(("low", "high"), TABLE3[z], TABLE3_SEEN[z], strict=True):
        assert abs(W.table3_total(z, order) / 1e3 - want) <= 1.5
        fixed = E.total_runs(W.same_skew(z, order), 1e7, "independent_hist", "boundary", width=1e-3)
        assert abs(fixed / 1e3 / seen - 1) < 0.012


@pytest.mark.parametrize("c", list(TABLE4))
def test_same_cardinality_totals(c):
    for order, want in zip(("lowskew", "highskew"), TABLE4[c], strict=True):
        assert abs(W.table4_total(c, order) / 1e3 - want) <= 1
    for order, seen in zip(("lowskew", "highskew"), TABLE4_SEEN.get(c, ()), strict=False):
        assert abs(E.total_runs(W.same_cardinality(c, order), 1e7, "independent_hist", "boundary", width=1e-3) / 1e3 / seen - 1) < 0.012


def test_mean_repeat_values():
    assert E.mean_repeat(np.full(100, 0.01)) == pytest.approx(100 / 99)
    assert E.mean_repeat(np.array([0.9, 0.1])) == pytest.approx(9.11, abs=0.01)
    assert E.mean_run(np.array([0.9, 0.1])) == pytest.approx(5.56, abs=0.01)
    assert E.repeat_series(0.1, 1000) == pytest.approx(0.1 / 0.9)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(st.integers(1, 9), st.sampled_from([0.0, 0.5, 1.0, 2.0])), min_size=1, max_size=4), st.integers(1, 5000))
def test_estimators_agree(cols, n):
    stats = [zipf_column(f"c{i}", c, z) for i, (c, z) in enumerate(cols)]
    full = E.tuple_counts(stats, n, "independent")
    assert np.allclose(full, E.tuple_counts(stats, n, "independent_hist", width=1e-7), rtol=1e-5)
    common = E.tuple_counts(stats, n, "common")
    assert np.allclose(common, E.tuple_counts(stats, n, "common_bounded"), rtol=1e-9, atol=1e-6)
    assert all(c >= f - 1e-6 for c, f in zip(common, full, strict=True))
    assert all(a <= b + 1e-9 for a, b in zip(full, full[1:], strict=False)) and full[-1] <= n + 1e-6
    assert full[-1] == pytest.approx(E.tuple_counts(stats[::-1], n, "independent")[-1])
    same = [zipf_column(s.name, s.domain, 1.0) for s in stats]
    assert np.allclose(E.tuple_counts(same, n, "zipf_common_z"), E.tuple_counts(same, n, "zipf_product_spectrum"), rtol=1e-9, atol=1e-6)
    assert np.allclose(E.tuple_counts(same, n, "common"), E.tuple_counts(same, n, "zipf_product_spectrum"), rtol=1e-9, atol=1e-6)


def test_single_column_branches():
    assert zipf.single(10, 1000, 0.5)["t"] == pytest.approx(10) or zipf.single(10, 1000, 0.5)["beta"] >= 1
    assert zipf.single(1e6, 100, 1.0)["t"] == pytest.approx(100)
    assert zipf.single(5, 1000, 0.0)["t"] == pytest.approx(5)


@pytest.mark.parametrize("z", W.ZS)
def test_low_cardinality_first_wins(z):
    a, b = [zipf_column(str(c), c, z) for c in (20, 60, 100)], [zipf_column(str(c), c, z) for c in (100, 60, 20)]
    assert E.total_runs(a, 1e6, "common_bounded") <= E.total_runs(b, 1e6, "common_bounded") + 1e-6


@pytest.mark.parametrize("c", [20, 60, 100])
def test_most_skewed_first_wins(c):
    assert E.total_runs(W.same_cardinality(c, "highskew"), 1e6, "common_bounded") <= E.total_runs(W.same_cardinality(c, "lowskew"), 1e6, "common_bounded") + 1e-6


def test_order_search():
    stats = [zipf_column(f"c{c}z{z}", c, z) for c, z in [(10, 0), (20, 2), (40, 0.5), (60, 2), (100, 1)]]
    best, rule = O.choose(stats, 1e6, "estimate_optimal"), O.choose(stats, 1e6, "cardinality_then_skew")
    assert best.predicted_runs == pytest.approx(O.choose(stats, 1e6, "estimate_exhaustive").predicted_runs)
    assert best.predicted_runs == pytest.approx(855_719, rel=1e-3) and rule.predicted_runs == pytest.approx(858_833, rel=1e-3)
    assert O.choose([empirical("a", [5, 5]), empirical("b", [9, 1])], 10, "skew_desc", skew_by="collision").columns == ("b", "a")


def test_row_optimum():
    rows = [(0, 1), (1, 0), (0, 0), (1, 1)]
    cost = lambda r: sum(a[i] != b[i] for a, b in zip(r, r[1:], strict=False) for i in (0, 1))
    assert O.row_optimum(rows, cost)[0] == 3


@settings(max_examples=60, deadline=None)
@given(st.lists(st.booleans(), min_size=1, max_size=300))
def test_codec_roundtrip(bits):
    x = np.array(bits, np.int8)
    edge = np.flatnonzero(np.diff(np.concatenate([[0], x, [0]])))
    start, length = edge[::2], edge[1::2] - edge[::2]
    assert (udx.decode_words(udx.encode_words(start.tolist(), length.tolist(), len(x)), len(x)) == x).all()


def test_zipf_fit():
    assert zipf.fit_mle(zipf.pmf(200, 1.3) * 1e6) == pytest.approx(1.3, abs=1e-6)
    assert math.isclose(zipf.alpha(3, 1), 1 / (1 + 0.5 + 1 / 3))

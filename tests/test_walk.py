"""Invariants of the factored walk against the dense one, the golden sample and the matrix identities."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tracewalk.functions import matrix
from tracewalk.operators import walk
from tracewalk.operators.cells import to_wide, unpivot_counts
from tracewalk.plans.workloads import sample_wide


def random_counts(n=40, m=4, seed=0):
    rng = np.random.default_rng(seed)
    e = rng.integers(0, 30, (n, m)) * rng.integers(0, 2, (n, m))
    e[e.sum(1) == 0, 0] = 3
    return e.astype(float)


def factored(e, alpha, c, l, mode="series"):
    d = e @ alpha
    k, root = walk.solve_kernel(e.sum(0), e.T @ (e / d[:, None]), alpha, c, l, mode)
    return (e * alpha / d[:, None]) @ k, matrix.safe_divide(e, e.sum(0)[None]), root


@pytest.mark.parametrize("l", range(1, 10))
def test_factored_equals_dense(l):
    e, alpha = random_counts(), np.array([0.3, 1.9, 1.2, 0.6])
    dense = matrix.walk_dense(e, alpha, 0.2, l)[:40, :40]
    for mode in ("series", "power"):
        left, right, _ = factored(e, alpha, 0.2, l, mode)
        assert np.abs(left @ right.T - dense).max() < 1e-12
    if l == 1:
        assert not dense.any()
    assert np.abs(matrix.walk_dense(e, alpha, 0.2, l, "series")[:40, :40] - dense).max() < 1e-9


def test_mass_balance_parity_and_scale():
    e, alpha = random_counts(seed=3), np.array([0.3, 1.9, 1.2, 0.6])
    left, right, root = factored(e, alpha, 0.2, 8)
    s, d = left @ right.T, e @ alpha
    assert np.allclose(s.sum(1), 0.295903, atol=1e-6)
    assert np.allclose(d[:, None] * s, (d[:, None] * s).T)
    l9, r9, _ = factored(e, alpha, 0.2, 9)
    assert np.allclose(l9 @ r9.T, s)
    l2, r2, _ = factored(e, 5 * alpha, 0.2, 8)
    assert np.allclose(l2 @ r2.T, s)
    phi = e @ root
    unit = phi / np.linalg.norm(phi, axis=1)[:, None]
    cosine = np.sqrt(s * s.T / np.outer(np.diag(s), np.diag(s)))
    assert np.allclose(unit @ unit.T, cosine) and cosine.max() <= 1 + 1e-9


@given(st.integers(2, 12), st.integers(1, 5), st.integers(0, 10**6))
@settings(max_examples=25, deadline=None)
def test_twins_and_order(n, m, seed):
    e = random_counts(n, m, seed)
    both = np.vstack([e, e[:1]])
    left, right, _ = factored(both, np.ones(m), 0.2, 8)
    s = left @ right.T
    assert np.allclose(s[0], s[-1]) and np.allclose(s[:, 0], s[:, -1])
    turn = np.random.default_rng(seed).permutation(n + 1)
    l2, r2, _ = factored(both[turn], np.ones(m), 0.2, 8)
    assert np.allclose(l2 @ r2.T, s[np.ix_(turn, turn)])


def test_series_and_repair():
    rng = np.random.default_rng(1)
    a = rng.normal(size=(5, 5))
    a *= 0.8 / np.abs(np.linalg.eigvals(a)).max()
    assert matrix.is_convergent(a) and not matrix.is_convergent(2 * a)
    for l in range(1, 10):
        assert np.allclose(matrix.finite_series(a, l), matrix.series_inverse(a, l))
        assert np.allclose(matrix.finite_series(a, l, 1), matrix.series_inverse(a, l) - np.eye(5))
    assert np.allclose(matrix.series_inverse(a), sum(np.linalg.matrix_power(a, k) for k in range(300)))
    bad = np.array([[1.0, -1.0], [-1.0, 1.0]])
    good = matrix.full_rank(bad)
    assert np.linalg.matrix_rank(good, tol=1e-12) == 2 and abs(matrix.frobenius_gap(bad, good) - 1e-8) < 1e-14
    for l in range(10):
        assert np.allclose(matrix.doubled_series(a, l), matrix.series_inverse(a, l) - np.eye(5))
    assert matrix.multiplication_count(8, "power") == (7, 7) and matrix.multiplication_count(8, "series")[0] == 5
    assert matrix.multiplication_count(31, "series")[1] < matrix.multiplication_count(31, "power")[1]


GOLDEN = {
    2: [[0.084638, 0.041819, 0.001542, 0], [0.075862, 0.052138, 0, 0], [0.001188, 0, 0.105997, 0.020815], [0, 0, 0.105496, 0.022504]],
    4: [[0.136328, 0.070418, 0.003013, 0.000161], [0.127743, 0.081592, 0.000585, 0], [0.00232, 0.000248, 0.173163, 0.034189], [0.000626, 0, 0.173278, 0.036016]],
    8: [[0.189847, 0.100287, 0.005287, 0.000482], [0.181927, 0.111876, 0.001959, 0.000142], [0.004071, 0.000832, 0.242921, 0.048079], [0.001882, 0.000305, 0.24368, 0.050036]],
}


@pytest.mark.parametrize("l", [2, 4, 8])
def test_sample_scores(spark, l):
    rows = walk.pair_scores(walk.factors_of(sample_wide(spark), 4, l=l), 4).orderBy("u_lun", "v_lun").collect()
    assert np.allclose(np.array([r["score"] for r in rows]).reshape(4, 4), GOLDEN[l], atol=3e-6)


def test_cosine_form_and_normalise(spark):
    wide = sample_wide(spark)
    direct = walk.pair_scores(walk.factors_of(wide, 4, l=2, form="cosine"), 4)
    by = {(r["u_lun"], r["v_lun"]): r["score"] for r in direct.collect()}
    assert abs(by["0x0021", "0x0023"] - 0.847891) < 1e-6 and abs(by["0x002f", "0x0031"] - 0.959453) < 1e-6
    same = {(r["u_lun"], r["v_lun"]): r["score"] for r in walk.normalise(walk.pair_scores(walk.factors_of(wide, 4, l=2), 4), "cosine").collect()}
    assert all(abs(same[k] - by[k]) < 1e-9 for k in same)


def test_thresholded_pairs_lose_nothing(spark):
    wide = spark.createDataFrame([(0, f"u{i}", i, *map(float, r)) for i, r in enumerate(random_counts(60, 4, 5))], "cycle long, lun string, extent long, w_0 double, w_1 double, w_2 double, w_3 double")
    factors = walk.factors_of(wide, 4)
    whole = walk.pair_scores(factors, 4)
    for tau in (0.001, 0.01, 0.05):
        assert walk.pairs_above(factors, 4, tau).count() == whole.where(f"score >= {tau}").count()
    top = walk.top_neighbours(factors, 4, 2)
    assert top.count() == 120 and top.where("u_lun = v_lun").count() == 0


def test_walk_matrix_blocks(spark):
    e = random_counts(12, 3, 2)
    wide = spark.createDataFrame([(0, f"u{i:02}", i, *map(float, r)) for i, r in enumerate(e)], "cycle long, lun string, extent long, w_0 double, w_1 double, w_2 double")
    dense = matrix.walk_dense(e, np.ones(3), 0.2, 5)
    name = [f"u{i:02}:{i}" for i in range(12)] + ["a", "b", "c"]
    rows = walk.walk_matrix(wide, ("a", "b", "c"), l=5, blocks=("SS", "SA", "AS", "AA")).collect()
    assert len(rows) == 15 * 15
    assert all(abs(r["score"] - dense[name.index(r["src"]), name.index(r["dst"])]) < 1e-12 for r in rows)


def test_transition_rows_sum_to_one(spark):
    wide = sample_wide(spark)
    rows = walk.transition(wide, 4).collect()
    assert all(abs(sum(r[f"s_{i}"] for i in range(4)) - 1) < 1e-12 for r in rows)
    assert all(abs(sum(r[f"a_{i}"] for r in rows) - 1) < 1e-12 for i in range(4))


def test_cells_edge_cases(spark):
    rows = [(0, "a", 1, 5, 0, 0, 0), (0, "a", 1, 5, 0, 0, 0), (0, None, 1, 5, 0, 0, 0), (1, "b", 2, 0, 0, 0, 0), (2, "c", 3, 10**15, 1, 0, 0)]
    from tracewalk.sources.traces import LINE_PATTERNS, WIDE_SCHEMA, quarantine

    df = spark.createDataFrame([*rows, (3, "d", 4, -1, 0, 0, 0)], WIDE_SCHEMA)
    good, bad = quarantine(df, LINE_PATTERNS)
    assert good.count() == 4 and {r["reason"] for r in bad.collect()} == {"null key", "negative RR"}
    wide = {(r["cycle"], r["lun"]): r for r in to_wide(unpivot_counts(good, LINE_PATTERNS), LINE_PATTERNS).collect()}
    assert wide[0, "a"]["w_0"] == 10 and (1, "b") not in wide and wide[2, "c"]["w_0"] == 1e15
    assert to_wide(unpivot_counts(good.limit(0), LINE_PATTERNS), LINE_PATTERNS).count() == 0

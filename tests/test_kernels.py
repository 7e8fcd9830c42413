from functools import reduce

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from featlab.functions import kernels as K
from featlab.functions import losses


def correlated(n=200, d=5, seed=0):
    rng = np.random.default_rng(seed)
    a = rng.normal(size=(n, d)) @ rng.normal(size=(d, d)) + 0.3
    return a, a @ np.arange(1, d + 1) + rng.normal(size=n)


def factor(a, b):
    return K.triangle(np.column_stack([a, b]))


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.lists(st.integers(0, 5), min_size=1, max_size=6, unique=True))
def test_subset_solve_equals_lstsq_for_any_subset(seed, chosen):
    a, b = correlated(60, 6, seed)
    x, rss = K.subset_solve(factor(a, b), chosen)
    want = np.linalg.lstsq(a[:, chosen], b, rcond=None)[0]
    assert np.allclose(x, want, rtol=1e-5, atol=1e-6)
    assert rss == pytest.approx(((a[:, chosen] @ want - b) ** 2).sum(), rel=1e-6)


def test_non_prefix_subset_differs_from_square_read_off():
    a, b = correlated()
    r = factor(a, b)
    chosen = [0, 2, 4]
    naive = K.back_substitute(r[np.ix_(chosen, chosen)], r[chosen, 5])
    x, _ = K.subset_solve(r, chosen)
    assert not np.allclose(naive, x, rtol=1e-3)


def test_triangles_merge_to_the_whole():
    a, b = correlated(101, 4)
    m = np.column_stack([a, b])
    parts = [K.triangle(m[i::5]) for i in range(5)]
    assert np.allclose(K.union_triangles(parts), K.triangle(m))
    assert np.allclose(K.triangle(m).T @ K.triangle(m), m.T @ m)


def test_dependent_columns_get_zero_weight():
    a, b = correlated(50, 3)
    a = np.column_stack([a, a[:, 0] + a[:, 1]])
    x, rss = K.subset_solve(factor(a, b), [0, 1, 2, 3])
    best = np.linalg.lstsq(a, b, rcond=None)[1]
    want = ((a @ np.linalg.lstsq(a, b, rcond=None)[0] - b) ** 2).sum()
    assert rss == pytest.approx(want, rel=1e-6) and x[3] == 0 and len(best) <= 1


def test_leverage_sums_to_rank():
    a, _ = correlated(40, 3)
    inverse, rank = K.inverse_triangle(K.triangle(a))
    s = ((a @ inverse) ** 2).sum(1)
    assert rank == 3 and s.sum() == pytest.approx(3) and (s <= 1 + 1e-9).all()


@pytest.mark.parametrize("name", ["squared", "absolute", "hinge", "logistic"])
def test_prox_is_the_minimum(name):
    loss = losses.LOSSES[name]
    rng = np.random.default_rng(1)
    q, b, rho = rng.normal(0, 3, 200), rng.choice([-1.0, 1.0], 200), 0.7
    z = loss.prox(q, b, rho)
    grid = q[:, None] + np.linspace(-4, 4, 4001)[None, :]
    best = (loss.value(grid, b[:, None]) + rho / 2 * (q[:, None] - grid) ** 2).min(1)
    assert np.all(loss.value(z, b) + rho / 2 * (q - z) ** 2 <= best + 1e-6)


def test_prox_lp_stationary():
    q, b = np.array([2.0, -1.0, 0.5]), np.zeros(3)
    z = losses.prox_lp(q, b, 0.5, 1.5)
    assert np.allclose(1.5 * np.sign(z) * np.abs(z) ** 0.5 + 0.5 * (z - q), 0, atol=1e-9)


def test_batches_are_factored_by_strips(monkeypatch):
    rng = np.random.default_rng(5)
    batches = [rng.normal(size=(n, 6)) for n in (5000, 3, 1025)]
    monkeypatch.setattr(K, "fold", lambda df, names, step, combine, key: {0: reduce(step, batches, None)})
    sizes, plain = [], K.triangle
    monkeypatch.setattr(K, "triangle", lambda a: sizes.append(len(a)) or plain(a))
    names = [f"c{i}" for i in range(5)]
    found, every = K.tsqr(None, [*names, "y"])[0], np.vstack(batches)
    assert max(sizes) <= K.STRIP and np.allclose(found, plain(every))
    weighted = [np.hstack([m[:, :5], m[:, 5:] ** 2]) for m in batches]
    batches[:] = weighted
    assert np.allclose(K.tsqr(None, names, "w")[0], plain(np.vstack([m[:, :5] * np.sqrt(m[:, 5:]) for m in weighted])))

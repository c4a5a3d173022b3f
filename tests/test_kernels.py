"""Numeric and combinatorial kernels against brute force and optimality conditions."""

from itertools import combinations, product

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from graphsketch.functions import estimators as est
from graphsketch.functions import search
from graphsketch.operators import distance
from graphsketch.operators.baselines import is_connected, pattern_of, spanning_tree
from graphsketch.results import UndecidedError
from graphsketch.sources.graphs import GADGETS


def data(n=300, d=12, seed=0, rho=0.3):
    x = est.colour_noise(np.random.default_rng(seed).standard_normal((n, d)), est.chain_precision(d, rho))
    return x, x.T @ x / n


def test_regressions_are_optimal_and_solvers_agree():
    _, cov = data()
    ids = np.arange(12)
    b, _ = est.lasso_columns(cov, ids, 0.05, tol=1e-12)
    assert est.kkt_gap(cov, ids, 0.05, b).max() < 1e-8
    c, _ = est.lasso_columns(cov, ids, 0.05, solver="ista", tol=1e-13, max_iter=20_000)
    assert np.abs(b - c).max() < 1e-6
    one, _ = est.lasso_columns(cov, np.array([3, 3]), np.array([0.05, 0.2]), tol=1e-12)
    assert np.allclose(one[:, 0], b[:, 3], atol=1e-9)


def test_without_penalty_the_estimate_is_the_inverse_and_unbiased():
    _, cov = data()
    theta, _, _ = est.nodewise_precision(cov, np.arange(12), 0.0)
    assert np.allclose(theta, np.linalg.inv(cov))
    assert np.allclose(est.debiased_matrix(theta, cov), theta)


def test_debiased_pairs_equal_the_matrix_form():
    _, cov = data()
    theta, _, _ = est.nodewise_precision(cov, np.arange(12), 0.05)
    j, k = np.array([0, 3, 7]), np.array([1, 9, 2])
    assert np.allclose(est.debiased(theta[:, j], theta[:, k], cov, j, k), est.debiased_matrix(theta, cov)[j, k])


def test_planted_chain_is_recovered_exactly_without_noise():
    theta = est.chain_precision(10, 0.3, np.array([4]))
    got, _, _ = est.nodewise_precision(np.linalg.inv(theta), np.arange(10), 0.0)
    assert np.array_equal(pattern_of(got, tau=0.15), pattern_of(theta, tau=0.15))


def test_large_penalty_leaves_no_neighbour():
    _, cov = data()
    top = np.abs(cov - np.diag(np.diag(cov))).max()
    b, _ = est.lasso_columns(cov, np.arange(12), top * 1.001)
    assert not b.any()


def test_constrained_columns_are_optimal():
    """Against the dual programme of each column, solved as another one: the values meet."""
    _, cov = data()
    for lam in (0.02, 0.1, 0.3):
        theta, pivots = est.clime_precision(cov, np.arange(12), lam)
        assert np.abs(cov @ theta - np.eye(12)).max() <= lam + 1e-9 and (pivots > 0).all()
        for j in range(12):
            # a feasible dual point from the non-zero entries and the tight constraints
            gap = cov @ theta[:, j] - np.eye(12)[j]
            on, tight = np.flatnonzero(theta[:, j]), np.flatnonzero(np.abs(gap) >= lam - 1e-9)
            price = np.zeros(12)
            price[tight] = np.linalg.lstsq(cov[np.ix_(tight, on)].T, -np.sign(theta[on, j]), rcond=None)[0]
            assert np.abs(cov @ price).max() <= 1 + 1e-7
            assert np.isclose(-price[j] - lam * np.abs(price).sum(), np.abs(theta[:, j]).sum(), atol=1e-7)


def test_least_l1_against_all_vertices():
    """A linear programme of two variables: the best of all points where constraints or axes meet."""
    from itertools import combinations

    rng = np.random.default_rng(2)
    for _ in range(200):
        a, inside = rng.standard_normal((5, 2)), rng.standard_normal(2)
        b = a @ inside + rng.random(5) * 0.5
        lines = [*zip(a, b, strict=True), (np.array([1.0, 0.0]), 0.0), (np.array([0.0, 1.0]), 0.0)]
        points = [np.linalg.solve(np.stack([p[0], q[0]]), [p[1], q[1]]) for p, q in combinations(lines, 2)]
        best = min(np.abs(x).sum() for x in points if (a @ x <= b + 1e-9).all())
        got, _ = est.least_l1(a, b)
        assert (a @ got <= b + 1e-9).all() and np.isclose(np.abs(got).sum(), best)
    with np.testing.assert_raises(ValueError):
        est.least_l1(np.array([[1.0], [-1.0]]), np.array([-1.0, -1.0]))


def test_kendall_counts_all_pairs():
    from graphsketch.operators.moments import kendall

    rng = np.random.default_rng(4)
    for n in (1, 2, 3, 50, 257):
        a, b = rng.integers(0, 20, n).astype(float), rng.standard_normal(n).round(1)
        want = np.mean([np.sign(a[i] - a[j]) * np.sign(b[i] - b[j]) for i in range(n) for j in range(i)]) if n > 1 else 0.0
        assert np.isclose(kendall(a.tolist(), b.tolist()), want)


def test_cliques_and_colours_by_every_method():
    from graphsketch.functions import search

    rng = np.random.default_rng(6)
    for p in (0.3, 0.6, 0.8):
        edges = [(i, j) for i in range(11) for j in range(i) if rng.random() < p]
        _, adj = search.adjacency(range(11), edges)
        sizes = {v: max(c.bit_count() for c in search.maximal_clique_masks(adj, variant=v)) for v in ("plain", "pivot", "degeneracy")}
        assert set(sizes.values()) == {len(search.max_clique(adj))}
        for k in (2, 3, 4):
            assert search.colorable_by_subsets(adj, k) == (search.k_coloring(adj, k) is not None)
        # cliques by their first vertex, the earlier ones excluded, are all maximal cliques once
        whole = sorted(search.maximal_clique_masks(adj))
        parts = []
        for v in range(11):
            later = sum(1 << w for w in search.bits(adj[v]) if w > v)
            parts += [c | 1 << v for c in search.maximal_clique_masks([a & adj[v] for a in adj], later, "pivot", adj[v] & ~later)]
        assert sorted(parts) == whole


def test_graphical_lasso_inverse_is_feasible():
    _, cov = data()
    theta, _ = est.glasso_precision(cov, 0.1, tol=1e-10, max_iter=5000)
    gap = np.linalg.inv(theta) - cov
    assert np.abs(gap - np.diag(np.diag(gap))).max() <= 0.1 + 1e-4
    assert np.allclose(theta, theta.T, atol=1e-6)


def test_logistic_columns_shrink_to_nothing():
    x = (np.random.default_rng(0).random((200, 5)) < 0.4).astype(float)
    assert not est.logistic_columns(x, np.arange(5), 1.0).any()
    x[:, 1] = x[:, 0]
    assert est.logistic_columns(x, np.array([0]), 0.02)[1, 0] > 1


graphs = st.integers(2, 8).flatmap(lambda n: st.tuples(st.just(n), st.sets(st.sampled_from([(i, j) for i in range(n) for j in range(i + 1, n)]))))


@settings(max_examples=60, deadline=None)
@given(graphs)
def test_searches_against_brute_force(graph):
    n, edges = graph
    names, adj = search.adjacency(range(n), edges)
    cliques = [c for r in range(1, n + 1) for c in combinations(range(n), r) if all(p in edges for p in combinations(c, 2))]
    omega = max(map(len, cliques))
    assert len(search.max_clique(adj)) == omega
    maximal = {c for c in cliques if not any(set(c) < set(o) for o in cliques)}
    for variant in ("plain", "pivot", "degeneracy"):
        assert {tuple(search.bits(m)) for m in search.maximal_clique_masks(adj, variant=variant)} == maximal
    chi = next(k for k in range(1, n + 1) if any(all(c[a] != c[b] for a, b in edges) for c in product(range(k), repeat=n)))
    assert search.chromatic_number(adj) == chi == search.chromatic_by_subsets(adj)
    for k in (1, 2, 3):
        found = search.k_coloring(adj, k) if k > 1 else None
        if k > 1:
            assert (found is not None) == (chi <= k)
            assert found is None or all(found[a] != found[b] for a, b in edges) and max(found) < k
    assert omega <= chi <= max(a.bit_count() for a in adj) + 1
    pattern = np.zeros((n, n), bool)
    for a, b in edges:
        pattern[a, b] = pattern[b, a] = True
    assert is_connected(pattern) == (len(search.component_masks(adj)) == 1)


def test_gadgets():
    known = {"single": (1, 1), "path5": (2, 2), "ring6": (2, 2), "ring5": (3, 2), "complete4": (4, 4), "outer_inner_rings": (3, 2), "two_triangles": (3, 3), "star": (2, 2)}
    for name, (n, edges) in GADGETS.items():
        _, adj = search.adjacency(range(n), edges)
        assert (search.chromatic_number(adj), len(search.max_clique(adj))) == known[name], name


def test_node_budget_is_an_error_not_a_verdict():
    rng = np.random.default_rng(0)
    edges = [(i, j) for i in range(40) for j in range(i + 1, 40) if rng.random() < 0.5]
    _, adj = search.adjacency(range(40), edges)
    with pytest.raises(UndecidedError):
        search.k_coloring(adj, 6, node_limit=3)
    with pytest.raises(UndecidedError):
        search.max_clique(adj, node_limit=3)


def test_bounded_walk():
    ring = {i: [(i - 1) % 6, (i + 1) % 6] for i in range(6)}
    assert search.bounded_walk(0, ring.__getitem__, 4) == ([0, 1, 5, 2], False)
    assert search.bounded_walk(0, ring.__getitem__, 7)[1]
    assert search.bounded_walk(3, lambda v: [], 5) == ([3], True)


def test_distances_to_properties():
    assert distance.to_k_colorable(GADGETS["ring5"][1], list(range(5)), 2) == (1, 1)
    assert distance.to_k_colorable(GADGETS["complete4"][1], list(range(4)), 2) == (2, 2)
    assert distance.to_clique_density(GADGETS["path5"][1], list(range(5)), 0.6) == (1, 1)
    lo, hi = distance.to_k_colorable([(i, (i + 1) % 21) for i in range(21)], list(range(21)), 2)
    assert lo <= 1 <= hi


def test_spanning_tree_is_the_heaviest():
    w = np.random.default_rng(1).random((6, 6))
    w = w + w.T
    best = max(sum(w[a, b] for a, b in t) for t in combinations(list(combinations(range(6), 2)), 5) if len(search.component_masks(search.adjacency(range(6), t)[1])) == 1)
    assert np.isclose(sum(w[a, b] for a, b in spanning_tree(w)), best)


def _near_equal_variables(d: int, n: int = 357) -> np.ndarray:
    """Correlation of variables that share almost all of their course."""
    rng = np.random.default_rng(5)
    x = 3 * rng.standard_normal((n, 1)) + 0.45 * rng.standard_normal((n, d))
    return np.corrcoef(x.T)


def test_graphical_lasso_reaches_its_optimum_on_near_equal_variables():
    cov = _near_equal_variables(3)
    theta, _ = est.glasso_precision(cov, 0.02)
    gap = cov - np.linalg.inv(theta)
    off = np.where(theta != 0, np.abs(gap + 0.02 * np.sign(theta)), np.maximum(np.abs(gap) - 0.02, 0))
    np.fill_diagonal(off, np.abs(np.diag(gap)))
    assert off.max() < 1e-8
    with pytest.raises(RuntimeError):
        est.glasso_precision(cov, 0.02, max_iter=5)


def test_cross_validation_fits_are_optima():
    covs = np.stack([_near_equal_variables(12), _near_equal_variables(12, 90)])
    for lam in (0.2, 0.01, 0.001):
        b = est.lasso_over_folds(covs, 0, lam, np.zeros((2, 12)))
        assert max(est.kkt_gap(c, np.array([0]), lam, f[:, None])[0] for c, f in zip(covs, b, strict=True)) < 1e-11


def test_a_penalty_path_holds_the_optima_of_the_steps():
    x = est.colour_noise(np.random.default_rng(5).standard_normal((70, 60)), est.chain_precision(60, 0.35))
    cov = np.cov(x.T, bias=True)
    path, b = est.LassoPath(cov, 3), np.zeros((1, 60))
    for lam in 1.2 * np.abs(np.delete(cov[3], 3)).max() * np.logspace(0, -2, 30):
        fit = path.to(lam)
        b = est.lasso_over_folds(cov[None], 3, lam, b)
        assert est.kkt_gap(cov, np.array([3]), lam, fit[:, None])[0] < 1e-11
        assert np.abs(fit - b[0]).max() < 1e-9
    assert path.to(1.0) is None
    twins = cov[np.ix_([0, 1, 1, 2], [0, 1, 1, 2])]
    path = est.LassoPath(twins, 0)
    for lam in (0.1, 0.01, 0.001):
        fit = path.to(lam)
        assert fit is None or est.kkt_gap(twins, np.array([0]), lam, fit[:, None])[0] < 1e-11


def test_nodewise_columns_are_optima_on_near_equal_variables():
    cov = _near_equal_variables(25)
    b, _ = est.lasso_columns(cov, np.arange(25), 0.02)
    assert est.kkt_gap(cov, np.arange(25), 0.02, b).max() < 1e-11
    with pytest.raises(RuntimeError):
        est.lasso_columns(cov, np.arange(25), 0.02, max_iter=0)

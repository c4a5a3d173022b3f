"""Literal cases of the parameter formulas, and the directions of decisions."""

import math

import numpy as np
import pytest

from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm
from graphsketch.functions.hashing import draw_values, hash_normals, unit_value
from graphsketch.results import READS, Decision, Property


def test_clique_sample_sizes_printed_and_reported():
    assert fm.sample_size_clique(0.24, 0.05, 823) == 442
    assert fm.sample_size_clique(0.24, 0.05, 823, "reported") == 625
    assert fm.sample_size_clique(0.24, 0.05, 300) == 300


def test_bipartite_sample_sizes_by_ceiling():
    assert [fm.sample_size_bipartite(e, 0.025, 10_000) for e in (0.5, 0.3, 0.2)] == [20, 56, 150]
    assert [fm.sample_size_bipartite(e, 0.025, 10_000, "outer") for e in (0.5, 0.3, 0.2)] == [18, 55, 133]


def test_three_colour_sample_sizes():
    assert [fm.sample_size_kcolor(3, e, 0.025, 10_000) for e in (0.5, 0.3, 0.2)] == [345, 1596, 5386]


def test_levels_and_seeds():
    eps = fm.epsilon_default(2, 100)
    assert fm.levels(eps, 2, 100) == 6 and fm.levels(eps, 2, 100, 2) == 9
    assert [m for _, m, _ in fm.level_plan(eps, 2, 100)] == [100] * 6
    assert [m for _, m, _ in fm.level_plan(eps, 2, 100, 2)][-2:] == [55, 28]
    assert fm.misses_halves(fm.epsilon_default(1, 1500), 1, 1500)
    assert not fm.misses_halves(eps, 2, 100)


def test_no_level_is_an_error():
    with pytest.raises(ValueError):
        fm.levels(1.0, 8, 10)
    with pytest.raises(ValueError):
        fm.levels(0.0, 1, 10)


def test_decisions_read_both_ways():
    assert READS[Property.CONNECTED, Decision.REJECT] == "connected"
    assert READS[Property.COLORABLE, Decision.ACCEPT] == "colorable"
    assert READS[Property.CLIQUE, Decision.REJECT] == "has the clique"


def test_sample_size_falls_with_epsilon():
    sizes = [fm.sample_size_clique(e, 0.05, 10**9) for e in (0.1, 0.2, 0.4, 0.8)]
    assert sizes == sorted(sizes, reverse=True)


def test_samples_are_stable_and_without_repeats():
    a = draw_values(list(range(50)), 20, 3, "x")
    assert a == draw_values(list(range(50))[::-1], 20, 3, "x") and len(set(a)) == 20
    assert 0 <= unit_value(0, "t", 5) < 1


def test_hash_normals_do_not_depend_on_the_block():
    whole = hash_normals(np.arange(2000), 1, 5)
    assert np.allclose(whole[500:700], hash_normals(np.arange(500, 700), 1, 5))
    assert abs(whole.mean()) < 0.1 and abs(whole.std() - 1) < 0.1


def test_chain_eigenvalue():
    for d, rho in ((100, 0.25), (200, 0.35)):
        assert math.isclose(np.linalg.eigvalsh(est.chain_precision(d, rho))[0], 1 + 2 * rho * math.cos(math.pi * d / (d + 1)), rel_tol=1e-9)

"""Dimension rules on hand-made curves, and the curve's simplification against all subsets."""

from itertools import combinations

import numpy as np
import pytest

from flatspark.dimension import DimRule, _shortcut, dim_density, dim_hybrid, dim_rate, dim_second_diff, feature_dims, s_alpha, simplify_curve
from flatspark.flats import error_curve

STEP = error_curve(np.array([10, 9, 8, 7, 0.1, 0.1, 0.1, 0.1]))
SLOPE = error_curve(np.array([8.0, 7, 6, 5, 4, 3, 2, 1]))
LINE = error_curve(np.array([5.0] + [0] * 7))
EVEN = error_curve(np.ones(8))
RANK = error_curve(np.array([10, 9.9, 9.8, 9.7, 1, 0.9, 0.8, 1e-15]))
WIDE = error_curve(np.array([10.0] * 10 + [0.1] * 5))


@pytest.mark.parametrize("curve, s, density, second", [(STEP, 4, 4, 4), (SLOPE, 6, 7, 6), (LINE, 1, 1, 1), (EVEN, 7, 7, 7), (WIDE, 9, 10, 10)])
def test_rules_on_hand_made_curves(curve, s, density, second):
    assert s_alpha(curve) == s
    assert dim_density(curve) == density
    assert dim_second_diff(curve) == second


def test_rate_rule():
    assert dim_rate(STEP, eps=0, candidates="all", n=100) == 4
    assert dim_rate(SLOPE, eps=0, candidates="all", n=100) == 7
    assert dim_hybrid(SLOPE, eps=0, n=100) == 7
    assert dim_rate(WIDE, eps=0, candidates="all", n=100) == 10
    # a drop of nothing is an exact flat if there are points enough, and lack of points otherwise
    assert dim_rate(RANK, eps=0, candidates="all", n=8) == 4
    assert dim_rate(RANK, eps=0, candidates="all", n=100) == 7
    assert dim_rate(EVEN, eps=0, candidates="all", n=100) == 7


def test_without_simplification_the_ratio_is_that_of_eigenvalues():
    rng = np.random.default_rng(3)
    for _ in range(20):
        lam = np.sort(rng.exponential(size=9))[::-1]
        c = error_curve(lam)
        s = s_alpha(c)
        ratios = {q: lam[q - 1] / lam[q] for q in range(s, 9)}
        assert dim_rate(c, eps=0, candidates="all", n=100) == (max(ratios, key=ratios.get) if ratios else dim_density(c))


def test_density_does_not_depend_on_the_axes_scale():
    rng = np.random.default_rng(4)
    for _ in range(20):
        c = error_curve(np.sort(rng.exponential(size=12))[::-1])
        assert dim_density(c) == dim_density(1e6 * c)


def frechet_ok(x, y, kept, eps):
    return all(j == i + 1 or _shortcut(x, y, i, j, eps) for i, j in zip(kept, kept[1:], strict=False))


@pytest.mark.parametrize("eps", [0.001, 0.01, 0.05, 0.2, 10.0])
def test_simplification_is_smallest(eps):
    rng = np.random.default_rng(5)
    for _ in range(10):
        c = error_curve(np.sort(rng.exponential(size=9))[::-1])[1:]
        x, y = np.linspace(0, 1, 9), c / c[0]
        kept = simplify_curve(x, y, eps)
        assert kept[0] == 0 and kept[-1] == 8 and frechet_ok(x, y, kept, eps)
        best = min(n + 2 for n in range(8) for m in combinations(range(1, 8), n) if frechet_ok(x, y, [0, *m, 8], eps))
        assert len(kept) == best


def test_extremes_of_eps():
    assert feature_dims(SLOPE, 0) == list(range(1, 9))
    assert feature_dims(SLOPE, 10.0) == [1, 8]
    assert feature_dims(np.array([1.0, 0.0]), 0.1) == [1]


def test_registry():
    assert DimRule.of("constant", q=3)(STEP, 10) == 3
    assert DimRule.of("second_diff", pick="min")(STEP, 10) in range(1, 8)
    with pytest.raises(ValueError):
        DimRule.of("none")

"""Flats, moments, fits, splits and merges against exhaustive search and stated invariants."""

from itertools import combinations, product

import numpy as np
import pytest

from flatspark import baselines
from flatspark.dimension import DimRule
from flatspark.flats import FlatModel, Moments, error_curve
from flatspark.functions import lift
from flatspark.metrics import scores
from flatspark.plans.data import LocalPoints, SampledPoints
from flatspark.plans.fit import Convergence, SplitMerge, fit_auto, fit_fixed, merge, merge_cost, peel, split_order
from flatspark.planted import cluster_sizes, plan, poisson_dims
from flatspark.workloads import sphere_of

rng = np.random.default_rng(0)


def make(p, n, seed):
    r = np.random.default_rng(seed)
    truth = r.choice(len(p.dims), n, p=p.share)
    x = np.empty((n, p.d))
    for i in range(len(p.dims)):
        m = truth == i
        y = p.centre[i] + r.normal(size=(m.sum(), p.d)) * p.width[i]
        y[:, p.free[i]] = r.uniform(0, 100, (m.sum(), len(p.free[i])))
        x[m] = y @ p.rotation[i].T if p.rotation else y
    return x, truth


def test_moments_of_a_union():
    x = rng.normal(size=(50, 6)) + 5
    a, b, whole = Moments.of(x[:20]), Moments.of(x[20:]), Moments.of(x)
    both = a + b
    assert both.n == 50
    assert np.allclose(both.mean, whole.mean) and np.allclose(both.scatter, whole.scatter)


def test_curve_is_the_error_of_the_best_flats():
    x = rng.normal(size=(40, 5)) @ rng.normal(size=(5, 5))
    m = Moments.of(x)
    c = error_curve(m.spectrum()[0])
    assert np.isclose(c[0], ((x - x.mean(0)) ** 2).sum()) and c[5] == 0
    assert (np.diff(c) <= 1e-9).all() and (np.diff(c, 2) >= -1e-9).all()
    for q in range(6):
        model = FlatModel.fit([m], [q])
        assert np.isclose(model.dist2(x).sum(), c[q])
        other, _ = np.linalg.qr(rng.normal(size=(5, 5)))
        assert FlatModel(m.mean[None], [other[:q]], [m.spectrum()[0]], [40]).dist2(x).sum() >= c[q] - 1e-9


def test_rotation_and_translation_change_nothing():
    x = rng.normal(size=(60, 4)) * [5, 3, 1, 0.1]
    turn, _ = np.linalg.qr(rng.normal(size=(4, 4)))
    a = fit_fixed(LocalPoints(x), 2, [1, 2], 5)
    b = fit_fixed(LocalPoints(x @ turn.T + 100), 2, [1, 2], 5)
    assert np.isclose(a.sse(), b.sse()) and (a.assign(x)[0] == b.assign(x @ turn.T + 100)[0]).all()


@pytest.mark.parametrize("dims", [[0, 0], [1, 1], [0, 1]])
def test_never_better_than_the_best_partition_and_often_equal(dims):
    hits = 0
    for seed in range(8):
        x = np.random.default_rng(seed).normal(size=(8, 2))
        best = np.inf
        for labels in product([0, 1], repeat=8):
            c = np.array(labels)
            parts = [Moments.of(x[c == i]) for i in (0, 1)]
            best = min(best, sum(error_curve(m.spectrum()[0])[min(q, 2)] for m, q in zip(parts, dims, strict=True)))
        found = min(fit_fixed(LocalPoints(x), 2, dims, s, stop=Convergence(30)).sse() for s in range(12))
        assert found >= best - 1e-9
        hits += found <= best + 1e-6
    assert hits >= 4


def test_the_fixed_method_never_gets_worse():
    for seed in range(5):
        x, _ = make(plan(10, [2, 2, 2], seed), 400, seed)
        model = fit_fixed(LocalPoints(x), 3, [2, 2, 2], seed)
        totals = [t for t, _ in sorted({(r["total"], r["iter"]) for r in model.trace}, key=lambda p: p[1])]
        assert all(b <= a * (1 + 1e-9) for a, b in zip(totals, totals[1:], strict=False))


def test_edges():
    x = rng.normal(size=(6, 3))
    assert np.allclose(fit_fixed(LocalPoints(x), 1, [3]).assign(x)[1], 0)  # q = d
    assert np.isclose(fit_fixed(LocalPoints(x), 1, [0]).sse(), ((x - x.mean(0)) ** 2).sum())
    same = np.ones((10, 3))
    assert fit_fixed(LocalPoints(same), 2, [1, 1]).assign(same)[1].max() < 1e-12
    line = rng.normal(size=(20, 1))
    assert fit_fixed(LocalPoints(line), 2, [0, 0]).k == 2
    many = fit_fixed(LocalPoints(x), 6, [0] * 6)
    assert many.k == 6
    fit_auto(LocalPoints(rng.normal(size=(5, 8))), 2)  # fewer points than dimensions


def test_peel_keeps_at_least_half_and_shrinks():
    x, _ = make(plan(10, [2], 1), 300, 1)
    x = np.concatenate([x, rng.uniform(-200, 300, (150, 10))])
    mask, sizes = peel(x, 2)
    assert mask.sum() >= len(x) / 2 and sizes == sorted(sizes, reverse=True) and sizes[0] == 450
    assert mask[:300].mean() > mask[300:].mean()


def test_peel_against_all_halves():
    ratio = []
    for seed in range(6):
        x = np.random.default_rng(seed).normal(size=(10, 2))
        best = min(error_curve(Moments.of(x[list(c)]).spectrum()[0])[1] for c in combinations(range(10), 5))
        mask, _ = peel(x, 1, gamma=0.9, rounds=5)
        ratio.append(error_curve(Moments.of(x[mask]).spectrum()[0])[1] / best)
        assert ratio[-1] >= 1 - 1e-9


def test_merge_lowers_k_and_keeps_the_points():
    x, truth = make(plan(8, [2] * 4, 2), 400, 2)
    parts = [Moments.of(x[truth == i]) for i in range(4)] + [Moments.of(x[truth == 0])]
    left, dims, done = merge(parts, [2] * 5, 1)
    assert len(left) == 4 and sum(m.n for m in left) == sum(m.n for m in parts) and done == [(0, 4)]
    for kind in ("min_dim", "normalized", "delta"):
        for weight in ("raw", "mean", "equal"):
            assert np.isfinite(merge_cost(parts[0], parts[1], 2, 2, kind, weight, DimRule()))


def test_split_order():
    m = FlatModel(np.zeros((3, 4)), [np.eye(4)[:1], np.eye(4)[:2], np.eye(4)[:2]], [np.zeros(4)] * 3, [100, 40, 60])
    assert split_order(m) == [2, 0, 1]


def test_split_and_merge_finds_planted_clusters_where_plain_rounds_do_not():
    plain, full = [], []
    for seed in range(5):
        p = plan(50, [12] * 5, seed, balanced=False)
        x, truth = make(p, 6000, seed)
        plain.append(scores(fit_fixed(LocalPoints(x), 5, [12] * 5, seed).assign(x)[0], truth)[1])
        full.append(scores(SplitMerge(5, [12] * 5, seed=seed).fit(LocalPoints(x)).assign(x)[0], truth)[1])
    assert np.mean(full) <= 0.1 and np.mean(full) < np.mean(plain)


def test_baselines_on_what_they_are_made_for():
    x, truth = make(plan(30, [6] * 4, 1), 2000, 1)
    assert scores(baselines.HierarchicalFlats(4, 6).fit(LocalPoints(x)).assign(x)[0], truth)[1] < 0.1
    x, truth = make(plan(30, [6] * 4, 1, rotated=False), 2000, 1)
    boxes = baselines.AxisBoxes(4, 12.0).fit(LocalPoints(x))
    assert scores(boxes.assign(x)[0], truth)[1] < 0.3
    for p, a, w in boxes.boxes:
        assert ((np.abs(x[:, a] - p[a]) <= w).all(1)).sum() >= 0.08 * 0.2 * len(x)
    assert len(set(baselines.random_project_kmeans(LocalPoints(x), 4, 6).assign(x)[0])) <= 4
    assert len(set(baselines.global_pca_kmeans(LocalPoints(x), 4, 6).assign(x)[0])) <= 4


def test_samples_of_three_d_points_are_nearly_as_good():
    x, truth = make(plan(20, [4] * 3, 3), 3000, 3)
    data = LocalPoints(x)
    exact = FlatModel.fit(data.start(3, 0, truth).moments, [4] * 3)
    whole = data.step(exact, None).sse
    sampled = SampledPoints(LocalPoints(x))
    found = sampled.step(exact, None)
    assert found.sse == pytest.approx(whole) and [m.n for m in found.moments] == np.bincount(exact.assign(x)[0]).tolist()
    near = data.step(FlatModel.fit(found.moments, [4] * 3), None).sse
    assert whole * 0.99 <= near <= 1.4 * whole and sampled.cost["scans"] == 2 and sampled.cost["svds"] <= 15
    one = SampledPoints(LocalPoints(x), repeats=1).step(exact, None)
    assert near <= data.step(FlatModel.fit(one.moments, [4] * 3), None).sse * 1.2


def test_sampled_flats_inside_split_and_merge():
    p = plan(30, [6] * 4, 2)
    x, truth = make(p, 4000, 2)
    model = SplitMerge(4, [6] * 4, outer_iter=5).fit(SampledPoints(LocalPoints(x), repeats=3))
    assert scores(model.assign(x)[0], truth)[0] < 0.2 and model.phases["rounds"]["scans"] > 0


def test_sphere_of_a_lifted_plane():
    g = rng.normal(size=(200, 3))
    x = np.array([1.0, -2, 3]) + 5 * g / np.linalg.norm(g, axis=1, keepdims=True)
    m = Moments.of(np.concatenate([x, (x**2).sum(1, keepdims=True)], 1))
    centre, radius = sphere_of(m.mean, m.spectrum()[1][-1])
    assert np.allclose(centre, [1, -2, 3]) and np.isclose(radius, 5)


def test_generator_parts():
    draws = np.random.default_rng(1).exponential(size=5)
    assert np.allclose(cluster_sizes(5, 1, True), draws / draws.sum())
    s, even = cluster_sizes(5, 1, False), cluster_sizes(5, 1, True)
    assert np.isclose(s.sum(), 1) and np.allclose(s[:2], 0.2 * even[:2]) and np.allclose(s[2:4], even[2:4] + 0.8 * even[:2]) and s[4] == pytest.approx(even[4])
    assert all(1 <= q < 20 for q in poisson_dims(50, 5, 20, 1))
    assert np.mean([20 - q for q in poisson_dims(4000, 5, 20, 1)]) == pytest.approx(15, abs=0.6)  # bounded axes; clipped at 19
    p = plan(20, [5, 16, 7], 2)
    assert [len(f) for f in p.free] == [5, 16, 7]
    bounded = [set(range(20)) - set(f) for f in p.free]
    assert len(bounded[0] & bounded[1]) >= 2 and len(bounded[1] & bounded[2]) >= 4  # min(d of the one before, half of its own)
    assert all(np.allclose(r @ r.T, np.eye(20)) for r in p.rotation)


def test_lifts_are_exported():
    assert callable(lift)


def test_spreading_a_cluster_over_two_is_no_error():
    assert scores([0, 0, 1, 1, 2], [0, 0, 0, 0, 1]) == (0.0, 0.0)
    assert scores([0, 0, 0, 0, 0], [0, 0, 0, 1, 1]) == (0.4, 0.5)

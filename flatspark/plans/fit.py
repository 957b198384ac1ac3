"""The alternating method with given or found dimensions, and its split-and-merge form."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field
from itertools import combinations
from math import floor, log

import numpy as np

from flatspark.dimension import DimRule
from flatspark.flats import FlatModel, Moments, error_curve

GAMMA = 0.95


@dataclass(frozen=True)
class Convergence:
    """Stop when no point has moved, the sum of squares gains less than tol, or after max_iter."""

    max_iter: int = 15
    tol: float = 1e-6

    def done(self, i: int, changed: int, before: float | None, now: float) -> bool:
        gained = before is not None and before - now <= self.tol * max(abs(before), 1e-300)
        return changed == 0 or i + 1 >= self.max_iter or gained


def _reseed(model: FlatModel, data) -> FlatModel:
    """Empty clusters start anew at the points that are farthest from their flats, found by one scan. While
    a cluster holds a point at infinity, and so has no flat, no point is the farthest, and they stay empty."""
    empty = [i for i, n in enumerate(model.sizes) if n == 0]
    if any(np.isnan(s).any() for s in model.spectra):
        for i in empty:
            model.centres[i] = np.nan
        return model
    placed = FlatModel(np.delete(model.centres, empty, 0), [b for i, b in enumerate(model.bases) if i not in empty], [s for i, s in enumerate(model.spectra) if i not in empty], [n for n in model.sizes if n])
    for i, x in zip(empty, data.farthest(placed, len(empty)), strict=False):
        model.centres[i] = x
        model.bases[i] = model.bases[i][:0]
    return model


def _flats(moments: list[Moments], dims, data) -> FlatModel:
    data.cost["svds"] += len(moments)
    model = FlatModel.fit(moments, dims)
    return _reseed(model, data) if 0 in model.sizes and sum(model.sizes) else model


def _log(trace: list[dict], i: int, model: FlatModel, sse: float, changed: int) -> None:
    for c, q in enumerate(model.dims):
        trace.append({"iter": i, "cluster": c, "n": int(model.sizes[c]), "q": int(q), "sse": float(model.curve(c)[min(q, len(model.curve(c)) - 1)]), "total": float(sse), "changed": int(changed)})


def fit_fixed(data, k: int, dims: list[int], seed: int = 0, start=None, stop: Convergence | None = None, model: FlatModel | None = None) -> FlatModel:
    """Alternates between the best flats of the given dimensions and the nearest flat of each point.
    The total error never rises; all dimensions 0 is ordinary k-means."""
    stop = stop or Convergence()
    trace: list[dict] = []
    if model is None:
        model = _flats(data.start(k, seed, start).moments, dims, data)
    before, last = None, None
    for i in range(stop.max_iter):
        found = data.step(model, before)
        _log(trace, i, model, found.sse, found.changed)
        if stop.done(i, found.changed, last, found.sse):
            break
        last, before = found.sse, model
        model = _flats(found.moments, dims, data)
    model.trace, model.cost = trace, dict(data.cost)
    return model


def fit_auto(data, k: int, rule: DimRule | None = None, seed: int = 0, start=None, stop: Convergence | None = None, dim_hint: int | None = None, model: FlatModel | None = None) -> FlatModel:
    """As fit_fixed, but every reassignment gives each cluster the dimension that its own curve
    suggests. The first flats have d - 1 dimensions (or the hint). The curve and the flat come from
    the same decomposition, so a round is still one scan. Errors of different dimensions don't
    compare, so the last model is the result."""
    rule, stop = rule or DimRule(), stop or Convergence(tol=0.0)
    trace: list[dict] = []
    if model is None:
        first = dim_hint if dim_hint is not None else data.d - 1
        model = _flats(data.start(k, seed, start).moments, [first] * k, data)
    before = None
    for i in range(stop.max_iter):
        found = data.step(model, before)
        after = _flats(found.moments, rule, data)
        _log(trace, i, model, found.sse, found.changed)
        same = found.changed == 0 and after.dims == model.dims
        before, model = model, after
        if same:
            break
    model.trace, model.cost = trace, dict(data.cost)
    return model


# ---- splitting ----


def peel(x: np.ndarray, q: int, gamma: float = GAMMA, rounds: int | None = None, rule: DimRule | None = None) -> tuple[np.ndarray, list[int]]:
    """A core of at least half of the points: fit, drop the farthest 1 - gamma share, and again.
    Returns the core's mask and the sizes of all rounds; with a rule the flat's dimension is found
    anew in each round."""
    rounds = floor(log(0.5) / log(gamma)) if rounds is None else rounds
    keep = np.arange(len(x))
    sizes = [len(keep)]
    for _ in range(rounds):
        n = len(keep)
        drop = floor((1 - gamma) * n)
        if n < 3:
            break
        m = Moments.of(x[keep])
        dims = rule if rule else [q]
        d2 = FlatModel.fit([m], dims).dist2(x[keep])[:, 0]
        limit = np.sort(d2)[::-1][min(max(1, drop), n - 1)]
        kept = keep[d2 <= limit]
        if len(kept) < len(x) / 2 or len(kept) == n:
            break
        keep = kept
        sizes.append(len(keep))
    mask = np.zeros(len(x), bool)
    mask[keep] = True
    return mask, sizes


def split_order(model: FlatModel) -> list[int]:
    """Clusters by falling dimension times size: which to split first."""
    return sorted(range(model.k), key=lambda i: (-max(model.dims[i], 0) * model.sizes[i], i))


def split(model: FlatModel, data, m: int, gamma: float, dims, most: int, seed: int, rule: DimRule | None = None, hint: int | None = None) -> tuple[list[Moments], list]:
    """Moments and dimensions after m clusters have been split into a core and the rest. Only a
    bounded hash sample of each is peeled (one scan takes them all); the next reassignment settles who belongs where. With a
    hint (the expected dimension) a cluster that has grown beyond it, as one that pools two does, is
    peeled at the hint, and its parts begin there."""
    moments, q = [], []
    chosen = split_order(model)[:m]
    samples = data.members(model, chosen, most, seed)
    for i in range(model.k):
        if i in chosen:
            x = samples[i]
            data.cost["svds"] += floor(log(0.5) / log(gamma))
            at = min(model.dims[i], hint) if hint is not None else model.dims[i]
            core, _ = peel(x, at, gamma, rule=rule)
            for part in (x[~core], x[core]) if 0 < core.sum() < len(x) else (x, x[:0]):
                found = Moments.of(part)
                moments.append(found)
                q.append(at if hint is not None else dims[i])
        else:
            moments.append(model.moments[i])
            q.append(dims[i])
    return moments, q


# ---- merging ----


def merge_cost(a: Moments, b: Moments, qa: int, qb: int, kind: str = "min_dim", weight: str = "mean", rule: DimRule | None = None) -> float:
    """Cost of joining two clusters, from their moments alone.

    kind: min_dim, the union's error at the smaller dimension; normalized, at the union's own
    dimension; delta, the increase over the two parts. weight: raw, a sum over points; mean, per point;
    equal, both parts weighted alike.
    """
    if weight == "equal" and a.n and b.n:
        a, b = (Moments(1, m.mean, m.scatter / m.n) for m in (a, b))
        both = Moments(2, (a.mean + b.mean) / 2, a.scatter + b.scatter + np.outer(b.mean - a.mean, b.mean - a.mean) / 2)
    else:
        both = a + b
    curve = error_curve(both.values())
    q = rule(curve, both.n) if kind == "normalized" and rule else min(qa, qb)
    cost = curve[min(q, len(curve) - 1)]
    if kind == "delta":
        cost -= sum(error_curve(m.values())[min(x, len(curve) - 1)] for m, x in ((a, qa), (b, qb)))
    return float(cost if weight == "raw" else cost / max(both.n, 1))


def merge(moments: list[Moments], dims: list[int], m: int, kind: str = "min_dim", weight: str = "mean", rule: DimRule | None = None, cost=None) -> tuple[list[Moments], list[int], list[tuple[int, int]]]:
    """m times the cheapest merge. Costs of untouched pairs are kept; moments of a union are sums, so
    that no point is read."""
    alive = dict(enumerate(zip(moments, dims, strict=True)))
    table = {}
    done = []

    def price(i, j):
        if cost is not None:
            cost["svds"] += 1
        (a, qa), (b, qb) = alive[i], alive[j]
        return merge_cost(a, b, qa, qb, kind, weight, rule)

    for i, j in combinations(alive, 2):
        table[i, j] = price(i, j)
    for _ in range(m):
        if len(alive) < 2:
            break
        empty = [i for i, (a, _) in alive.items() if a.n == 0]
        if empty:
            i, j = sorted((empty[0], next(x for x in alive if x != empty[0])))
        else:
            i, j = min(table, key=lambda p: (np.isnan(table[p]), table[p] if table[p] == table[p] else 0.0, p))  # NaN last
        (a, qa), (b, qb) = alive[i], alive[j]
        alive[i] = (a + b, min(qa, qb) if a.n and b.n else (qa if a.n else qb))
        del alive[j]
        done.append((i, j))
        table = {p: v for p, v in table.items() if j not in p and i not in p}
        for x in alive:
            if x != i:
                table[min(i, x), max(i, x)] = price(min(i, x), max(i, x))
    return [a for a, _ in alive.values()], [q for _, q in alive.values()], done


@dataclass
class SplitMerge:
    """Repeats: split the k // 2 largest clusters, a few alternating rounds with the flats there are,
    merge k // 2 pairs; then settles with plain rounds."""

    k: int
    dims: list[int] | str = "auto"
    rule: DimRule = field(default_factory=DimRule)
    gamma: float = GAMMA
    inner_iter: int = 2
    outer_iter: int = 15
    merge_kind: str = "min_dim"
    merge_weight: str = "mean"
    peel_dim: str = "parent"
    peel_points: int = 20_000
    dim_hint: int | None = None
    patience: int = 4
    seed: int = 0

    def fit(self, data, start=None) -> FlatModel:
        k, given = self.k, isinstance(self.dims, list)
        dims = list(self.dims) if given else [self.dim_hint if self.dim_hint is not None else data.d - 1] * k
        found = data.start(k, self.seed, start)
        model = self._keep(_flats(found.moments, dims, data), found.moments)
        model, dims, _ = self._rounds(model, dims, data, self.inner_iter, given)  # settle before the first split
        best, best_dims = None, None
        trace: list[dict] = []
        stale, least, before = 0, np.inf, None
        phases: dict[str, Counter] = {}
        mark = Counter(data.cost)

        def spent(phase: str) -> None:
            """Books what the data's counters have gained under a phase."""
            nonlocal mark
            now = Counter(data.cost)
            now.subtract(mark)
            phases.setdefault(phase, Counter()).update(now)
            mark = Counter(data.cost)

        spent("start")
        for t in range(self.outer_iter):
            moments, q = split(model, data, k // 2, self.gamma, dims, self.peel_points, self.seed + t + 1, None if given or self.peel_dim == "parent" else self.rule, None if given else self.dim_hint)
            wide = self._keep(_flats(moments, q, data), moments)
            spent("split")
            wide, q, scan = self._rounds(wide, q, data, self.inner_iter, given)
            spent("rounds")
            moments, q, _ = merge(wide.moments, q, wide.k - k, self.merge_kind, self.merge_weight, self.rule, data.cost)
            model = self._keep(_flats(moments, q if given else self.rule, data), moments)
            spent("merge")
            model, dims, scan = self._rounds(model, q if given else model.dims, data, 1, given)
            spent("rounds")
            _log(trace, t, model, scan.sse, scan.changed)
            # errors compare at equal dimensions only: the given ones, or the hint
            fixed = given or self.dim_hint is not None
            per = scan.sse if given or not fixed else sum(float(model.curve(i)[min(self.dim_hint, data.d)]) for i in range(model.k))
            if fixed and per < least * (1 - 1e-6):
                least, best, best_dims, stale = per, model, dims, 0
            elif not fixed:
                stale = stale + 1 if before is not None and abs(before - per) <= 1e-6 * max(before, 1e-300) else 0
            else:
                stale += 1
            before = per
            if stale >= self.patience:
                break
        if best is not None:
            model, dims = best, best_dims
        stop = Convergence(max_iter=5)
        out = fit_fixed(data, k, dims, stop=stop, model=model) if given else fit_auto(data, k, self.rule, stop=stop, model=model)
        if not given and best is not None and sum(float(out.curve(i)[min(self.dim_hint, data.d)]) for i in range(k)) > least * (1 + 1e-6):
            best.trace, out = out.trace, best  # the last rounds have made it worse
        spent("settle")
        out.phases = {k: dict(v) for k, v in phases.items()}
        out.trace, out.cost = trace + [{**r, "iter": r["iter"] + len(trace) // max(k, 1)} for r in out.trace], dict(data.cost)
        return out

    @staticmethod
    def _keep(model: FlatModel, moments: list[Moments]) -> FlatModel:
        model.moments = moments
        return model

    def _rounds(self, model: FlatModel, dims, data, n: int, given: bool):
        scan = None
        for _ in range(n):
            scan = data.step(model, None)
            model = self._keep(_flats(scan.moments, dims if given else self.rule, data), scan.moments)
            dims = dims if given else model.dims
        return model, dims, scan

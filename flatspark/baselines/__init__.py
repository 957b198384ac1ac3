"""Methods to compare with, each over data.SparkPoints or data.LocalPoints."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil, exp, log

import numpy as np

from flatspark.flats import FlatModel, Moments
from flatspark.plans.fit import Convergence, fit_fixed


def kmeans(data, k: int, seed: int = 0, start=None, stop: Convergence | None = None) -> FlatModel:
    """Full-dimensional k-means: flats of dimension 0."""
    return fit_fixed(data, k, [0] * k, seed, start, stop)


@dataclass
class HierarchicalFlats:
    """Starts from many seeds in the full space; each phase assigns points to the nearest seed inside
    the seed's subspace of least spread, finds the subspaces anew, and merges the pairs of least
    energy, while the number of clusters and the subspaces' dimension fall by constant factors to k
    and d - q. The same q holds for all clusters."""

    k: int
    q: int
    seeds: int | None = None
    factor: float = 0.5
    dim_meaning: str = "flat"
    seed: int = 0

    def fit(self, data) -> FlatModel:
        """A scan a phase: the distance inside a seed's subspace is that to the flat of all other directions."""
        d = data.d
        low = max(1, d - self.q if self.dim_meaning == "flat" else self.q)
        centres = data.pick(self.seeds or 15 * self.k, self.seed)
        most = len(centres)
        model = FlatModel(centres, [np.empty((0, d))] * most, [np.zeros(d)] * most, [1] * most)
        dims, kc = float(d), most
        shrink = exp(-log(d / low) * log(1 / self.factor) / log(most / self.k)) if most > self.k and d > low else 1.0
        while True:
            moments = [m for m in data.step(model, None).moments if m.n]
            kn, dims = max(self.k, int(kc * self.factor)), max(float(low), dims * shrink)
            if kn == self.k:
                dims = float(low)
            model = FlatModel.fit(self._merge(moments, kn, round(dims)), [d - round(dims)] * kn)
            if kc == self.k:
                break
            kc = kn
        parts = data.step(model, None).moments
        model = FlatModel.fit(parts, [d - round(dims)] * len(parts))
        model.cost = dict(data.cost)
        return model

    @staticmethod
    def _energies(a: Moments, others: list[Moments], dims: int) -> np.ndarray:
        """Mean squared distance of each union to its centroid in its own directions of least spread."""
        out = np.empty(len(others))
        for i in range(0, len(others), 512):
            both = [a + b for b in others[i : i + 512]]
            spread = np.linalg.eigvalsh(np.array([m.scatter for m in both]))  # least first
            out[i : i + 512] = np.maximum(spread[:, :dims], 0).sum(1) / [m.n for m in both]
        return out

    def _merge(self, moments: list[Moments], k: int, dims: int) -> list[Moments]:
        """Moments of a union are sums, so that a whole phase of merges reads no point."""
        alive = list(moments)
        energy = np.full((len(alive), len(alive)), np.inf)
        for i in range(len(alive) - 1 if len(alive) > k else 0):
            energy[i, i + 1 :] = self._energies(alive[i], alive[i + 1 :], dims)
        while len(alive) > k:
            i, j = np.unravel_index(energy.argmin(), energy.shape)
            alive[i] = alive[i] + alive.pop(j)
            energy = np.delete(np.delete(energy, j, 0), j, 1)
            if len(alive) > k:
                e = self._energies(alive[i], alive[:i] + alive[i + 1 :], dims)
                energy[:i, i], energy[i, i + 1 :] = e[:i], e[i:]
        return alive


@dataclass
class BoxModel:
    """Boxes (pivot, axes, half width): a point's cluster is the first that holds it, else the nearest by
    the distance per axis of the box."""

    boxes: list[tuple[np.ndarray, np.ndarray, float]]

    @property
    def dims(self) -> list[int]:
        """Dimensions that are not bounded."""
        return [len(p) - len(a) for p, a, _ in self.boxes]

    def assign(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not self.boxes:
            return np.zeros(len(x), np.int64), np.zeros(len(x))
        by_axis = np.ascontiguousarray(x.T)
        far, inside = np.empty((len(self.boxes), len(x))), []
        for c, (p, a, w) in enumerate(self.boxes):
            off = by_axis[a]
            off -= p[a][:, None]
            np.abs(off, out=off)
            far[c] = off.mean(0)
            inside.append((off <= w).all(0))
        label, least = far.argmin(0), far.min(0)
        for c in reversed(range(len(self.boxes))):
            label[inside[c]] = c
        return label, least**2


@dataclass
class AxisBoxes:
    """Greedy boxes along the axes: a random pivot and small random sets choose the axes on which all
    of a set lies within w of the pivot; the box of points within w on these axes scores its size
    times (1 / beta) to the number of axes. The best box is taken out, k times; what is left goes to
    the nearest box, by the distance per chosen axis."""

    k: int
    w: float
    alpha: float = 0.08
    beta: float = 0.25
    trials: int = 400
    seed: int = 0
    sample: int = 4000
    judged: int = 32

    def fit(self, data) -> BoxModel:
        """Pivots and sets come from a random sample of the points that are left, which also ranks the
        boxes; the sizes of the best `judged` ones are counted over all points, in one scan a box."""
        rng = np.random.default_rng(self.seed)
        d = data.d
        r = max(2, ceil(log(2 * d) / log(1 / (2 * self.beta))))
        boxes: list[tuple[np.ndarray, np.ndarray, float]] = []
        drawn = data.pick(self.sample, self.seed)
        for _ in range(self.k):
            left = np.ones(len(drawn), bool)
            for b in boxes:
                left &= ~self.inside(drawn, b)
            x = drawn[left]
            if len(x) <= r:
                break
            tried = []
            for _ in range(self.trials):
                pivot = x[rng.choice(len(x))]
                near = np.abs(x[rng.choice(len(x), r)] - pivot)
                axes = np.flatnonzero((near <= self.w).all(0))
                if len(axes):
                    box = (pivot, axes, self.w)
                    size = int(self.inside(x, box).sum())
                    if size >= self.alpha * len(x):
                        tried.append((self.score(size, box), len(tried), box))
            best = [b for _, _, b in sorted(tried, key=lambda t: (-t[0], t[1]))[: self.judged]]
            if not best:
                continue
            *sizes, n = data.count_inside(boxes, best).tolist()
            scores = [self.score(s, b) if s >= max(1, self.alpha * n) else -1.0 for s, b in zip(sizes, best, strict=True)]
            if max(scores) >= 0:
                boxes.append(best[int(np.argmax(scores))])
        return BoxModel(boxes)

    def score(self, size: int, box) -> float:
        return log(size) + len(box[1]) * log(1 / self.beta)

    @staticmethod
    def inside(x: np.ndarray, box) -> np.ndarray:
        pivot, axes, w = box
        return (np.abs(x[:, axes] - pivot[axes]) <= w).all(1)


@dataclass
class ProjectedModel:
    """Clusters by a model of the points' coordinates in another basis."""

    basis: np.ndarray
    model: FlatModel

    @property
    def dims(self) -> list[int]:
        return [len(self.basis)] * self.model.k

    def assign(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.model.assign(x @ self.basis.T)


def random_project_kmeans(data, k: int, q: int, seed: int = 0, start=None, stop: Convergence | None = None) -> ProjectedModel:
    """k-means after a Gaussian projection to q dimensions: one subspace for all."""
    basis = np.random.default_rng(seed).normal(size=(q, data.d)) / np.sqrt(q)
    return ProjectedModel(basis, kmeans(data.project(basis), k, seed, start, stop))


def global_pca_kmeans(data, k: int, q: int, seed: int = 0, start=None, stop: Convergence | None = None) -> ProjectedModel:
    """k-means in the q directions of largest spread of all points, which one scan finds."""
    whole = data.start(1, seed).moments[0]
    basis = whole.spectrum()[1][:q]
    return ProjectedModel(basis, kmeans(data.project(basis), k, seed, start, stop))

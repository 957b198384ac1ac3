"""Flats (translated subspaces), error curves, and models made of them. Plain numpy, on the driver:
everything here has the size of k matrices of d x d."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np


@dataclass
class Moments:
    """n, mean and scatter (sum of outer products around the mean) of a set of points."""

    n: int
    mean: np.ndarray
    scatter: np.ndarray

    @classmethod
    def of(cls, x: np.ndarray) -> Moments:
        x = np.asarray(x, float)
        if not len(x):
            d = x.shape[1]
            return cls(0, np.zeros(d), np.zeros((d, d)))
        m = x.mean(0)
        y = x - m
        return cls(len(x), m, y.T @ y)

    @classmethod
    def from_sums(cls, n: int, s: np.ndarray, ss: np.ndarray, shift: np.ndarray) -> Moments:
        """From sums of x - shift and of its outer products."""
        if n == 0:
            return cls(0, shift.copy(), np.zeros_like(ss))
        m = s / n
        return cls(int(n), shift + m, ss - n * np.outer(m, m))

    def __add__(self, other: Moments) -> Moments:
        """Moments of the union of two disjoint sets: no scan is needed."""
        n = self.n + other.n
        if n == 0:
            return self
        delta = other.mean - self.mean
        mean = self.mean + delta * (other.n / n)
        return Moments(n, mean, self.scatter + other.scatter + np.outer(delta, delta) * (self.n * other.n / n))

    def values(self) -> np.ndarray:
        """The eigenvalues of spectrum() alone, which take less than half of its time."""
        if not np.isfinite(self.scatter).all():
            return np.full(len(self.scatter), np.nan)
        return np.maximum(np.linalg.eigvalsh((self.scatter + self.scatter.T) / 2)[::-1], 0.0)

    def spectrum(self) -> tuple[np.ndarray, np.ndarray]:
        """(eigenvalues of the scatter, largest first, clamped at 0; eigenvectors as rows). With a point at
        infinity there is no scatter: all are NaN."""
        if not np.isfinite(self.scatter).all():
            return np.full(len(self.scatter), np.nan), np.full_like(self.scatter, np.nan)
        values, vectors = np.linalg.eigh((self.scatter + self.scatter.T) / 2)
        return np.maximum(values[::-1], 0.0), np.ascontiguousarray(vectors[:, ::-1].T)


def error_curve(spectrum: np.ndarray) -> np.ndarray:
    """Sum of squared distances to the best q-flat for all q = 0..d from one decomposition: sums of
    the spectrum's tails."""
    return np.concatenate([np.cumsum(spectrum[::-1])[::-1], [0.0]])


@dataclass
class FlatModel:
    """k flats: centres (k, d), bases (q_i, d) with orthonormal rows, spectra of their clusters."""

    centres: np.ndarray
    bases: list[np.ndarray]
    spectra: list[np.ndarray]
    sizes: list[int]
    trace: list[dict] = field(default_factory=list)
    cost: dict[str, float] = field(default_factory=dict)

    @property
    def k(self) -> int:
        return len(self.bases)

    @property
    def dims(self) -> list[int]:
        return [len(b) for b in self.bases]

    @classmethod
    def fit(cls, moments: list[Moments], dims) -> FlatModel:
        """The best flat of each cluster; dims: one dimension for each, or a rule that finds it from
        the error curve and size. A cluster of n points has a flat of at most n - 1 dimensions."""
        centres, bases, spectra = [], [], []
        for i, m in enumerate(moments):
            values, vectors = m.spectrum()
            q = dims(error_curve(values), m.n) if callable(dims) else dims[i]
            centres.append(m.mean)
            bases.append(vectors[: max(0, min(q, m.n - 1 if m.n else 0))])
            spectra.append(values)
        return cls(np.array(centres), bases, spectra, [m.n for m in moments])

    def dist2(self, x: np.ndarray) -> np.ndarray:
        """(n, k) squared distances. Centred first; below d/2 dimensions the projected energy is
        taken from the whole, above that the residual's energy is found directly."""
        x = np.asarray(x, float)
        out = np.empty((len(x), self.k))
        with np.errstate(invalid="ignore"):  # points at infinity
            for i, (c, b) in enumerate(zip(self.centres, self.bases, strict=True)):
                y = x - c
                if len(b) * 2 <= x.shape[1]:
                    p = y @ b.T
                    out[:, i] = np.maximum(np.einsum("ij,ij->i", y, y) - np.einsum("ij,ij->i", p, p), 0)
                else:
                    tail = self._tail(i)
                    p = y @ tail.T
                    out[:, i] = np.einsum("ij,ij->i", p, p)
        return out

    def _tail(self, i: int) -> np.ndarray:
        """Orthonormal rows that complete basis i."""
        cache = self.__dict__.setdefault("_tails", {})
        if i not in cache:
            b = self.bases[i]
            cache[i] = np.full((len(b[0]) - len(b), len(b[0])), np.nan) if not np.isfinite(b).all() else np.linalg.svd(b, full_matrices=True)[2][len(b) :] if len(b) else np.eye(len(self.centres[i]))
        return cache[i]

    def assign(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(cluster, squared distance) of the nearest flat, ties to the smallest id. NaN is beyond infinity."""
        d2 = self.dist2(x)
        c = d2.argmin(1)
        lost = np.isnan(d2[np.arange(len(c)), c])  # argmin takes the first NaN of a row that has any
        if lost.any():
            some = d2[lost]
            order = np.where(np.isnan(some), np.inf, some).argmin(1)
            only = np.isnan(some[np.arange(len(some)), order])
            order[only] = np.isnan(some[only]).argmin(1)
            c[lost] = order
        return c, d2[np.arange(len(c)), c]

    def error(self, moments: list[Moments]) -> float:
        """Sum of squared distances to these flats of clusters with these moments: no point is read."""
        out = 0.0
        for i, m in enumerate(moments):
            if m.n:
                tail = self._tail(i)
                off = tail @ (m.mean - self.centres[i])
                out += max(float(((tail @ m.scatter) * tail).sum()), 0.0) + m.n * float(off @ off)
        return out

    def curve(self, i: int) -> np.ndarray:
        return error_curve(self.spectra[i])

    def sse(self) -> float:
        """Of each cluster to its flat, as the flats were fitted."""
        return float(sum(self.curve(i)[q] for i, q in enumerate(self.dims)))

    def rows(self) -> list[tuple]:
        return [(i, int(self.sizes[i]), q, [float(v) for v in self.centres[i]], [[float(v) for v in r] for r in self.bases[i]], [float(v) for v in self.spectra[i]]) for i, q in enumerate(self.dims)]

    SCHEMA = "cluster int, n long, q int, centre array<double>, basis array<array<double>>, spectrum array<double>"

    def frame(self, spark):
        return spark.createDataFrame(self.rows(), self.SCHEMA)

    def save(self, spark, path: str) -> None:
        """k rows of Parquet and the trace as JSON beside them."""
        self.frame(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/flats")
        spark.createDataFrame([(json.dumps({"trace": self.trace, "cost": self.cost}),)], "params string").coalesce(1).write.mode("overwrite").json(f"{path}/params")

    @classmethod
    def load(cls, spark, path: str) -> FlatModel:
        rows = sorted(spark.read.parquet(f"{path}/flats").collect(), key=lambda r: r.cluster)
        more = json.loads(spark.read.json(f"{path}/params").first().params)
        d = len(rows[0].centre)
        return cls(np.array([r.centre for r in rows]), [np.array(r.basis, float).reshape(-1, d) for r in rows], [np.array(r.spectrum) for r in rows], [r.n for r in rows], more["trace"], more["cost"])


class Labels:
    """The clusters that several models give to the same points, one array a model. Distances to all flats
    of all models come from one product of 32-bit numbers; a point whose nearest flat their error might
    change is assigned by the model itself, so that the clusters are those of assign()."""

    def __init__(self, models: list):
        self.models = models
        self.flat = [i for i, m in enumerate(models) if isinstance(m, FlatModel) and np.isfinite(m.centres).all() and all(np.isfinite(b).all() for b in m.bases)]
        if not self.flat:
            return
        flats = [(m, j) for m in (models[i] for i in self.flat) for j in range(m.k)]
        centres = np.concatenate([models[i].centres for i in self.flat])
        self.shift = centres.mean(0)
        centres = centres - self.shift
        d = len(self.shift)
        # below d/2 dimensions the energy in the flat is taken from the whole, above that the residual's is summed
        low = np.array([len(m.bases[j]) * 2 <= d for m, j in flats])
        rows = [m.bases[j] if own else m._tail(j) for (m, j), own in zip(flats, low, strict=True)]
        self.axes = np.concatenate([*rows, centres]).T.astype(np.float32)
        self.at = np.concatenate([r @ c for r, c in zip(rows, centres, strict=True)]).astype(np.float32)
        self.sign = np.zeros((len(self.at), len(flats)), np.float32)
        first = np.cumsum([0, *map(len, rows)])
        for j, own in enumerate(low):
            self.sign[first[j] : first[j + 1], j] = -1 if own else 1
        self.low = low.astype(np.float32)
        self.square = (np.einsum("ij,ij->i", centres, centres) * low).astype(np.float32)
        self.reach = float(np.sqrt(np.einsum("ij,ij->i", centres, centres).max()))
        self.cuts = np.cumsum([0, *[models[i].k for i in self.flat]])
        # sums of d products are off by d units in the last place at most, squares by twice that
        self.error = 2.0**-24 * (2 * d * np.sqrt(d) + 8 * d)

    def __call__(self, x: np.ndarray) -> list[np.ndarray]:
        out = [None if i in self.flat else m.assign(x)[0] for i, m in enumerate(self.models)]
        if not self.flat:
            return out
        y = (x - self.shift).astype(np.float32)
        p = y @ self.axes
        n = np.einsum("ij,ij->i", y, y)
        part = p[:, : len(self.at)]
        part -= self.at
        part *= part
        far = part @ self.sign
        far += (n[:, None] - 2 * p[:, len(self.at) :]) * self.low + self.square
        slack = 2 * self.error * (np.sqrt(n) + self.reach) ** 2
        rows = np.arange(len(x))
        for i, a, b in zip(self.flat, self.cuts, self.cuts[1:], strict=False):
            mine = far[:, a:b]
            c = mine.argmin(1)
            least = mine[rows, c].copy()
            mine[rows, c] = np.inf
            unsure = np.flatnonzero(~(mine.min(1) - least > slack)) if b - a > 1 else []
            if len(unsure):
                c[unsure] = self.models[i].assign(x[unsure])[0]
            out[i] = c
        return out

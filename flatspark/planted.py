"""Points planted around flats, keyed by the ids of a given table.

Every random number is a uniform from a hash of (seed, id, axis), so that any partitioning makes the same
points. planted() takes it from MD5 in SQL expressions, so that any engine makes the same ones; scattered()
makes them in numpy batches, many times faster, for the experiments.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark.operators.scan import matrix
from flatspark.sources import key_of, load_table, uniform

#: Tables whose ids carry points: the columns of their keys.
CARRIERS = {"customer": ["c_custkey"], "orders": ["o_orderkey"], "part": ["p_partkey"], "events": ["event_id"], "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]}


def cluster_sizes(k: int, seed: int, balanced: bool) -> np.ndarray:
    """Shares of k exponential draws; unbalanced: the first half keep 20 % and give the rest to their
    partners in the second half."""
    share = np.random.default_rng(seed).exponential(size=k)
    share /= share.sum()
    if not balanced:
        for i in range(k // 2):
            share[i + k // 2] += 0.8 * share[i]
            share[i] *= 0.2
    return share


def poisson_dims(k: int, q: float, d: int, seed: int, on: str = "bounded") -> list[int]:
    """Dimensions of k flats: d less a Poisson draw of the bounded axes with mean d - q; or, on="flat", a
    Poisson draw of the flat's own with mean q. Always 1 to d - 1."""
    rng = np.random.default_rng(seed)
    drawn = d - rng.poisson(d - q, k) if on == "bounded" else rng.poisson(q, k)
    return [int(v) for v in np.clip(drawn, 1, d - 1)]


@dataclass
class Plan:
    """Of each cluster: its flat's axes, the noise axes' centres and widths, and a rotation."""

    d: int
    dims: list[int]
    share: np.ndarray
    free: list[list[int]]
    centre: np.ndarray
    width: np.ndarray
    rotation: list[np.ndarray] | None
    dist: str


def plan(d: int, dims: list[int], seed: int, balanced: bool = True, rotated: bool = True, dist: str = "normal") -> Plan:
    rng = np.random.default_rng(1000 + seed)
    k = len(dims)
    bounded: list[list[int]] = []
    for i, q in enumerate(dims):
        n = d - q
        shared = rng.permutation(bounded[-1])[: min(len(bounded[-1]), n // 2)].tolist() if i else []  # axes shared with the one before
        rest = rng.permutation([a for a in range(d) if a not in shared]).tolist()
        bounded.append(shared + rest[: n - len(shared)])
    free = [sorted(set(range(d)) - set(b)) for b in bounded]
    turn = None
    if rotated:
        turn = []
        for _ in range(k):
            m, r = np.linalg.qr(rng.normal(size=(d, d)))
            turn.append(m * np.sign(np.diag(r)))
    return Plan(d, list(dims), cluster_sizes(k, seed, balanced), free, rng.uniform(0, 100, (k, d)), rng.uniform(1, 2, (k, d)) * 2, turn, dist)


def carrier_ids(spark: SparkSession, sf_dir: str, carrier: str) -> DataFrame:
    """(point_id) of a table's rows: its key, or a long from the MD5 of a key of several columns."""
    columns = CARRIERS[carrier]
    key = F.col(columns[0]).cast("long") if len(columns) == 1 else key_of(*map(F.col, columns))
    return load_table(spark, sf_dir, carrier, columns).select(key.alias("point_id"))


def planted(spark: SparkSession, sf_dir: str, p: Plan, carrier: str = "orders", seed: int = 0, fraction: float = 1.0) -> DataFrame:
    """(point_id, truth, x). A point's cluster is where a uniform falls among the clusters' shares. A
    fraction below 1 leaves points out before they are made (for samples)."""
    ids = carrier_ids(spark, sf_dir, carrier)
    u = lambda *what: uniform(F.lit(seed), F.col("point_id"), *what)
    if fraction < 1:
        ids = ids.where(u(F.lit("n")) < fraction)
    cuts = np.round(np.cumsum(p.share)[:-1], 9)
    pick = u(F.lit("c"))
    truth = F.lit(0)
    for c in cuts:
        truth = truth + F.when(pick >= float(c), 1).otherwise(0)
    df = ids.withColumn("truth", truth.cast("int"))
    table = lambda rows: F.get(F.array(*[F.array(*[F.lit(float(v)) for v in r]) for r in rows]), F.col("truth"))
    is_free = table([[1.0 if a in f else 0.0 for a in range(p.d)] for f in p.free])
    df = df.select("point_id", "truth", is_free.alias("f"), table(p.centre).alias("c"), table(p.width).alias("w"))

    def noise(a):
        if p.dist == "uniform":
            return (u(a, F.lit("v")) - 0.5) * 15.0
        normal = F.sqrt(-2.0 * F.log(1.0 - u(a, F.lit("v")))) * F.cos(2 * np.pi * u(a, F.lit("z")))
        if p.dist == "mog":  # one of four Gaussians along the axis
            normal = normal + 4.0 * (F.floor(u(a, F.lit("m")) * 4.0) - 1.5)
        return normal * F.get("w", a)

    x = F.transform(F.sequence(F.lit(0), F.lit(p.d - 1)), lambda a: F.when(F.get("f", a) == 1.0, u(a, F.lit("u")) * 100.0).otherwise(F.get("c", a) + noise(a)))
    df = df.select("point_id", "truth", x.alias("x"))
    return df if p.rotation is None else rotate(df, p.rotation)


def rotate(points: DataFrame, turn: list[np.ndarray]) -> DataFrame:
    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            truth = b.column(1).to_numpy(zero_copy_only=False)
            x = matrix(b.column(2)).copy()
            for i, m in enumerate(turn):
                x[truth == i] = x[truth == i] @ m.T
            offsets = pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(offsets, pa.array(x.ravel()))], ["point_id", "truth", "x"])

    return points.mapInArrow(run, "point_id long, truth int, x array<double>")


class Draws:
    """Uniforms in [0, 1) of some ids, by axis and purpose: a hash of all of these. They are kept, so that
    several plans of one seed share them; they aren't to be changed. For a single plan (once)
    makers draw what they need by at() and normal_at(), and keep nothing."""

    def __init__(self, ids: np.ndarray, seed: int, once: bool = False):
        self.key = _mix(ids.view(np.uint64) + np.uint64((seed + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
        self.kept: dict[tuple, np.ndarray] = {}
        self.once = once

    def __call__(self, purpose: int, axes: int = 1) -> np.ndarray:
        if (purpose, axes) not in self.kept:
            odd = (np.arange(axes, dtype=np.uint64) * np.uint64(16) + np.uint64(purpose)) * np.uint64(0xD1B54A32D192ED03)
            self.kept[purpose, axes] = (_mix(self.key[:, None] + odd[None, :]) >> np.uint64(11)).astype(float) / float(1 << 53)
        return self.kept[purpose, axes]

    def normal(self, purpose: int, axes: int) -> np.ndarray:
        if ("normal", purpose, axes) not in self.kept:
            self.kept["normal", purpose, axes] = np.sqrt(-2 * np.log(1 - self(purpose, axes))) * np.cos(2 * np.pi * self(purpose + 1, axes))
        return self.kept["normal", purpose, axes]

    def at(self, purpose: int, rows: np.ndarray, axes: np.ndarray) -> np.ndarray:
        """The uniforms of some rows and axes, drawn for these alone; to be changed at will."""
        h = self.key[rows][:, None] + (axes.astype(np.uint64) * np.uint64(16) + np.uint64(purpose)) * np.uint64(0xD1B54A32D192ED03)
        _mix(h, h)
        h >>= np.uint64(11)
        out = h.astype(float)
        out /= float(1 << 53)
        return out

    def normal_at(self, purpose: int, rows: np.ndarray, axes: np.ndarray) -> np.ndarray:
        u, v = self.at(purpose, rows, axes), self.at(purpose + 1, rows, axes)
        np.log(np.subtract(1, u, out=u), out=u)
        np.sqrt(np.multiply(-2, u, out=u), out=u)
        np.cos(np.multiply(2 * np.pi, v, out=v), out=v)
        u *= v
        return u


def _mix(x: np.ndarray, out: np.ndarray | None = None) -> np.ndarray:
    """Spreads the bits of 64-bit numbers (a published finaliser); out: where to, if not to a new array."""
    shifted = x >> np.uint64(30)
    x = np.bitwise_xor(x, shifted, out=out)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= np.right_shift(x, np.uint64(27), out=shifted)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= np.right_shift(x, np.uint64(31), out=shifted)
    return x


@dataclass
class Recipe:
    """How the points of some ids are made: x = make(draws, truth), by clusters of these shares."""

    seed: int
    share: np.ndarray
    make: Callable[[Draws, np.ndarray], np.ndarray]

    def points(self, ids: np.ndarray, draws: Draws | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(truth, x) of ids; draws: theirs, if another recipe of this seed has used them."""
        draws = draws or Draws(ids, self.seed, once=True)
        truth = np.searchsorted(np.cumsum(self.share)[:-1], draws(1)[:, 0], "right")
        return truth, self.make(draws, truth)


def of_ids(ids: DataFrame, recipe: Recipe, fraction: float = 1.0) -> DataFrame:
    """(point_id, truth, x) by a recipe; a fraction below 1 leaves points out before they are made."""

    def run(batches):
        for b in batches:
            point = b.column(0).to_numpy()
            if fraction < 1:
                point = point[Draws(point, recipe.seed)(0)[:, 0] < fraction]
            if not len(point):
                continue
            truth, x = recipe.points(point)
            yield pa.RecordBatch.from_arrays([pa.array(point), pa.array(truth, pa.int32()), lists(x)], ["point_id", "truth", "x"])

    return ids.mapInArrow(run, "point_id long, truth int, x array<double>")


def _of_ids(ids: DataFrame, seed: int, share: np.ndarray, fraction: float, make) -> DataFrame:
    """of_ids() by the parts of a recipe."""
    return of_ids(ids, Recipe(seed, share, make), fraction)


def lists(x: np.ndarray) -> pa.ListArray:
    """The rows of x as an Arrow column."""
    return pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32()), pa.array(x.ravel()))


def flat_recipe(p: Plan, seed: int) -> Recipe:
    """As planted(), from other random numbers."""

    bounded = [np.setdiff1d(np.arange(p.d), f) for f in p.free]

    def needed(draws: Draws, truth: np.ndarray) -> np.ndarray:
        """The same from what each cluster needs: draws of its bounded axes' noise and of its free axes."""
        x = np.empty((len(truth), p.d))
        for i, (free, near) in enumerate(zip(p.free, bounded, strict=True)):
            mine = np.flatnonzero(truth == i)
            noise = (draws.at(2, mine, near) - 0.5) * 15.0 if p.dist == "uniform" else draws.normal_at(2, mine, near)
            if p.dist == "mog":
                noise += 4.0 * (np.floor(draws.at(4, mine, near) * 4.0) - 1.5)
            if p.dist != "uniform":
                noise *= p.width[i][near]
            noise += p.centre[i][near]
            y = np.empty((len(mine), p.d))
            y[:, near] = noise
            y[:, free] = draws.at(5, mine, np.array(free, int)) * 100.0
            x[mine] = y @ p.rotation[i].T if p.rotation is not None else y
        return x

    def make(draws: Draws, truth: np.ndarray) -> np.ndarray:
        if draws.once:
            return needed(draws, truth)
        noise = (draws(2, p.d) - 0.5) * 15.0 if p.dist == "uniform" else draws.normal(2, p.d)
        if p.dist == "mog":  # one of four Gaussians along the axis
            noise = noise + 4.0 * (np.floor(draws(4, p.d) * 4.0) - 1.5)
        spread = draws(5, p.d)
        x = np.empty_like(noise)
        for i, free in enumerate(p.free):
            mine = np.flatnonzero(truth == i)
            y = noise[mine] if p.dist == "uniform" else noise[mine] * p.width[i]
            y += p.centre[i]
            y[:, free] = spread[mine][:, free] * 100.0
            x[mine] = y @ p.rotation[i].T if p.rotation is not None else y
        return x

    return Recipe(seed, p.share, make)


def scattered(spark: SparkSession, sf_dir: str, p: Plan, carrier: str = "orders", seed: int = 0, fraction: float = 1.0) -> DataFrame:
    """(point_id, truth, x) by flat_recipe."""
    return of_ids(carrier_ids(spark, sf_dir, carrier), flat_recipe(p, seed), fraction)


def sphere_recipe(d: int, dims: list[int], seed: int, noise: float = 0.02) -> Recipe:
    """Noisy spheres of dims[i] dimensions, scaled and rotated."""
    k = len(dims)
    p = plan(d, [1] * k, seed, True, True)
    rng = np.random.default_rng(seed + 7)
    radius, centre = rng.uniform(20, 40, k), rng.uniform(0, 100, (k, d))

    def make(draws: Draws, truth: np.ndarray) -> np.ndarray:
        g = draws.normal(2, d)
        x = np.empty_like(g)
        for i, s in enumerate(dims):
            y = g[truth == i]
            ball = np.zeros_like(y)
            ball[:, : s + 1] = y[:, : s + 1] / np.maximum(np.linalg.norm(y[:, : s + 1], axis=1, keepdims=True), 1e-12)
            x[truth == i] = (radius[i] * (ball + noise * np.where(np.arange(d) > s, y, 0))) @ p.rotation[i].T + centre[i]
        return x

    return Recipe(seed, p.share, make)


def spheres(spark: SparkSession, sf_dir: str, d: int, dims: list[int], carrier: str = "orders", seed: int = 0, fraction: float = 1.0, noise: float = 0.02) -> DataFrame:
    """(point_id, truth, x) by sphere_recipe."""
    return of_ids(carrier_ids(spark, sf_dir, carrier), sphere_recipe(d, dims, seed, noise), fraction)

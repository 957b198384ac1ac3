"""Where a method's rounds run: over a Spark table, over points in memory, or over samples of either.

All have the same methods: start and step (a scan each: assign, and sum moments), members (bounded
samples of several clusters from one scan), farthest, pick, judge and project.
"""

from __future__ import annotations

import threading
import time
from collections import Counter
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flatspark.flats import FlatModel, Moments
from flatspark.operators import scan
from flatspark.planted import lists, of_ids


def hash_cluster(point_id, k: int, seed: int):
    """The uniform random start: a hash of the id, so that it needn't be stored."""
    return F.pmod(F.xxhash64(point_id, F.lit(seed)), F.lit(k)).cast("int")


class SparkPoints:
    """Rounds over a DataFrame (point_id, x): a scan each. Each reads the table again, so give it one
    that is stored (or persisted), not one that is costly to compute."""

    def __init__(self, points: DataFrame):
        self._over(points, points, scan.dimension(points))

    def _over(self, points: DataFrame, rows: DataFrame, d: int, make=None) -> None:
        """points, and what the scans for moments read: rows with x, or with ids of which make gives x."""
        self.points, self.rows, self.d, self.make = points, rows, d, make
        self.cost: Counter = Counter()
        self.shift: np.ndarray | None = None

    def _timed(self, f):
        began = time.time()
        out = f()
        self.cost["scans"] += 1
        self.cost["scan_seconds"] += time.time() - began
        return out

    def _run(self, f) -> scan.Scan:
        out = self._timed(f)
        self.cost["sent_bytes"] += out.sent
        if self.shift is None:
            n = sum(m.n for m in out.moments)
            shift = sum(m.mean * m.n for m in out.moments if m.n) / max(n, 1) + np.zeros(self.d)
            self.shift = np.where(np.isfinite(shift), shift, 0.0)  # an axis may hold infinities
        return out

    def start(self, k: int, seed: int, column: str | None = None) -> scan.Scan:
        start = F.col(column) if column else hash_cluster(F.col("point_id"), k, seed)
        self.started = self.rows.withColumn("__start", start.cast("int"))
        return self._run(lambda: scan.by_column(self.started, k, self.d, "__start", make=self.make))

    def step(self, model: FlatModel, before: FlatModel | None) -> scan.Scan:
        if before is None and hasattr(self, "started"):
            return self._run(lambda: scan.by_model(self.started, model, "__start", self.shift, self.make))
        return self._run(lambda: scan.by_model(self.rows, model, before, self.shift, self.make))

    def members(self, model: FlatModel, clusters: list[int], most: int, seed: int) -> dict[int, np.ndarray]:
        """Of each cluster `most` members at most, those with the least hashes: the same in each run. One scan
        for all of them. The model's sizes (of samples, after a split) tell which hashes to look at; a cluster that
        has grown beyond its size still sends no more than `most` points of a task, and `most` to the driver."""
        rate = [min(1.0, (1.2 * most + 50) / max(1, model.sizes[c])) if c in clusters else 0.0 for c in range(model.k)]
        limit = np.array([int(r * (1 << 30)) for r in rate])
        h = F.pmod(F.xxhash64("point_id", F.lit(seed)), F.lit(1 << 30))
        make, d = self.make, self.d

        def trim(parts: list[tuple]) -> tuple:
            h, i, x = (np.concatenate(p) for p in zip(*parts, strict=True))
            order = np.lexsort((i, h))[:most]
            return h[order], i[order], x[order]

        def least(found: Iterator[tuple]) -> Iterator[pa.RecordBatch]:
            """The first `most` of each cluster by (hash, id), from (clusters, hashes, ids, points)."""
            held: dict[int, list[tuple]] = {}
            for c, h, i, x in found:
                for k in np.unique(c):
                    mine = c == k
                    parts = held.setdefault(int(k), [])
                    parts.append((h[mine], i[mine], x[mine]))
                    if sum(len(p[0]) for p in parts) > 2 * most + scan.BLOCK:
                        held[int(k)] = [trim(parts)]
            for k, parts in held.items():
                h, i, x = trim(parts)
                for at in range(0, len(h), scan.BLOCK):
                    part = slice(at, at + scan.BLOCK)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(h[part]), k), pa.int32()), pa.array(h[part]), pa.array(i[part]), lists(x[part])], ["cluster", "h", "point_id", "x"])

        def near(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
            for b in (b.slice(at, scan.BLOCK) for b in batches for at in range(0, b.num_rows, scan.BLOCK)):
                i, h = b.column(0).to_numpy(), b.column(1).to_numpy()
                x = scan.matrix(b.column(2), d) if make is None else make(i)
                c = model.assign(x)[0]
                mine = h < limit[c]
                yield c[mine], h[mine], i[mine], x[mine]

        def read(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
            for b in batches:
                if b.num_rows:
                    yield *(b.column(n).to_numpy() for n in range(3)), scan.matrix(b.column(3), d)

        schema = "cluster int, h long, point_id long, x array<double>"
        # no cluster takes a point of a larger hash than this: such points aren't read into a task's Python
        some = self.rows.select("point_id", h.alias("h"), *([] if make else ["x"])).where(F.col("h") < int(limit.max(initial=0)))
        sent = some.mapInArrow(lambda b: least(near(b)), schema).repartition(max(1, len(clusters)), "cluster")
        rows = self._timed(lambda: sent.mapInArrow(lambda b: least(read(b)), schema).toArrow())
        c, h, i = (rows.column(n).to_numpy() for n in ("cluster", "h", "point_id"))
        x = scan.matrix(rows.column("x").combine_chunks(), self.d)
        order = np.lexsort((i, h, c))
        c, x = c[order], x[order]
        return {k: x[c == k] for k in clusters}

    def farthest(self, model: FlatModel, m: int = 1) -> np.ndarray:
        """The m points that are farthest from their flats."""
        rows = self._timed(lambda: scan.transform(self.points, model).orderBy(F.desc("dist2"), "point_id").limit(m).select("x").collect())
        return np.array([r.x for r in rows], float)

    def pick(self, m: int, seed: int) -> np.ndarray:
        """m random points: those with the least hashes."""
        rows = self._timed(lambda: self.points.select("x", "point_id", F.xxhash64("point_id", F.lit(seed)).alias("h")).orderBy("h", "point_id").limit(m).toArrow())
        return scan.matrix(rows.column("x").combine_chunks(), self.d)

    def judge(self, model: FlatModel, candidates: list[list[FlatModel]]) -> tuple[np.ndarray, list[int], float, int]:
        """(error of each cluster's points under each of its candidates, sizes, the model's error, moved points
        compared with the start): all candidates in one scan, and no moments."""
        flats = [FlatModel(np.array([f.centres[0] for f in row]), [f.bases[0] for f in row], [f.spectra[0] for f in row], [0] * len(row)) for row in candidates]
        width = max(map(len, candidates))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sse, n, whole = np.zeros((model.k, width)), np.zeros(model.k, np.int64), np.zeros(model.k)
            for b in batches:
                if b.num_rows:
                    e, k, w = judged(model, flats, width, scan.matrix(b.column(0)))
                    sse, n, whole = sse + e, n + k, whole + w
            yield pa.RecordBatch.from_arrays([pa.array(range(model.k), pa.int32()), pa.array(list(sse), pa.list_(pa.float64())), pa.array(n, pa.int64()), pa.array(whole, pa.float64())], ["cluster", "sse", "n", "whole"])

        sums = [F.sum(F.get("sse", F.lit(i))).alias(f"s{i}") for i in range(width)]
        parts = self.points.select("x").mapInArrow(run, "cluster int, sse array<double>, n long, whole double")
        rows = self._timed(lambda: parts.groupBy("cluster").agg(*sums, F.sum("n").alias("n"), F.sum("whole").alias("whole")).collect())
        found = {r.cluster: r for r in rows}
        sse = np.array([[found[c][f"s{i}"] for i in range(width)] for c in range(model.k)])
        return sse, [found[c].n for c in range(model.k)], float(sum(r.whole for r in rows)), -1

    def project(self, basis: np.ndarray) -> SparkPoints:
        """The points' coordinates in another basis (rows), computed as they are read."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                y = scan.matrix(b.column(1), basis.shape[1]) @ basis.T
                at = pa.array(np.arange(0, y.size + 1, len(basis)), pa.int32())
                yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(at, pa.array(y.ravel()))], ["point_id", "x"])

        return SparkPoints(self.points.select("point_id", "x").mapInArrow(run, "point_id long, x array<double>"))

    def count_inside(self, taken: list, boxes: list) -> np.ndarray:
        """How many of the points outside all taken boxes each box holds: one scan for all boxes."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            n = np.zeros(len(boxes) + 1, np.int64)
            for b in batches:
                if b.num_rows:
                    n += boxed(scan.matrix(b.column(0)), taken, boxes)
            yield pa.RecordBatch.from_arrays([pa.array(range(len(n)), pa.int32()), pa.array(n, pa.int64())], ["box", "n"])

        rows = self._timed(lambda: self.points.select("x").mapInArrow(run, "box int, n long").groupBy("box").agg(F.sum("n").alias("n")).collect())
        out = np.zeros(len(boxes) + 1, np.int64)
        for r in rows:
            out[r.box] = r.n
        return out


class MadePoints(SparkPoints):
    """Rounds over the points that a recipe (of planted) makes of a table's ids (point_id). Every scan makes
    them anew in the tasks that assign them: nothing of a point's size is stored or sent, whatever the
    number of points."""

    def __init__(self, ids: DataFrame, recipe, d: int):
        self.recipe = recipe
        self._over(of_ids(ids, recipe), ids, d, lambda point: recipe.points(point)[1])


class SharedPoints(MadePoints):
    """MadePoints of one of several fits that run side by side: together() answers what all of them ask by
    one scan, so that each point is made once for all."""

    def __init__(self, ids: DataFrame, recipe, d: int, ask):
        super().__init__(ids, recipe, d)
        self.ask = ask

    def start(self, k: int, seed: int, column: str | None = None) -> scan.Scan:
        if column:
            raise ValueError("a shared scan begins with hash_cluster")
        self.begun = (k, seed)
        return self._run(lambda: self.ask(scan.Sums(k, self.d, np.zeros(self.d), None, self.begun)))

    def step(self, model: FlatModel, before: FlatModel | None) -> scan.Scan:
        return self._run(lambda: self.ask(scan.Sums(model.k, self.d, self.shift, model, before or self.begun)))

    def judge(self, model: FlatModel, candidates: list[list[FlatModel]]) -> tuple[np.ndarray, list[int], float, int]:
        own = [FlatModel(model.centres[i : i + 1], [model.bases[i]], [model.spectra[i]], [0]) for i in range(model.k)]
        flats = [FlatModel(np.array([f.centres[0] for f in row]), [f.bases[0] for f in row], [f.spectra[0] for f in row], [0] * len(row)) for row in ([*c, o] for c, o in zip(candidates, own, strict=True))]
        sse, n = self._timed(lambda: self.ask(scan.Judgement(model, flats)))
        whole = sum(sse[i, len(c)] for i, c in enumerate(candidates))
        out = np.zeros((model.k, max(map(len, candidates))))
        for i, c in enumerate(candidates):
            out[i, : len(c)] = sse[i, : len(c)]
        return out, n.astype(int).tolist(), float(whole), -1


def together(ids: DataFrame, recipe, d: int, fits: list) -> list:
    """What each of fits returns of the points that a recipe makes of ids. They run in threads of the driver;
    when all that still run wait for a scan, one scan answers them."""
    change = threading.Condition()
    waiting: list[list] = []  # [what is asked, its answer or error once there is one]
    running = len(fits)

    def scan_if_all_wait() -> None:
        if not waiting or len(waiting) < running:
            return
        try:
            answers = scan.shared_scan(ids, lambda point: recipe.points(point)[1], lambda k, seed: hash_cluster(F.col("point_id"), k, seed), [w[0] for w in waiting])
        except Exception as e:
            answers = [e] * len(waiting)
        for w, a in zip(waiting, answers, strict=True):
            w.append(a)
        waiting.clear()
        change.notify_all()

    def ask(what):
        mine = [what]
        with change:
            waiting.append(mine)
            scan_if_all_wait()
            change.wait_for(lambda: len(mine) > 1)
        if isinstance(mine[1], Exception):
            raise mine[1]
        return mine[1]

    def run(fit):
        nonlocal running
        try:
            return fit(SharedPoints(ids, recipe, d, ask))
        finally:
            with change:
                running -= 1
                scan_if_all_wait()

    with ThreadPoolExecutor(len(fits)) as pool:
        return [f.result() for f in [pool.submit(run, fit) for fit in fits]]


class LocalPoints:
    """The same rounds over points in memory."""

    def __init__(self, x: np.ndarray, ids: np.ndarray | None = None):
        self.x = np.asarray(x, float)
        self.d = self.x.shape[1]
        self.ids = np.arange(len(self.x)) if ids is None else ids
        self.cost: Counter = Counter()

    def _moments(self, c: np.ndarray, k: int) -> list[Moments]:
        return [Moments.of(self.x[c == i]) for i in range(k)]

    def start(self, k: int, seed: int, column: np.ndarray | None = None) -> scan.Scan:
        self.cost["scans"] += 1
        self.labels = np.random.default_rng(seed).integers(0, k, len(self.x)) if column is None else np.asarray(column)
        return scan.Scan(self._moments(self.labels, k), len(self.x), 0.0)

    def step(self, model: FlatModel, before: FlatModel | None) -> scan.Scan:
        self.cost["scans"] += 1
        c, d2 = model.assign(self.x)
        labels = getattr(self, "labels", None)
        changed = int((c != labels).sum()) if labels is not None else len(c)
        self.labels = c
        return scan.Scan(self._moments(c, model.k), changed, float(d2.sum()))

    def members(self, model: FlatModel, clusters: list[int], most: int, seed: int) -> dict[int, np.ndarray]:
        self.cost["scans"] += 1
        labels = model.assign(self.x)[0]
        out = {}
        for i in clusters:
            mine = self.x[labels == i]
            keep = np.random.default_rng(seed).permutation(len(mine))[:most]
            out[i] = mine[np.sort(keep)] if len(mine) <= most else mine[keep]
        return out

    def farthest(self, model: FlatModel, m: int = 1) -> np.ndarray:
        return self.x[np.argsort(-model.assign(self.x)[1], kind="stable")[:m]]

    def pick(self, m: int, seed: int) -> np.ndarray:
        return self.x[np.random.default_rng(seed).choice(len(self.x), min(m, len(self.x)), replace=False)]

    def judge(self, model: FlatModel, candidates: list[list[FlatModel]]) -> tuple[np.ndarray, list[int], float, int]:
        self.cost["scans"] += 1
        flats = [FlatModel(np.array([f.centres[0] for f in row]), [f.bases[0] for f in row], [f.spectra[0] for f in row], [0] * len(row)) for row in candidates]
        sse, n, whole = judged(model, flats, max(map(len, candidates)), self.x)
        return sse, n.tolist(), float(whole.sum()), -1

    def project(self, basis: np.ndarray) -> LocalPoints:
        return LocalPoints(self.x @ basis.T, self.ids)

    def count_inside(self, taken: list, boxes: list) -> np.ndarray:
        self.cost["scans"] += 1
        return boxed(self.x, taken, boxes)


def judged(model: FlatModel, flats: list[FlatModel], width: int, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the points x by cluster: their error under each candidate flat, how many, their error as it is."""
    c, d2 = model.assign(x)
    sse = np.zeros((model.k, width))
    for i, f in enumerate(flats):
        mine = x[c == i]
        if len(mine):
            sse[i, : f.k] = f.dist2(mine).sum(0)
    return sse, np.bincount(c, minlength=model.k), np.bincount(c, d2, model.k)


def boxed(x: np.ndarray, taken: list, boxes: list) -> np.ndarray:
    """How many of the points outside all taken boxes (pivot, axes, half width) each box holds; and all."""
    left = np.ones(len(x), bool)
    inside = lambda y, box: (np.abs(y[:, box[1]] - box[0][box[1]]) <= box[2]).all(1)
    for b in taken:
        left &= ~inside(x, b)
    y = x[left]
    return np.array([*[int(inside(y, b).sum()) for b in boxes], len(y)], np.int64)


class SampledPoints:
    """Rounds whose flats come from random samples of the clusters: of `repeats` samples of `size` points
    (3 d by default) the one whose flat has the least error over the whole cluster. A round is two scans,
    one that samples all clusters and one that judges all candidates, and sums no moments. The moments
    that it gives are the best sample's, scaled to the cluster; all methods run over it as over data."""

    def __init__(self, data, size: int | None = None, repeats: int = 5, seed: int = 0):
        self.data, self.d, self.cost = data, data.d, data.cost
        self.size, self.repeats, self.seed, self.round = size or 3 * data.d, repeats, seed, 0

    def start(self, k: int, seed: int, column=None) -> scan.Scan:
        return self.data.start(k, seed, column)

    def step(self, model: FlatModel, before: FlatModel | None) -> scan.Scan:
        self.round += 1
        x = self.data.members(model, list(range(model.k)), self.size * self.repeats, self.seed + self.round)
        drawn, candidates = [], []
        for i in range(model.k):
            parts = [p for p in np.array_split(x[i], max(1, min(self.repeats, len(x[i]) // self.size)))]
            drawn.append([Moments.of(p) for p in parts])
            candidates.append([FlatModel.fit([m], [model.dims[i]]) for m in drawn[-1]])
            self.cost["svds"] += len(parts)
        sse, sizes, whole, changed = self.data.judge(model, candidates)
        best = [drawn[i][int(np.argmin(sse[i, : len(drawn[i])]))] for i in range(model.k)]
        moments = [Moments(n, m.mean, m.scatter * (n / m.n)) if m.n else m for n, m in zip(sizes, best, strict=True)]
        return scan.Scan(moments, changed, whole)

    def __getattr__(self, name: str):
        return getattr(self.data, name)


def bounded_sample(points: DataFrame, most: int, seed: int = 0) -> LocalPoints:
    """The `most` points with the least hashes of their ids, on the driver."""
    h = F.xxhash64("point_id", F.lit(seed))
    rows = points.select("point_id", "x", h.alias("h")).orderBy("h", "point_id").limit(most).toArrow()
    x = rows.column("x").combine_chunks()
    return LocalPoints(scan.matrix(x), rows.column("point_id").to_numpy())

"""One pass over the points: assignment by a model, and the moments of the clusters it makes.

Points are never shuffled. Each task sums the moments of its own points and sends one row per
cluster and block of rows of the moment matrix; these are summed by (cluster, block) and collected:
k matrices of d x d, whatever the number of points.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flatspark.flats import FlatModel, Labels, Moments

#: Rows of the moment matrix that travel together.
ROWS = 32
#: Points that are made at once.
BLOCK = 2048


def matrix(column: pa.Array, d: int | None = None) -> np.ndarray:
    """An Arrow column of lists of equal length as (n, d)."""
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(float, copy=False)
    return flat.reshape(len(column), -1) if len(column) else np.empty((0, d or 0))


def dimension(points: DataFrame) -> int:
    row = points.select(F.size("x").alias("d")).head()
    if row is None:
        raise ValueError("there are no points")
    return row.d


@dataclass
class Scan:
    """moments by cluster, points that moved, sum of squares, bytes that the tasks sent, and their CPU seconds
    to assign and sum (not to read or make) the points."""

    moments: list[Moments]
    changed: int
    sse: float
    sent: int = 0
    work: float = 0.0


def moment_scan(points: DataFrame, k: int, d: int, assign: Callable[[np.ndarray, pa.RecordBatch], tuple[np.ndarray, np.ndarray, np.ndarray]], columns: list[str], shift: np.ndarray | None = None, make: Callable[[np.ndarray], np.ndarray] | None = None) -> Scan:
    """assign(x, batch) -> (cluster before, cluster, squared distance) is run on each batch; clusters
    below 0 leave a point out. With make, points holds ids (point_id) and make(ids) gives their x, a block
    at a time, so that no point leaves the task or is stored."""
    shift = np.zeros(d) if shift is None else shift
    width = 1 + d

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((k, 1 + d, 1 + d))  # of (1, x - shift): n, sums and outer products at once
        changed, sse, work, any_rows = 0, 0.0, 0.0, False
        for batch in batches if make is None else (b.slice(at, BLOCK) for b in batches for at in range(0, b.num_rows, BLOCK)):
            if not batch.num_rows:
                continue
            any_rows = True
            first = batch.column(0)
            x = matrix(first, d) if make is None else make(first.to_numpy())
            began = time.process_time()
            before, c, d2 = assign(x, batch)
            y = np.concatenate([np.ones((len(x), 1)), x - shift], 1)
            for i in range(k):
                part = y[c == i]
                if len(part):
                    total[i] += part.T @ part
            changed += int((before != c).sum())
            sse += float(d2[c >= 0].sum())
            work += time.process_time() - began
        if any_rows:
            keys = [(i, r) for i in range(k) if total[i, 0, 0] for r in range(0, width, ROWS)]
            keys = keys or [(0, 0)]
            data = [total[i, r : r + ROWS].tobytes() for i, r in keys]
            extra = [(changed, sse, work) if j == 0 else (0, 0.0, 0.0) for j in range(len(keys))]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in keys], pa.int32()), pa.array([x[1] for x in keys], pa.int32()), pa.array(data, pa.binary()), pa.array([x[0] for x in extra], pa.int64()), pa.array([x[1] for x in extra], pa.float64()), pa.array([x[2] for x in extra], pa.float64())], ["cluster", "at", "part", "changed", "sse", "work"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple[int, int], np.ndarray] = {}
        changed, sse, work, sent = 0, 0.0, 0.0, 0
        for b in batches:
            for i, r, part, ch, s, cpu in zip(*[c.to_pylist() for c in b.columns], strict=True):
                v = np.frombuffer(part)
                found[i, r] = found[i, r] + v if (i, r) in found else v
                changed, sse, work, sent = changed + ch, sse + s, work + cpu, sent + len(part)
        if found:
            keys = sorted(found)
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in keys], pa.int32()), pa.array([x[1] for x in keys], pa.int32()), pa.array([found[x].tobytes() for x in keys], pa.binary()), pa.array([changed] + [0] * (len(keys) - 1), pa.int64()), pa.array([sse] + [0.0] * (len(keys) - 1), pa.float64()), pa.array([work] + [0.0] * (len(keys) - 1), pa.float64()), pa.array([sent] + [0] * (len(keys) - 1), pa.int64())], ["cluster", "at", "part", "changed", "sse", "work", "sent"])

    schema = "cluster int, at int, part binary, changed long, sse double, work double"
    parts = points.select("x" if make is None else "point_id", *columns).mapInArrow(run, schema)
    rows = parts.repartition(min(k * -(-width // ROWS), 64), "cluster", "at").mapInArrow(add, schema + ", sent long").collect()
    total = np.zeros((k, width, width))
    for r in rows:
        total[r.cluster, r.at : r.at + ROWS] += np.frombuffer(r.part).reshape(-1, width)
    moments = [Moments.from_sums(int(round(t[0, 0])), t[0, 1:], t[1:, 1:], shift) for t in total]
    return Scan(moments, sum(r.changed for r in rows), float(sum(r.sse for r in rows)), sum(r.sent for r in rows), float(sum(r.work for r in rows)))


def by_column(points: DataFrame, k: int, d: int, column: str = "cluster", shift: np.ndarray | None = None, make=None) -> Scan:
    """Moments of the clusters named by an int column."""

    def assign(x, batch):
        c = batch.column(batch.schema.names.index(column)).to_numpy(zero_copy_only=False)
        return c, c, np.zeros(len(c))

    return moment_scan(points, k, d, assign, [column], shift, make)


def by_model(points: DataFrame, model: FlatModel, before: FlatModel | str | None, shift: np.ndarray | None = None, make=None) -> Scan:
    """Moments of the clusters that a model makes, and how many points it has moved from those of
    another model, or of an int column."""

    def assign(x, batch):
        c, d2 = model.assign(x)
        if isinstance(before, str):
            old = batch.column(batch.schema.names.index(before)).to_numpy(zero_copy_only=False)
        else:
            old = before.assign(x)[0] if before is not None else np.full(len(c), -1)
        return old, c, d2

    return moment_scan(points, model.k, len(model.centres[0]), assign, [before] if isinstance(before, str) else [], shift, make)


@dataclass
class Sums:
    """What one fit asks of a shared scan: moments of the clusters of a model, or of a start (k, seed), and how many
    points have moved from those of another model or of the start."""

    k: int
    d: int
    shift: np.ndarray
    model: FlatModel | None
    before: FlatModel | tuple[int, int]

    @property
    def models(self) -> list[FlatModel]:
        return [m for m in (self.model, self.before) if isinstance(m, FlatModel)]

    @property
    def start(self) -> tuple[int, int] | None:
        return None if isinstance(self.before, FlatModel) else self.before

    def empty(self) -> list[np.ndarray]:
        return [np.zeros((self.k, 1 + self.d, 1 + self.d)), np.zeros(1)]

    def add(self, total: list[np.ndarray], x: np.ndarray, labels: list[np.ndarray], start: np.ndarray | None) -> None:
        before = start if start is not None else labels[1]
        c = before if self.model is None else labels[0]
        y = np.concatenate([np.ones((len(x), 1)), x - self.shift], 1)
        for i in range(self.k):
            part = y[c == i]
            if len(part):
                total[0][i] += part.T @ part
        total[1] += np.count_nonzero(before != c)

    def done(self, total: list[np.ndarray], sent: int) -> Scan:
        moments = [Moments.from_sums(int(round(t[0, 0])), t[0, 1:], t[1:, 1:], self.shift) for t in total[0]]
        return Scan(moments, int(total[1][0]), self.model.error(moments) if self.model else 0.0, sent)


@dataclass
class Judgement:
    """As Sums, but the errors of each cluster's points under some candidate flats: see SparkPoints.judge."""

    model: FlatModel
    flats: list[FlatModel]
    start: None = None

    @property
    def models(self) -> list[FlatModel]:
        return [self.model]

    def empty(self) -> list[np.ndarray]:
        return [np.zeros((self.model.k, max(f.k for f in self.flats))), np.zeros(self.model.k)]

    def add(self, total: list[np.ndarray], x: np.ndarray, labels: list[np.ndarray], start: None) -> None:
        for i, f in enumerate(self.flats):
            mine = x[labels[0] == i]
            if len(mine):
                total[0][i, : f.k] += f.dist2(mine).sum(0)
        total[1] += np.bincount(labels[0], minlength=self.model.k)

    def done(self, total: list[np.ndarray], sent: int) -> list[np.ndarray]:
        return total


def shared_scan(ids: DataFrame, make: Callable[[np.ndarray], np.ndarray], start: Callable, asks: list) -> list:
    """Answers several asks (Sums, Judgement) by one scan of the ids, which makes each point once, a block at a
    time, and finds its clusters under all models at once. start(k, seed) is a column of ids."""
    starts = sorted({a.start for a in asks if a.start})
    cuts = np.cumsum([0, *[len(a.models) for a in asks]])
    labels = Labels([m for a in asks for m in a.models])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals = [a.empty() for a in asks]
        rows = 0
        for b in (b.slice(at, BLOCK) for b in batches for at in range(0, b.num_rows, BLOCK)):
            rows += b.num_rows
            x = make(b.column(0).to_numpy())
            found = labels(x)
            for i, a in enumerate(asks):
                a.add(totals[i], x, found[cuts[i] : cuts[i + 1]], b.column(1 + starts.index(a.start)).to_numpy() if a.start else None)
        if rows:
            keys, data = [], []
            for i, total in enumerate(totals):
                for j, t in enumerate(total):
                    flat = t.ravel()
                    for r in range(0, len(flat), ROWS * 101):
                        keys.append((i, j, r))
                        data.append(flat[r : r + ROWS * 101].tobytes())
            yield pa.RecordBatch.from_arrays([*(pa.array([k[c] for k in keys], pa.int32()) for c in range(3)), pa.array(data, pa.binary()), pa.array(list(map(len, data)), pa.int64())], ["ask", "what", "at", "part", "sent"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple[int, int, int], list] = {}
        for b in batches:
            for i, j, r, part, sent in zip(*[c.to_pylist() for c in b.columns], strict=True):
                mine = found.setdefault((i, j, r), [0.0, 0])
                mine[0] = mine[0] + np.frombuffer(part)
                mine[1] += sent
        for (i, j, r), (v, sent) in found.items():
            yield pa.RecordBatch.from_arrays([*(pa.array([k], pa.int32()) for k in (i, j, r)), pa.array([v.tobytes()], pa.binary()), pa.array([sent], pa.int64())], ["ask", "what", "at", "part", "sent"])

    schema = "ask int, what int, at int, part binary, sent long"
    parts = ids.select("point_id", *[start(*s).alias(f"start{i}") for i, s in enumerate(starts)]).mapInArrow(run, schema)
    totals, sent = [a.empty() for a in asks], [0] * len(asks)
    for r in parts.repartition(16, "ask", "what", "at").mapInArrow(add, schema).collect():
        flat, part = totals[r.ask][r.what].reshape(-1), np.frombuffer(r.part)
        flat[r.at : r.at + len(part)] += part
        sent[r.ask] += r.sent
    return [a.done(t, n) for a, t, n in zip(asks, totals, sent, strict=True)]


def transform(points: DataFrame, model) -> DataFrame:
    """points with cluster and dist2: lazy, one narrow pass; other columns stay. The model is one of flats,
    or any other with assign(x) -> (clusters, squared distances)."""
    names = points.columns
    at = names.index("x")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            c, d2 = model.assign(matrix(b.column(at))) if b.num_rows else (np.empty(0, int), np.empty(0))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(c, pa.int32()), pa.array(d2, pa.float64())], [*names, "cluster", "dist2"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in points.schema.fields)
    return points.mapInArrow(run, f"{fields}, cluster int, dist2 double")


def wide_moments(points: DataFrame, d: int, cluster: str | None = None) -> DataFrame:
    """(cluster, n, s, ss): counts, sums and packed upper triangles of outer products as plain
    aggregates, for d up to about 12; all in generated code, with map-side partial sums."""
    xs = [F.get("x", F.lit(i)).alias(f"x{i}") for i in range(d)]
    wide = points.select(*([F.col(cluster).alias("cluster")] if cluster else [F.lit(0).alias("cluster")]), *xs)
    sums = [F.sum(f"x{i}").alias(f"s{i}") for i in range(d)]
    outer = [F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"s{i}_{j}") for i in range(d) for j in range(i, d)]
    out = wide.groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), *sums, *outer)
    return out.select("cluster", "n", F.array(*[f"s{i}" for i in range(d)]).alias("s"), F.array(*[f"s{i}_{j}" for i in range(d) for j in range(i, d)]).alias("ss"))


def unpack(row, d: int) -> Moments:
    """A row of wide_moments as Moments."""
    ss = np.zeros((d, d))
    ss[np.triu_indices(d)] = row.ss
    ss = ss + np.triu(ss, 1).T
    return Moments.from_sums(row.n, np.array(row.s), ss, np.zeros(d))

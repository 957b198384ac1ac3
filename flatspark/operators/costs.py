"""Costs of a partition, distances between clusters, samples and order statistics."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flatspark.flats import FlatModel
from flatspark.functions import dist2_point, nearest


def _total(points: DataFrame, d2: Column) -> DataFrame:
    out = points.agg(F.sum(d2).alias("sse"), F.count(F.lit(1)).alias("n"))
    return out.select("sse", "n", F.sqrt(F.col("sse") / F.col("n")).alias("rms"))


def sse_to_point(points: DataFrame, centre) -> DataFrame:
    return _total(points, dist2_point(F.col("x"), centre))


def sse_to_centres(points: DataFrame, centres) -> DataFrame:
    """Squared distances to the nearest of a few centres, which are literals of the plan."""
    return _total(points, F.array_min(F.array(*[dist2_point(F.col("x"), c) for c in centres])))


def voronoi(points: DataFrame, centres) -> DataFrame:
    """(point_id, cluster, dist2): the nearest centre, ties to the smallest id."""
    each = [F.struct(F.round(dist2_point(F.col("x"), c), 9).alias("r"), F.lit(i).alias("cluster"), dist2_point(F.col("x"), c).alias("dist2")) for i, c in enumerate(centres)]
    return points.select("point_id", F.array_min(F.array(*each)).alias("m")).select("point_id", "m.cluster", "m.dist2")


def sse_to_flats(points: DataFrame, model: FlatModel) -> DataFrame:
    return _total(points.select(nearest(F.col("x"), model).alias("m")), F.col("m.dist2"))


def kmedian_cost(points: DataFrame, centres) -> DataFrame:
    """Sum of distances, not squared, to the nearest centre."""
    return points.agg(F.sum(F.sqrt(F.array_min(F.array(*[dist2_point(F.col("x"), c) for c in centres])))).alias("cost"))


def minsum_cost(points: DataFrame, cluster: str) -> DataFrame:
    """(cluster, cost): sum of squared distances over the pairs inside each cluster. From sums alone,
    n * sum |x|^2 - |sum x|^2, so that no pair is formed."""
    long = points.select(F.col(cluster).alias("cluster"), "point_id", F.posexplode("x").alias("axis", "v"))
    per = long.groupBy("cluster", "axis").agg(F.count("v").alias("n"), F.sum("v").alias("s"), F.sum(F.col("v") * F.col("v")).alias("ss"))
    return per.groupBy("cluster").agg(F.sum(F.col("n") * F.col("ss") - F.col("s") * F.col("s")).alias("cost"))


def in_blocks(df: DataFrame, most: int) -> list[DataFrame]:
    """df in parts of about `most` rows at most, by a hash of the row, so that each may be broadcast."""
    n = -(-df.count() // most)
    if n <= 1:
        return [df]
    h = F.pmod(F.xxhash64(*df.columns), F.lit(n))
    return [df.where(h == i) for i in range(n)]


def linkage(a: DataFrame, b: DataFrame, kind: str = "single", most: int = 50_000) -> DataFrame:
    """The least (single) or largest (complete) distance between two clusters. Every pair counts by
    definition; a is scanned once for each block of `most` points of b, which is broadcast."""
    d2 = F.aggregate(F.zip_with("x", "y", lambda u, v: (u - v) * (u - v)), F.lit(0.0), lambda s, v: s + v)
    best = F.min if kind == "single" else F.max
    parts = None
    for block in in_blocks(b.select(F.col("x").alias("y")), most):
        part = a.select("x").crossJoin(F.broadcast(block)).agg(best(d2).alias("d2"))
        parts = part if parts is None else parts.unionAll(part)
    return parts.agg(F.sqrt(best("d2")).alias("distance"))


def contrast(points: DataFrame, refs: DataFrame, most: int = 50_000) -> DataFrame:
    """(ref, ratio): farthest over nearest distance from each reference point to all others; near 1 in
    high dimensions. The points are scanned once for each block of `most` references."""
    r = refs.select(F.col("point_id").alias("ref"), F.col("x").alias("y"))
    d2 = F.aggregate(F.zip_with("x", "y", lambda u, v: (u - v) * (u - v)), F.lit(0.0), lambda s, v: s + v)
    parts = None
    for block in in_blocks(r, most):
        pairs = points.crossJoin(F.broadcast(block)).where("point_id <> ref").select("ref", d2.alias("d2"))
        part = pairs.groupBy("ref").agg(F.sqrt(F.max("d2") / F.min("d2")).alias("ratio"))
        parts = part if parts is None else parts.unionAll(part)
    return parts


def dense_units(points: DataFrame, low: list[float], high: list[float], bins: int, tau: int, max_dim: int = 2) -> DataFrame:
    """(axes, cells, n): units of a grid with at least tau points, level by level: a unit of more
    axes is counted only if all its units of one axis fewer are dense."""
    cells = F.array(*[F.least(F.lit(bins - 1), F.greatest(F.lit(0), F.floor((F.get("x", F.lit(i)) - lo) / (hi - lo) * bins))).cast("int") for i, (lo, hi) in enumerate(zip(low, high, strict=True))])
    grid = points.select("point_id", cells.alias("cells"))
    units = grid.select("point_id", F.posexplode("cells").alias("axis", "cell")).select("point_id", F.array("axis").alias("axes"), F.array("cell").alias("at"))
    first, out = units, None
    for level in range(1, max_dim + 1):
        dense = units.groupBy("axes", "at").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= tau)
        out = dense if out is None else out.unionAll(dense)
        if level == max_dim:
            break
        kept = units.join(dense.select("axes", "at"), ["axes", "at"], "left_semi")
        single = first.join(out.where(F.size("axes") == 1).select("axes", "at"), ["axes", "at"], "left_semi")
        s = single.select("point_id", F.col("axes")[0].alias("axis"), F.col("at")[0].alias("cell"))
        units = kept.join(s, "point_id").where(F.col("axis") > F.element_at("axes", -1)).select("point_id", F.array_append("axes", F.col("axis")).alias("axes"), F.array_append("at", F.col("cell")).alias("at"))
    return out.select(F.array_join("axes", ",").alias("axes"), F.array_join("at", ",").alias("cells"), "n")


def sample_members(points: DataFrame, cluster: str, m: int, seed: int = 0) -> DataFrame:
    """(cluster, point_id): the m members of each cluster with the least MD5 of (seed, id). Rows that
    can't be among them are dropped before the window: beside its clusters' sizes it sees a few m rows
    of each cluster."""
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.col("point_id").cast("string")))
    df = points.select(F.col(cluster).alias("cluster"), "point_id", h.alias("h"))
    sizes = df.groupBy("cluster").agg(F.count(F.lit(1)).alias("size"))
    u = F.conv(F.substring("h", 1, 8), 16, 10).cast("double") / 4294967296.0
    near = df.join(F.broadcast(sizes), "cluster").where(u <= (3.0 * m + 30.0) / F.col("size"))  # a row per cluster
    rank = F.row_number().over(W.partitionBy("cluster").orderBy("h", "point_id"))
    return near.withColumn("r", rank).where(F.col("r") <= m).select("cluster", "point_id")


def kth_largest(values: DataFrame, column: str, k: int, buckets: int = 4096, few: int = 10_000) -> float:
    """The exact k-th largest value, without a sort: a histogram of 4096 buckets names the bucket of
    the rank, again until few enough values are left to be looked at. NaN is above infinity."""
    v = F.col(column).cast("double")
    df = values.select(v.alias("v")).where("v IS NOT NULL")
    special = [float("nan"), float("inf"), float("-inf")]
    finite = ~F.isnan("v") & (F.abs("v") < float("inf"))
    *n_special, n, lo, hi = df.agg(*[F.count(F.when(F.col("v") == s, 1)) for s in special], F.count(F.when(finite, 1)), F.min(F.when(finite, F.col("v"))), F.max(F.when(finite, F.col("v")))).first()
    for value, found in ((special[0], n_special[0]), (special[1], n_special[1]), (None, n), (special[2], n_special[2])):
        if k <= found:
            break
        k -= found
    if value is not None:
        return value
    df = df.where(finite)
    while True:
        if lo == hi:
            return lo
        width = (hi - lo) / buckets
        at = F.least(F.lit(buckets - 1), F.floor((F.col("v") - lo) / width)).cast("int")
        inside = df.where((F.col("v") >= lo) & (F.col("v") <= hi))
        rows = sorted(inside.groupBy(at.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi")).collect(), key=lambda r: -r.b)
        for r in rows:
            if k <= r.n:
                lo, hi, n = r.lo, r.hi, r.n
                break
            k -= r.n
        if n <= few:
            rest = sorted((x.v for x in df.where((F.col("v") >= lo) & (F.col("v") <= hi)).collect()), reverse=True)
            return rest[k - 1]


def peel_round(points: DataFrame, model: FlatModel, gamma: float = 0.95) -> tuple[DataFrame, float]:
    """One exact peeling round over all points: those that stay, and the largest squared distance
    among them. Two scans, no shuffle of points."""
    from flatspark.operators.scan import transform

    placed = transform(points, model)
    n = placed.count()
    limit = kth_largest(placed, "dist2", min(n, max(1, int((1 - gamma) * n)) + 1))
    return placed.where(F.col("dist2") <= limit).drop("cluster", "dist2"), limit


def kth_largest_by(values: DataFrame, ranks: dict[int, int], buckets: int = 4096, few: int = 2000) -> dict[int, float]:
    """The exact value of a rank in each cluster, from (cluster, dist2), without a sort: histograms of all
    clusters together name the buckets of the ranks, again until few values are left in each."""
    width = max(ranks) + 1
    lo, hi, left, size = [0.0] * width, [0.0] * width, [0] * width, [0] * width
    first = values.groupBy("cluster").agg(F.min("dist2").alias("lo"), F.max("dist2").alias("hi"), F.count(F.lit(1)).alias("n")).collect()
    for r in first:
        if r.cluster in ranks:
            lo[r.cluster], hi[r.cluster], left[r.cluster], size[r.cluster] = r.lo, r.hi, ranks[r.cluster], r.n
    of = lambda v: F.get(F.array(*[F.lit(float(x)) for x in v]), F.col("cluster"))
    while True:
        open_ = [c for c in ranks if lo[c] < hi[c] and size[c] > few]
        inside = values.where(F.col("cluster").isin(open_ or list(ranks)) & (F.col("dist2") >= of(lo)) & (F.col("dist2") <= of(hi)))
        if not open_:
            break
        at = F.least(F.lit(buckets - 1), F.floor((F.col("dist2") - of(lo)) / of([max(h - x, 1e-300) / buckets for x, h in zip(lo, hi, strict=True)]))).cast("int")
        rows = inside.groupBy("cluster", at.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("dist2").alias("lo"), F.max("dist2").alias("hi")).collect()
        for c in open_:
            for r in sorted((r for r in rows if r.cluster == c), key=lambda r: -r.b):
                if left[c] <= r.n:
                    lo[c], hi[c], size[c] = r.lo, r.hi, r.n
                    break
                left[c] -= r.n
    rest: dict[int, list[float]] = {}
    for r in inside.where(of(lo) < of(hi)).collect():
        rest.setdefault(r.cluster, []).append(r.dist2)
    return {c: lo[c] if lo[c] == hi[c] else sorted(rest[c], reverse=True)[left[c] - 1] for c in ranks}


def peel_scans(points: DataFrame, k: int, d: int, dims: list[int], gamma: float = 0.95, rounds: int | None = None, rule=None) -> tuple[DataFrame, list[int]]:
    """The cores of all clusters (int column cluster, 0 to k - 1) by exact peeling over all points: (the
    points that stay, rounds of each cluster). A round fits each cluster's flat to what is left of it and
    drops its farthest 1 - gamma share; no cluster goes below half. A few scans a round for all clusters
    together, and no shuffle of points: what is left is told by the rounds' flats and limits. A cluster with a
    point at infinity has no flat, and no point that is farther than another: its rounds drop none."""
    from math import floor, log

    from flatspark.operators import scan

    rounds = floor(log(0.5) / log(gamma)) if rounds is None else rounds
    names = points.columns
    at_c, at_x = names.index("cluster"), names.index("x")
    chain: list[tuple[FlatModel, np.ndarray]] = []

    def own(model: FlatModel, x: np.ndarray, c: np.ndarray) -> np.ndarray:
        return model.dist2(x)[np.arange(len(c)), c] if len(c) else np.empty(0)

    def left(now: list) -> DataFrame:
        def run(batches):
            for b in batches:
                c, x = b.column(at_c).to_numpy(zero_copy_only=False), scan.matrix(b.column(at_x), d)
                keep = np.ones(len(c), bool)
                for model, limit in now:
                    keep &= ~(own(model, x, c) > limit[c])  # NaN, of a cluster without a flat, stays
                yield b.filter(pa.array(keep))

        return points.mapInArrow(run, points.schema) if now else points

    def distances(df: DataFrame, model: FlatModel) -> DataFrame:
        def run(batches):
            for b in batches:
                c = b.column(at_c).to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int32()), pa.array(own(model, scan.matrix(b.column(at_x), d), c), pa.float64())], ["cluster", "dist2"])

        return df.mapInArrow(run, "cluster int, dist2 double")

    whole, done, frozen = None, [0] * k, set()
    for _ in range(rounds + 1):
        moments = scan.by_column(left(chain), k, d).moments
        whole = whole or [m.n for m in moments]
        for c in range(k):
            if chain and c not in frozen and (2 * moments[c].n < whole[c] or moments[c].n == before[c]):
                chain[-1][1][c] = np.inf  # that round went too far, or dropped none
                done[c] -= 1
                frozen.add(c)
        before = [m.n for m in moments]
        for c in range(k):
            if c not in frozen and not np.isfinite(moments[c].scatter).all():
                done[c] = rounds
        frozen |= {c for c in range(k) if done[c] == rounds or before[c] < 3}
        if len(frozen) == k:
            break
        model = FlatModel.fit(moments, rule or dims)
        ranks = {c: min(max(1, floor((1 - gamma) * before[c])), before[c] - 1) + 1 for c in range(k) if c not in frozen}
        found = kth_largest_by(distances(left(chain), model), ranks)
        chain.append((model, np.array([found.get(c, np.inf) for c in range(k)])))
        done = [n + (c in ranks) for c, n in enumerate(done)]
    return left(chain), done

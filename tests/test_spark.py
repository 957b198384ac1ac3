"""Scans on Spark: equal to numpy, whatever the partitioning; models on disk; bad vectors; plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from flatspark import sources as src
from flatspark.flats import FlatModel, Moments
from flatspark.operators import costs, scan
from flatspark.plans.data import LocalPoints, SparkPoints, bounded_sample
from flatspark.plans.fit import SplitMerge, fit_auto, fit_fixed

rng = np.random.default_rng(1)
X = rng.normal(size=(300, 5)) @ rng.normal(size=(5, 5)) + 3


@pytest.fixture(scope="module")
def points(spark):
    rows = [(i, [float(v) for v in x], int(i % 3)) for i, x in enumerate(X)]
    return spark.createDataFrame(rows, "point_id long, x array<double>, start int")


def test_scan_equals_numpy(points):
    for n in (1, 7):
        found = scan.by_column(points.repartition(n), 3, 5, "start")
        for i in range(3):
            m = Moments.of(X[np.arange(300) % 3 == i])
            assert found.moments[i].n == m.n
            assert np.allclose(found.moments[i].scatter, m.scatter) and np.allclose(found.moments[i].mean, m.mean)


def test_fit_is_the_same_on_spark_and_on_the_driver(points):
    start = np.arange(300) % 3
    a = fit_fixed(SparkPoints(points), 3, [1, 2, 2], start="start")
    b = fit_fixed(LocalPoints(X), 3, [1, 2, 2], start=start)
    assert np.isclose(a.sse(), b.sse()) and a.sizes == b.sizes
    c = scan.transform(points, a).orderBy("point_id").toPandas()
    assert (c.cluster.to_numpy() == b.assign(X)[0]).all()
    assert a.cost["scans"] >= len({r["iter"] for r in a.trace})


def test_other_methods_run_over_scans(points):
    assert fit_auto(SparkPoints(points), 2).k == 2
    assert SplitMerge(3, [1] * 3, outer_iter=1).fit(SparkPoints(points)).k == 3


def test_model_on_disk(spark, points, tmp_path):
    model = fit_fixed(LocalPoints(X), 2, [1, 0])
    model.save(spark, str(tmp_path / "m"))
    back = FlatModel.load(spark, str(tmp_path / "m"))
    assert back.dims == model.dims and np.allclose(back.centres, model.centres) and back.trace == model.trace
    src.write_assignments(scan.transform(points, back), str(tmp_path / "a"))
    assert spark.read.parquet(str(tmp_path / "a")).count() == 300


def test_bad_vectors(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [float("nan"), 1.0]), (5, [None, 3.0])], "point_id long, x array<double>")
    assert [r.point_id for r in src.filter_bad_vectors(df, 2, "drop").collect()] == [1]
    fixed = {r.point_id: list(r.x) for r in src.filter_bad_vectors(df, 2, "impute_mean").collect()}
    assert fixed == {1: [1.0, 2.0], 4: [1.0, 1.0], 5: [1.0, 3.0]}
    with pytest.raises(Exception, match="a vector is null"):
        src.filter_bad_vectors(df, 2).collect()


def test_rounds_and_baselines_over_scans(points):
    """The same models from a table and from memory where the starts are the same; else over the same points."""
    from flatspark import baselines
    from flatspark.plans.data import SampledPoints

    data, local = SparkPoints(points), LocalPoints(X)
    model = fit_fixed(LocalPoints(X), 3, [1, 2, 2])
    parts = data.members(model, [0, 2], 10_000, 1)
    assert all(np.allclose(np.sort(parts[c], 0), np.sort(X[model.assign(X)[0] == c], 0)) for c in (0, 2))
    assert [len(v) for v in data.members(model, [0, 1], 20, 1).values()] == [20, 20]
    assert np.allclose(data.farthest(model, 3), local.farthest(model, 3))
    candidates = [[model, fit_fixed(LocalPoints(X), 1, [q])] for q in (0, 1, 2)]
    a, b = data.judge(model, candidates), local.judge(model, candidates)
    assert np.allclose(a[0], b[0]) and a[1] == b[1] and np.isclose(a[2], b[2])
    basis = np.eye(5)[:2]
    assert np.allclose(np.sort(data.project(basis).pick(300, 0), 0), np.sort(X[:, :2], 0))
    boxes = [(X[0], np.array([0, 1]), 1.0), (X[5], np.array([2]), 2.0)]
    assert (data.count_inside(boxes[:1], boxes) == local.count_inside(boxes[:1], boxes)).all()
    for fit in (baselines.HierarchicalFlats(3, 1).fit, baselines.AxisBoxes(2, 2.0).fit, lambda d: baselines.global_pca_kmeans(d, 2, 2), lambda d: baselines.random_project_kmeans(d, 2, 2), lambda d: SplitMerge(2, [1, 1], outer_iter=1).fit(SampledPoints(d))):
        found = scan.transform(points, fit(data))
        assert found.count() == 300 and found.where("cluster < 0 or cluster > 2").count() == 0
    pca = baselines.global_pca_kmeans(data, 2, 2)
    assert np.allclose(np.abs(pca.basis), np.abs(baselines.global_pca_kmeans(local, 2, 2).basis))


@pytest.mark.parametrize("few", [2000, 20])
def test_peeling_over_scans_equals_peeling_in_memory(spark, few, monkeypatch):
    from flatspark.plans.fit import peel

    kth = costs.kth_largest_by
    monkeypatch.setattr(costs, "kth_largest_by", lambda v, r: kth(v, r, 8, few))
    r = np.random.default_rng(3)
    x = np.concatenate([r.normal(size=(200, 3)) * [5, 1, 0.2], r.normal(size=(101, 3)), np.ones((5, 3)), r.normal(size=(2, 3))])
    c = np.repeat([0, 1, 2, 3], [200, 101, 5, 2])
    df = spark.createDataFrame([(i, [float(v) for v in p], int(k)) for i, (p, k) in enumerate(zip(x, c, strict=True))], "point_id long, x array<double>, cluster int").repartition(3)
    core, rounds = costs.peel_scans(df, 4, 3, [1, 2, 1, 1])
    left = {i.point_id for i in core.collect()}
    for k, q in enumerate([1, 2, 1, 1]):
        mask, sizes = peel(x[c == k], q)
        assert left & set(np.flatnonzero(c == k).tolist()) == set(np.flatnonzero(c == k)[mask].tolist()), k
        assert rounds[k] == len(sizes) - 1


def test_linkage_and_contrast_in_blocks(points):
    a, b = points.where("start = 0"), points.where("start <> 0")
    for kind in ("single", "complete"):
        assert costs.linkage(a, b, kind, 30).first()[0] == pytest.approx(costs.linkage(a, b, kind).first()[0])
    assert np.allclose(sorted(map(tuple, costs.contrast(points, a, 30).collect())), sorted(map(tuple, costs.contrast(points, a).collect())))


def test_stream_moments_survive_a_restart(spark, tmp_path):
    from flatspark import streaming as st

    model = FlatModel(np.zeros((2, 2)), [np.empty((0, 2)), np.array([[1.0, 0.0]])], [np.zeros(2)] * 2, [0, 0])
    r = np.random.default_rng(4)
    x = r.normal(size=(90, 2)) * 5
    rows = [(i, [float(v) for v in p]) for i, p in enumerate(x)]
    for i in range(3):
        spark.createDataFrame(rows[30 * i : 30 * i + 30], "point_id long, x array<double>").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        if i in (0, 2):  # a new object and a new query each time
            table = st.MomentTable(spark, str(tmp_path / "moments"), model)
            st.run_now(spark.readStream.schema("point_id long, x array<double>").parquet(str(tmp_path / "in")), str(tmp_path), batch=table, name="s")
    got = st.MomentTable(spark, str(tmp_path / "moments"), model).moments()
    c = model.assign(x)[0]
    for i in range(2):
        want = Moments.of(x[c == i])
        assert got[i].n == want.n and np.allclose(got[i].mean, want.mean) and np.allclose(got[i].scatter, want.scatter)


def test_kth_largest(spark):
    values = rng.normal(size=5000).round(2)
    df = spark.createDataFrame([(float(v),) for v in values], "v double")
    for k in (1, 17, 250, 5000):
        assert costs.kth_largest(df, "v", k, buckets=16, few=50) == np.sort(values)[::-1][k - 1]


def test_sample_is_the_same_in_each_run(points):
    a, b = bounded_sample(points, 50), bounded_sample(points.repartition(5), 50)
    assert (a.ids == b.ids).all() and len(a.x) == 50


def test_points_are_not_shuffled_by_a_scan(points):
    plan = scan.transform(points, fit_fixed(LocalPoints(X), 2, [1, 0]))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_readers(spark, tmp_path):
    df = spark.range(3).select(F.col("id").alias("a"), F.col("id").cast("string").alias("b"))
    for kind in ("csv", "json", "orc", "parquet"):
        df.write.format(kind).save(str(tmp_path / kind))
        assert src.read_as(spark, str(tmp_path / kind), kind, "a long, b string").count() == 3


def test_scattered_points_do_not_depend_on_partitions(spark, sf):
    from flatspark.planted import _of_ids, carrier_ids, plan, scattered, spheres

    p = plan(6, [2, 3], 1, balanced=False)
    ids = carrier_ids(spark, sf, "lineitem")
    assert ids.count() == ids.distinct().count() == spark.read.parquet(f"{sf}/lineitem.parquet").count()
    a = {r.point_id: (r.truth, tuple(r.x)) for r in scattered(spark, sf, p, "customer", 1).collect()}
    part = {r.point_id: (r.truth, tuple(r.x)) for r in scattered(spark, sf, p, "customer", 1, 0.4).collect()}
    assert 0.2 * len(a) < len(part) < 0.6 * len(a) and all(a[i] == v for i, v in part.items())
    shuffled = _of_ids(spark.createDataFrame([(i,) for i in a], "point_id long").repartition(7), 1, p.share, 1.0, lambda draws, truth: draws(3, 6))
    again = _of_ids(spark.createDataFrame([(i,) for i in a], "point_id long"), 1, p.share, 1.0, lambda draws, truth: draws(3, 6))
    assert sorted(map(str, shuffled.collect())) == sorted(map(str, again.collect()))
    draws = np.array([v for r in again.collect() for v in r.x])
    assert abs(draws.mean() - 0.5) < 0.05 and abs(draws.std() - 12**-0.5) < 0.03
    ball = spheres(spark, sf, 4, [2], "customer", 1, noise=0.0).collect()
    m = Moments.of(np.array([r.x for r in ball]))
    assert m.spectrum()[0][3] < 1e-6 * m.spectrum()[0][0]  # a sphere of two dimensions lies in a flat of three


def test_text_points_take_time_by_length_and_hash_as_spark_does(spark):
    import time

    texts = ["abc", "Aé", "naïve café", "中文字符和abc", "a😀b😀😀😀c", "ÀÉÎ ßẞ", "x" * 50, None, "ab", "日本"]
    df = spark.createDataFrame(list(enumerate(texts)), "i long, t string")
    for n in (1, 2, 3, 5, 7):
        got = {r.point_id: np.array(r.x) for r in src.points_from_text(df, F.col("i"), F.col("t"), 50, n).collect()}
        lower = df.select("i", F.lower(F.coalesce("t", F.lit(""))).alias("t")).where(F.length("t") >= n)
        at = F.transform(F.sequence(F.lit(1), F.length("t") - (n - 1)), lambda i: F.pmod(F.xxhash64(F.substring("t", i, F.lit(n))), F.lit(50)))
        want = {r.i: np.bincount(r.at, minlength=50) for r in lower.select("i", at.alias("at")).collect()}
        assert got.keys() == want.keys()
        for i, v in want.items():
            assert np.allclose(got[i], v / np.linalg.norm(v), atol=1e-12)
    long = spark.range(1).select("id", F.repeat(F.lit("é short Tale "), 40_000).alias("t"))
    began = time.time()
    assert src.points_from_text(long, F.col("id"), F.col("t")).count() == 1
    src.points_from_text(long, F.col("id"), F.col("t")).collect()
    assert time.time() - began < 20  # half a million characters, each once

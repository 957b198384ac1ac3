"""The experiments' scans give what their methods give point by point."""

from functools import partial

import numpy as np
import pytest
from pyspark.sql import functions as F

from flatspark import metrics, workloads
from flatspark.baselines import AxisBoxes
from flatspark.flats import FlatModel, Labels, Moments
from flatspark.operators import scan
from flatspark.plans.data import LocalPoints, MadePoints, SampledPoints, SparkPoints, together
from flatspark.plans.fit import Convergence, SplitMerge, fit_fixed
from flatspark.planted import Draws, carrier_ids, flat_recipe, plan, scattered


@pytest.mark.parametrize("dims", [[2, 2, 2], [9, 1, 5], [0, 10, 9], [10, 10, 10]])
def test_labels_are_those_of_assign(dims):
    rng = np.random.default_rng(len(dims) + dims[0])
    x = rng.normal(size=(3000, 12)) * 40 + 50
    models = [FlatModel.fit([Moments.of(x[rng.integers(0, 3000, 40)]) for _ in dims], dims) for _ in range(3)]
    models.append(AxisBoxes(2, 60.0).fit(LocalPoints(x)))
    x[:5] = models[0].centres[0]  # on a flat
    x[5:10] = (models[0].centres[0] + models[0].centres[1]) / 2
    for found, model in zip(Labels(models)(x), models, strict=True):
        assert (found == model.assign(x)[0]).all()


def test_labels_of_flats_that_32_bits_do_not_tell_apart():
    x = np.random.default_rng(3).normal(size=(500, 4)) + 1e6
    b = [np.eye(4)[:1], np.eye(4)[:1]]
    near = FlatModel(np.array([x.mean(0), x.mean(0) + [0, 1e-7, 0, 0]]), b, [np.ones(4)] * 2, [250, 250])
    lost = FlatModel(np.array([x.mean(0), np.full(4, np.nan)]), b, [np.ones(4)] * 2, [250, 250])
    for found, model in zip(Labels([near, lost])(x), (near, lost), strict=True):
        assert (found == model.assign(x)[0]).all()


def test_all_settings_are_counted_in_one_scan_of_the_ids(spark, sf):
    settings, plans = workloads.planted_settings("s", (4, 7), False, False, d=12, seeds=(0, 1), methods=("axis_boxes", "plain"))
    recipes = [flat_recipe(p, s.seed) for s, p in zip(settings, plans, strict=True)]
    models, want = {}, {}
    for i, (s, p) in enumerate(zip(settings, plans, strict=True)):
        points = scattered(spark, sf, p, "part", s.seed)
        x = np.array([r.x for r in points.collect()])
        models[i, "axis_boxes"], models[i, "plain"] = AxisBoxes(5, 30.0).fit(LocalPoints(x)), fit_fixed(LocalPoints(x), 5, s.dims, s.seed)
        for m in s.methods:
            want |= {(i, m, r.oc, r.ic): r.cnt for r in metrics.confusion(scan.transform(points, models[i, m])).collect()}
    conf = workloads.confusions(settings, carrier_ids(spark, sf, "part"), recipes, models)
    assert {(r.setting, r.method, r.oc, r.ic): r.cnt for r in conf.collect()} == want
    # no point is sent on from the task that makes it
    text = conf._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert text.count("FileScan parquet") == 1 and text.count("MapInArrow") == 1


def test_samples_are_the_points_of_the_table(spark, sf):
    settings, plans = workloads.planted_settings("s", (4, 7), True, True, d=12, seeds=(0, 1))
    got = workloads.samples(carrier_ids(spark, sf, "customer"), [flat_recipe(p, s.seed) for s, p in zip(settings, plans, strict=True)], 0.3)
    for i, (s, p) in enumerate(zip(settings, plans, strict=True)):
        want = {r.point_id: r.x for r in scattered(spark, sf, p, "customer", s.seed, 0.3).collect()}
        assert want and {r.point_id: r.x for r in got.where(F.col("setting") == i).collect()} == want


def test_members_leave_out_other_points_before_they_are_assigned(spark, sf, monkeypatch):
    from flatspark.plans.data import SparkPoints

    points = scattered(spark, sf, plan(6, [2, 3], 1), "lineitem", 1).persist()
    data = SparkPoints(points)
    model = FlatModel.fit(data.start(2, 0).moments, [2, 3])
    rows = scan.transform(points, model).withColumn("h", F.pmod(F.xxhash64("point_id", F.lit(9)), F.lit(1 << 30))).collect()
    read = []
    whole = scan.transform
    monkeypatch.setattr(scan, "transform", lambda p, m: whole(read.append(p) or p, m))
    got = data.members(model, [0, 1], 50, 9)
    for c in (0, 1):
        mine = sorted((r for r in rows if r.cluster == c), key=lambda r: (r.h, r.point_id))[:50]
        assert len(got[c]) >= 5 and np.array_equal(got[c], np.array([r.x for r in mine])[: len(got[c])])
    assert read[0].count() < 0.2 * points.count()


def test_values_are_those_of_the_spectrum():
    x = np.random.default_rng(1).normal(size=(40, 7))
    m = Moments.of(x)
    assert np.allclose(m.values(), m.spectrum()[0], atol=1e-10)
    x[0, 0] = np.inf
    with np.errstate(invalid="ignore"):
        assert np.isnan(Moments.of(x).values()).all()


def stores(monkeypatch):
    """The columns of all that a query of workloads stores."""
    wrote, whole = [], workloads.stored
    monkeypatch.setattr(workloads, "stored", lambda s, df: whole(s, wrote.append(df.columns) or df))
    return wrote


def test_convergence_stores_no_points(spark, sf, monkeypatch):
    wrote = stores(monkeypatch)
    monkeypatch.setattr(workloads, "fit_fixed", partial(fit_fixed, stop=Convergence(3)))
    monkeypatch.setattr(workloads, "SplitMerge", partial(SplitMerge, outer_iter=1))
    got = [r for r in workloads.convergence(spark, sf).collect() if r.method == "plain"]
    assert wrote == [["point_id"]]
    points = scattered(spark, sf, plan(100, [30] * 5, 1, True), "lineitem", 1).persist()
    want = fit_fixed(SparkPoints(points), 5, [30] * 5, 1, stop=Convergence(3)).trace
    assert [(r.iter, r.cluster, r.n, r.changed) for r in got] == [(r["iter"], r["cluster"], r["n"], r["changed"]) for r in want]
    assert np.allclose([r.total for r in got], [r["total"] for r in want], rtol=1e-9)


@pytest.mark.parametrize("dist", ["normal", "mog", "uniform"])
def test_made_points_are_those_of_shared_draws(dist):
    r = flat_recipe(plan(12, [3, 5, 11], 2, dist=dist), 2)
    ids = np.random.default_rng(5).integers(-(1 << 62), 1 << 62, 700)
    for a, b in zip(r.points(ids), r.points(ids, Draws(ids, 2)), strict=True):
        assert np.array_equal(a, b)


def test_members_of_made_points_are_those_of_stored_ones(spark, sf):
    p = plan(6, [2, 3], 1)
    made, kept = MadePoints(carrier_ids(spark, sf, "lineitem"), flat_recipe(p, 1), 6), SparkPoints(scattered(spark, sf, p, "lineitem", 1).persist())
    model = FlatModel.fit(kept.start(2, 0).moments, [2, 3])
    a, b = made.members(model, [0, 1], 50, 9), kept.members(model, [0, 1], 50, 9)
    assert all(np.array_equal(a[c], b[c]) for c in (0, 1))


def test_scaling_stores_no_points(spark, sf, monkeypatch):
    wrote = stores(monkeypatch)
    rows = workloads.scaling(spark, sf, (0.5, 1.0), (4, 8)).collect()
    assert wrote == [["point_id"]]
    n = carrier_ids(spark, sf, "lineitem").where(F.pmod(F.xxhash64("point_id"), F.lit(1000)) < 500).count()
    assert [(r.n, r.d) for r in rows] == [(n, 4), (6000, 4), (n, 8), (6000, 8)]
    assert all(r.seconds > 0 for r in rows) and np.isfinite([rows[0].power_of_n, rows[0].power_of_d]).all()


def test_shared_scans_give_what_each_fit_gets_alone(spark, sf):
    """Rounds with all moments and with samples, side by side, make each point once a scan."""
    dims, d = [2, 1, 2], 6
    ids, r = carrier_ids(spark, sf, "customer"), flat_recipe(plan(d, dims, 3), 3)
    fits = [lambda data: fit_fixed(data, 3, dims, 1, stop=Convergence(4)), lambda data: SplitMerge(3, dims, outer_iter=1, seed=1).fit(SampledPoints(data, 30))]
    alone = [fit(SparkPoints(scattered(spark, sf, plan(d, dims, 3), "customer", 3).persist())) for fit in fits]
    for got, want in zip(together(ids, r, d, fits), alone, strict=True):
        assert [(t["n"], t["q"], t["changed"]) for t in got.trace] == [(t["n"], t["q"], t["changed"]) for t in want.trace]
        assert np.allclose([t["total"] for t in got.trace], [t["total"] for t in want.trace], rtol=1e-9)
        assert np.allclose(got.centres, want.centres) and got.cost["scans"] == want.cost["scans"]
    found = {(x.model, x.oc, x.ic): (x.cnt, x.sse) for x in workloads.crossed(ids, r, alone).collect()}
    truth, x = r.points(np.array([i.point_id for i in ids.collect()]))
    for i, m in enumerate(alone):
        c, d2 = m.assign(x)
        for o, t in {(o, t) for o, t in zip(c, truth, strict=True)}:
            assert found[i, o, t] == (((c == o) & (truth == t)).sum(), pytest.approx(d2[(c == o) & (truth == t)].sum()))
    assert sum(n for n, _ in found.values()) == 2 * len(x)


def test_shared_scans_end_when_a_fit_fails(spark, sf):
    r = flat_recipe(plan(4, [1, 1], 3), 3)

    def fails(data):
        data.start(2, 0)
        raise ArithmeticError("no fit")

    with pytest.raises(ArithmeticError):
        together(carrier_ids(spark, sf, "customer"), r, 4, [fails, lambda data: fit_fixed(data, 2, [1, 1])])


def test_sampling_stores_no_points(spark, sf, monkeypatch):
    wrote = stores(monkeypatch)
    monkeypatch.setattr(workloads, "SplitMerge", lambda k, dims, outer_iter, seed: SplitMerge(k, dims, outer_iter=1, seed=seed))
    got = workloads.sampling(spark, sf, sizes=(3,), d=13).collect()
    assert wrote == [["point_id"]] and [r["size"] for r in got] == ["all", "3 d"] and got[0].sse_ratio == 1.0


def test_samples_are_bounded_whatever_the_sizes_say(spark, sf, monkeypatch):
    """After a split a model's sizes are those of its samples, and clusters may be far larger: no more comes to the driver."""
    r = flat_recipe(plan(6, [2, 3], 3), 3)
    ids = carrier_ids(spark, sf, "lineitem")
    truth, x = r.points(np.array([i.point_id for i in ids.collect()]))
    model = FlatModel.fit([Moments.of(x[truth == i]) for i in range(2)], [2, 3])
    want = MadePoints(ids, r, 6).members(model, [0, 1], 40, 5)
    model.sizes = [20, 30]
    data, came = MadePoints(ids, r, 6), []
    timed = data._timed
    monkeypatch.setattr(data, "_timed", lambda f: timed(lambda: came.append(f()) or came[-1]))
    got = data.members(model, [0, 1], 40, 5)
    assert came[0].num_rows <= 80 and all(np.array_equal(got[i], want[i]) and len(got[i]) == 40 for i in (0, 1))

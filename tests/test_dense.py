import numpy as np
import pytest

from shapeclust.functions import kernels as K
from shapeclust.operators import distance as D
from shapeclust.operators import experiments as X
from shapeclust.operators import local, preprocess
from shapeclust.operators import methods as M
from shapeclust.plans import workloads as W
from shapeclust.sources import dense, synth
from shapeclust.sources import series as S

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("view", sorted({s.view for s in W.SUITE if s.view}))
def test_stored_views_are_the_series(spark, view):
    sets = [s for s in W.SUITE if s.view == view]
    base = dense.store(spark, SF, view, [s.labels(spark, SF) for s in sets], dense.shared_folder(spark))
    rows = sorted(preprocess.znorm(S.series(spark, SF, view)).collect(), key=lambda r: r["series_id"])
    assert np.load(f"{base}.ids.npy").tolist() == [r["series_id"] for r in rows]
    np.testing.assert_allclose(np.load(f"{base}.x.npy"), np.array([r["channels"] for r in rows]), atol=1e-9)
    for i, s in enumerate(sets):
        label = {r["series_id"]: r["label"] for r in s.labels(spark, SF).collect()}
        want = [label.get(r["series_id"]) for r in rows]
        names = sorted({x for x in label.values() if x is not None})
        stored = X.Stored(s.name, base, i, s.k)
        assert np.load(f"{base}.labels.npy")[:, i].tolist() == [-1 if x is None else names.index(x) for x in want]
        assert stored.ids.tolist() == [r["series_id"] for r, x in zip(rows, want, strict=True) if x is not None] and len(stored.x) == len(stored.labels)


@pytest.mark.parametrize("options", [dict(channels=3, max_shift=5, split_shifts=True), dict(channels=6, noisy_channels=2), dict(channels=2, missing_pct=30), dict(channels=2, length=40, shortest=20), dict(shares=(80, 15, 5))])
def test_planted_values_are_the_planted_series(spark, options):
    options = {"n": 12, "length": 32, "k": 3, "level": 0.3} | options
    rows = sorted(synth.planted(spark, **options).collect(), key=lambda r: r["series_id"])
    x, label = synth.planted_values(**options)
    np.testing.assert_allclose(x, np.array([r["channels"] for r in rows]), atol=1e-9)
    assert [str(v) for v in label] == [r["label"] for r in rows]


def test_gaps_and_nulls():
    nan = np.nan
    got = dense.fill_linear(np.array([[nan, 1, nan, nan, 4, nan], [nan] * 6]))
    assert got.tolist() == [[1, 1, 2, 3, 4, 4], [0] * 6]
    ids, x = dense.laid_out(np.array([7, 3, 7, 7]), np.array([0, 2, 0, 2]), [np.array([1.0, nan, 3.0, 5.0])], 1, 3, "mean")
    assert ids.tolist() == [3, 7] and x.tolist() == [[[0, 0, 0]], [[2, 3.5, 5]]]


def series_with_ties(n, d, length):
    rng = np.random.default_rng(n)
    x = K.znorm(rng.normal(size=(n, d, length)))
    x[5], x[6, 0] = 0, 0
    x[7:20] = np.sin(np.arange(length) * np.pi / 4)  # many lags alike
    return x


@pytest.mark.parametrize("d, joint", [(1, True), (4, True), (4, False)])
def test_screened_assignment_is_the_plain_one(d, joint):
    x = series_with_ties(400, d, 30)
    for templates in (x[30:37], np.concatenate([x[30:33], x[30:33], x[8:9]]), x[5:8], x[30:33] + 1e-7 * x[40:43]):
        dist, lag = K.sliding_to_all(x, templates, joint)
        own, best = M.pick(dist)
        got = K.sliding_nearest(x, templates, joint)
        assert (got[0] == own).all() and (got[1] == lag[np.arange(len(x)), own]).all() and np.allclose(got[2], best, atol=2e-9)
        own, best = M.pick(K.euclid_to_all(x, templates))
        got = K.euclid_nearest(x, templates)
        assert (got[0] == own).all() and np.allclose(got[1], best, atol=2e-9)


def test_screened_spectral_assignment_is_the_plain_one():
    x = series_with_ties(400, 1, 30)
    for templates in (x[30:37], np.concatenate([x[30:33], -x[30:33], x[8:9]]), x[5:8]):
        dist, lag = K.scale_shift_to_all(x, templates)
        own, best = M.pick(dist)
        got = K.sliding_nearest(x, templates, signed=False)
        assert (got[0] == own).all() and (got[1] == lag[np.arange(len(x)), own]).all() and np.allclose(got[2], best, atol=1e-7)


@pytest.mark.parametrize("d, length, band", [(1, 1, 10), (1, 2, 10), (2, 17, 10), (1, 30, 100), (3, 24, 37)])
def test_warping_costs_in_blocks_are_the_tables(d, length, band):
    x, y = np.random.default_rng(d).normal(size=(2, 300, d, length))
    want = K._table(300, length, K.band_width(length, band), None, None, np.inf, K._least(K._dtw_ways(x, y)))
    np.testing.assert_allclose(K.dtw(x, y, band), want, rtol=1e-12)


@pytest.mark.parametrize("name", sorted(K.ELASTIC))
def test_templates_at_once_are_those_one_by_one(name, monkeypatch):
    x, calls = np.random.default_rng(3).normal(size=(9, 2, 12)), []
    want = np.stack([K.elastic(name, np.broadcast_to(t, x.shape), x, False) for t in x[:5]], axis=1)
    plain = K.elastic
    monkeypatch.setattr(K, "elastic", lambda *a, **o: calls.append(1) or plain(*a, **o))
    for budget, most in ((1 << 21, 1), (4 * 9 * 24, 5), (4 * 24 * 20, 3)):
        calls.clear()
        np.testing.assert_array_equal(K.elastic_to_all(name, x, x[:5], False, budget=budget), want)
        assert len(calls) == most


def test_methods_that_are_the_same_for_one_channel():
    x = K.znorm(synth.planted_values(300, 24, 1, max_shift=4, level=0.4)[0])
    known = local.registry(5)
    for names in local._ALIKE:
        every = [known[m](np.arange(300), x, 3, 1) for m in names]
        assert all((own == every[0]).all() for own in every) and all(local.stand_in(m, 1) == names[0] and local.stand_in(m, 2) == m for m in names)


@pytest.mark.parametrize("name, d, joint", [("euclid", 3, True), ("sliding", 1, True), ("sliding", 3, True), ("sliding", 3, False)])
def test_first_nearest_is_the_plain_one(name, d, joint):
    x = series_with_ties(300, d, 24)
    to = np.concatenate([x[:150], x[100:200], x[:1]])
    want = np.round(D.to_all(name, x, to, "joint" if joint else "split"), K.DECIMALS).argmin(axis=1)
    assert (K.first_nearest(name, x, to, joint) == want).all()


def test_rounds_in_blocks(monkeypatch):
    x = K.znorm(synth.planted_values(600, 24, 2, max_shift=4)[0])
    whole = [local.refine(m, np.arange(600), x, 3, 1, 6)[0] for m in (M.SumCentroid(), M.EigenCentroid(), M.LockstepKMeans())]
    monkeypatch.setattr(local, "BLOCK", 1)
    for m, own in zip((M.SumCentroid(), M.EigenCentroid(), M.LockstepKMeans()), whole, strict=True):
        assert (local.refine(m, np.arange(600), x, 3, 1, 6)[0] == own).all()


def test_stored_suite_is_searched_once(spark):
    """Stored datasets reach the tasks as paths; labels of one view share a search, which blocks do not change."""
    data = {n: s for n, s in X.store(spark, SF, [s for s in W.SUITE if s.name.startswith(("part_month", "nation"))]).items()}
    measures = {"euclid": ("euclid", "joint", {}), "a": ("sliding", "joint", {}), "b": ("sliding", "split", {})}
    got = {(r["dataset"], r["method"]): r["score"] for r in X.nearest_grid(spark, data, measures).collect()}
    for n, s in data.items():
        train, test = np.flatnonzero(s.ids % 2 == 0), np.flatnonzero(s.ids % 2 != 0)
        for label, (measure, mode, _) in measures.items():
            near = np.round(D.to_all(measure, s.x[test], s.x[train], mode), K.DECIMALS).argmin(axis=1)
            assert got[n, label] == pytest.approx((s.labels[train[near]] == s.labels[test]).mean())


@pytest.mark.parametrize("d, joint", [(1, True), (3, True), (3, False)])
def test_lag_by_lag_is_the_plain_one(d, joint, monkeypatch):
    x = series_with_ties(300, d, 24)
    want = K.sliding_to_all(x[:150], x[100:], joint)
    monkeypatch.setattr(K, "sliding_to_all", None)
    dist, lags = K.sliding_lags(x[:150], x[100:], joint)
    assert (lags == want[1]).all()
    np.testing.assert_allclose(dist, want[0], atol=2e-9)

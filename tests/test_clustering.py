import numpy as np
import pytest
from pyspark.sql import functions as F

from shapeclust.functions import kernels as K
from shapeclust.operators import baselines as B
from shapeclust.operators import centroid as C
from shapeclust.operators import distance as D
from shapeclust.operators import methods as M
from shapeclust.operators import learned, local, metrics, preprocess, stats
from shapeclust.operators.cluster import ShapeClusterer, ShapeClusterModel, initial_cluster, merge
from shapeclust.plans import core_queries as core
from shapeclust.plans import strategy
from shapeclust.sources import synth


@pytest.fixture(scope="module")
def shifted(spark):
    return preprocess.znorm(synth.planted(spark, length=64, n=45, channels=3, k=3, max_shift=10, level=0.2)).persist()


def ri(found, df):
    return metrics.rand_index(found.join(df.select("series_id", "label"), "series_id")).first()[0]


def plain(x, ids, k, rounds):
    """The same refinement with lists and direct sums."""
    own, lag, centre = initial_cluster(ids, k, "linear", 0), np.zeros(len(x), dtype=int), np.zeros((k, *x.shape[1:]))
    n = x.shape[2]
    order = sorted(range(-(n - 1), n), key=lambda w: (abs(w), -w))
    for _ in range(rounds):
        for c in range(k):
            mine = [K.znorm(K.shift(x[i : i + 1], lag[i : i + 1]), "series")[0] for i in np.flatnonzero(own == c)]
            if mine:
                s = np.sum([m - m.mean() for m in mine], axis=0)
                centre[c] = K.znorm((s / np.linalg.norm(s))[None], "series")[0]
        for i, v in enumerate(x):
            best = []
            for c in range(k):
                scale = np.linalg.norm(centre[c]) * np.linalg.norm(v)
                corr = {w: round(K.correlate_directly(centre[c], v)[w + n - 1] / scale, 9) for w in order} if scale else {0: 0.0}
                w = max(corr, key=lambda q: (corr[q], -order.index(q)))
                best.append((round(1 - corr[w], 9), c, w))
            _, own[i], lag[i] = min(best)
    return own, lag, centre


def test_flagship_against_direct_sums(spark, shifted):
    model = ShapeClusterer(3, init="linear", max_iter=2, early_stop=False).fit(shifted)
    rows = shifted.orderBy("series_id").select("series_id", "channels").collect()
    own, lag, centre = plain(np.array([r[1] for r in rows]), np.array([r[0] for r in rows]), 3, 2)
    got = model.transform(shifted).orderBy("series_id").collect()
    assert [r["cluster"] for r in got] == own.tolist() and [r["shift"] for r in got] == lag.tolist()
    assert np.allclose(model.state, centre)


def test_finds_planted_shapes_where_kmeans_does_not(shifted):
    """Mean over seeds, as the start is random."""
    shape, lock = ([ri(ShapeClusterer(3, m, seed=s).fit(shifted).transform(shifted), shifted) for s in range(4)] for m in (M.SumCentroid(), M.LockstepKMeans()))
    assert max(shape) > 0.95 and np.mean(shape) > np.mean(lock) + 0.05


def test_one_channel_is_the_univariate_method(spark):
    df = preprocess.znorm(synth.planted(spark, length=32, n=20, channels=1, k=2, max_shift=4))
    a, b = (ShapeClusterer(2, M.SumCentroid(x, x), max_iter=4).fit(df).transform(df).orderBy("series_id").collect() for x in ("joint", "split"))
    assert [(r["cluster"], r["shift"]) for r in a] == [(r["cluster"], r["shift"]) for r in b]


def test_partitions_do_not_matter(shifted):
    one, many = (ShapeClusterer(3, max_iter=3).fit(shifted.repartition(n)).state for n in (1, 7))
    assert np.allclose(one, many)


def test_options(spark, shifted):
    with pytest.raises(ValueError):
        ShapeClusterer(46).fit(shifted)
    with pytest.raises(ValueError):
        ShapeClusterer(2).fit(synth.planted(spark, length=16, n=4, k=2))
    with pytest.raises(ValueError):
        ShapeClusterer(0).fit(shifted)
    assert ShapeClusterer(1).fit(shifted).transform(shifted).select("cluster").distinct().count() == 1
    for empty in ("keep", "farthest", "zero"):
        m = ShapeClusterer(20, on_empty=empty, max_iter=4).fit(shifted)
        assert m.transform(shifted).count() == 45
    m = ShapeClusterer(3, max_iter=50, count_changes=True).fit(shifted)
    assert m.history[-1]["changed"] == 0 and len(m.history) < 50
    assert len(ShapeClusterer(3, tol=1.0).fit(shifted).history) == 1
    same = ShapeClusterer(45, init="members", max_iter=1).fit(shifted).transform(shifted)
    assert same.filter("dist < 1e-6").count() == 45
    none = shifted.filter("series_id < 0")
    assert ShapeClusterer(3).fit(none).transform(none).count() == 0


def test_constant_and_repeated_series(spark):
    rows = [(i, [[1.0] * 8]) for i in range(3)] + [(i, [[float(j == i % 2) for j in range(8)]]) for i in range(3, 9)]
    df = preprocess.znorm(spark.createDataFrame(rows, "series_id long, channels array<array<double>>"))
    got = ShapeClusterer(2, init="linear", max_iter=5).fit(df).transform(df)
    assert got.count() == 9 and got.filter("dist is null or isnan(dist)").count() == 0


def test_bad_shapes(spark):
    ragged = spark.createDataFrame([(1, [[1.0, 2.0]]), (2, [[1.0]])], "series_id long, channels array<array<double>>")
    with pytest.raises(ValueError):
        preprocess.check_shape(ragged)
    holes = spark.createDataFrame([(1, [[1.0, None]])], "series_id long, channels array<array<double>>")
    with pytest.raises(ValueError):
        preprocess.check_shape(holes)
    assert preprocess.interpolate(holes).first()["channels"] == [[1.0, 1.0]]
    assert preprocess.resample(ragged).orderBy("series_id").collect()[1]["channels"] == [[1.0, 1.0]]


def test_strategies_agree(spark, shifted):
    given = shifted.withColumns({"cluster": (F.col("series_id") % 3).cast("int"), "shift": (F.col("series_id") % 5 - 2).cast("int")})
    for mode in ("joint", "split"):
        sql = {(r["cluster"], r["channel"], r["t"]): r["value"] for r in C.sum_sql(given, mode=mode).collect()}
        kernel = {(r["cluster"], r["channel"]): r["values"] for r in C.sum_centroid(given, mode).collect()}
        assert len(sql) == 3 * 3 * 64
        assert max(abs(v - kernel[c, ch][t]) for (c, ch, t), v in sql.items()) < 1e-9


def test_salted_merge(spark):
    rows = [(c, p, [float(i), 1.0], i, 0.5, 1, i, i) for i in range(20) for c in (0, 1) for p in (0, 1)]
    df = spark.createDataFrame(rows, "cluster int, part int, sums array<double>, n long, inertia double, changed long, mix long, low long").repartition(6)
    for salt in (1, 3):
        got = merge(df, salt).collect()
        assert len(got) == 4 and all(r["sums"] == [190.0, 20.0] and r["n"] == 190 and r["mix"] == 0 for r in got)


def test_saving(spark, shifted, tmp_path):
    m = ShapeClusterer(3, max_iter=3).fit(shifted)
    m.save(spark, str(tmp_path / "m"))
    again = ShapeClusterModel.load(spark, str(tmp_path / "m"))
    assert np.allclose(again.state, m.state) and again.method == m.method


@pytest.mark.parametrize("name", sorted(set(B.registry()) - {"pam_dtw_split"}))
def test_every_method_against_numpy(shifted, name):
    """The distributed methods give the clusters of the references in memory."""
    df = shifted.filter("series_id < 24")
    rows = df.orderBy("series_id").select("series_id", "channels").collect()
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    got = [r["cluster"] for r in B.registry(3)[name](df, 3, 1).orderBy("series_id").collect()]
    if name.startswith("learned"):  # trained from the same seed on rows in another order: only the shape of the result
        assert len(got) == 24 and set(got) <= {0, 1, 2}
    elif name == "pca_kmeans":
        flat = x.reshape(24, -1)
        axes = np.linalg.eigh(np.cov(flat.T))[1][:, ::-1][:, :8]
        assert got == local.vector_kmeans(ids, flat @ axes, 3, 1, 3).tolist()
    elif name == "dilated_kmeans":
        assert got == local.vector_kmeans(ids, B.random_convolutions(50, 1)(x), 3, 1, 3).tolist()
    else:
        assert got == local.registry(3)[name](ids, x, 3, 1).tolist()


def test_scatter_by_channel(shifted, monkeypatch):
    """Matrices made and decomposed by cluster and channel in tasks, members dealt with a salt."""
    for method in (M.EigenCentroid(), M.SpectralCentroid(), M.EigenCentroid("split")):
        want = ShapeClusterer(3, method, max_iter=4, count_changes=True).fit(shifted)
        monkeypatch.setattr("shapeclust.plans.strategy.DRIVER_WORK", 0)
        got = ShapeClusterer(3, method, max_iter=4, count_changes=True).fit(shifted)
        monkeypatch.undo()
        assert np.allclose(got.state, want.state, atol=1e-7)
        assert [{k: h[k] for k in ("changed", "clusters_used")} for h in got.history] == [{k: h[k] for k in ("changed", "clusters_used")} for h in want.history]
    with pytest.raises(ValueError):
        strategy.plan_scan(3, 5, 1 << 14, 3 * 5 * (1 << 28), 8, True)
    assert strategy.plan_scan(3, 50, 1024, 3 * 50 * 1025 * 1024, 8, True).by_channel  # the published base size


def test_paths_against_plain_tables():
    rng = np.random.default_rng(5)
    x, y = rng.normal(size=(6, 1, 9)), rng.normal(size=(6, 1, 9))
    x[0, 0], y[0, 0] = np.arange(9) // 2, np.arange(9) // 3  # many ties

    def cost(new, a, b):
        return 1.0 if min(a, b) <= new <= max(a, b) else 1.0 + min(abs(new - a), abs(new - b))

    for measure in (K.dtw, K.msm):
        pair, i, j = K.matched(measure, x, y)
        for p in range(6):
            a, b, path = x[p, 0], y[p, 0], list(zip(i[pair == p][::-1], j[pair == p][::-1]))
            total = 0.0
            for (i0, j0), (i1, j1) in zip([(-1, -1), *path], path):
                step = (i1 - i0, j1 - j0)
                assert step in ((1, 1), (1, 0), (0, 1))
                if measure is K.dtw:
                    total += (a[i1] - b[j1]) ** 2
                else:
                    total += abs(a[i1] - b[j1]) if step == (1, 1) else cost(a[i1], a[i1 - 1], b[j1]) if step == (1, 0) else cost(b[j1], a[i1], b[j1 - 1])
            assert path[0] == (0, 0) and path[-1] == (8, 8) and total == pytest.approx(measure(x[p : p + 1], y[p : p + 1])[0])


def test_ward_and_selection():
    points = np.array([[0.0], [0.1], [5.0], [5.2], [9.0]])
    assert B.ward(points, np.array([1, 1, 1, 1, 1]), 3).tolist() == [0, 0, 1, 1, 2]
    assert B.ward(points, np.array([1, 1, 100, 1, 1]), 2).tolist() in ([0, 0, 1, 1, 1], [0, 0, 0, 0, 1])
    cov = np.array([[4.0, 3.99, 0.0], [3.99, 4.0, 0.0], [0.0, 0.0, 0.0]])
    assert B.varied_features(np.array([1.0, 2.0, 0.0]), cov, 5) == [0]


def test_sparse_precision_in_two_dimensions():
    """The closed form: the covariance off the diagonal shrinks by the penalty."""
    for s12 in (0.5, -0.4, 0.05):
        s = np.array([[1.0, s12], [s12, 1.5]])
        w12 = np.sign(s12) * max(0.0, abs(s12) - 0.1)
        assert np.allclose(B.sparse_precision(s[None], 0.1)[0], np.linalg.inv([[1.0, w12], [w12, 1.5]]), atol=1e-6)


def test_markov_features_of_two_channels_are_exact():
    """Channels that move together have precisions near 1 / 1e-3, which the iteration does not reach in its rounds."""
    x = np.random.default_rng(2).normal(size=(12, 2, 80))
    x[:, 1] = x[:, 0] + 0.1 * x[:, 1]
    x = K.znorm(x)
    want = []
    for a, b in x:
        cov = [np.cov(a[s : s + 20], b[s : s + 20]) + 1e-3 * np.eye(2) for s in range(0, 61, 10)]
        shrunk = [np.where(np.eye(2) > 0, c, np.sign(c) * np.maximum(abs(c) - 0.1, 0)) for c in cov]
        want.append(np.mean([np.linalg.inv(c)[np.triu_indices(2)] for c in shrunk], axis=0))
    assert np.allclose(B.MarkovField(3).features(x), want, rtol=0, atol=1e-9)


def test_medoids_by_hand(spark):
    rows = [(i, [[float(v), 0.0, 0.0]]) for i, v in enumerate([0, 1, 2, 50, 51, 52, 53])]
    df = spark.createDataFrame(rows, "series_id long, channels array<array<double>>")
    m = B.Medoids(2, "euclid")
    got = {r["series_id"]: r["medoid"] for r in m.fit(df).collect()}
    assert set(m.medoids) == {1, 4} or set(m.medoids) == {1, 5}
    assert {got[i] for i in (0, 1, 2)} == {1} and len({got[i] for i in (3, 4, 5, 6)}) == 1


def test_references_by_blocks(spark, shifted, monkeypatch):
    want = sorted(tuple(r) for r in D.to_reference(shifted, shifted, nearest=3, skip_same=True).collect())
    for series in (10, 2):  # both sides in several pieces; pieces longer than the bound are held in parts
        monkeypatch.setattr("shapeclust.plans.strategy.TASK_BYTES", 3 * 64 * 40 * series)
        assert sorted(tuple(r) for r in D.to_reference(shifted, shifted, nearest=3, skip_same=True).collect()) == want


def test_scores(spark):
    df = spark.createDataFrame(list(zip([0, 0, 0, 1, 1, 1], [0, 0, 1, 1, 2, 2])), "cluster int, label int")
    got = metrics.scores(df).first()
    assert [round(v, 6) for v in got] == [0.666667, 0.242424, 0.515804]
    assert metrics.rand_index_of([0, 0, 0, 1, 1, 1], [0, 0, 1, 1, 2, 2]) == pytest.approx(2 / 3)
    one = spark.createDataFrame([(0, 0), (0, 0)], "cluster int, label int")
    assert list(metrics.scores(one).first()) == [1.0, 1.0, 1.0]


def test_statistics(spark):
    values = {"a": [0.9, 0.8, 0.7, 0.6, 0.9, 0.5], "b": [0.8, 0.8, 0.6, 0.7, 0.4, 0.3], "c": [0.1, 0.2, 0.3, 0.2, 0.1, 0.2]}
    df = spark.createDataFrame([(str(i), m, v) for m, vs in values.items() for i, v in enumerate(vs)], "dataset string, method string, score double")
    ranks = {r["method"]: r["mean_rank"] for r in stats.mean_ranks(df).collect()}
    assert ranks == {"a": pytest.approx((1 + 1.5 + 1 + 2 + 1 + 1) / 6), "b": pytest.approx((2 + 1.5 + 2 + 1 + 2 + 2) / 6), "c": 3.0}
    assert {r["method"]: (r["wins"], r["ties"], r["losses"]) for r in stats.win_tie_loss(df, "b").collect()} == {"a": (4, 1, 1), "c": (0, 0, 6)}
    assert stats.nemenyi_cd(3, 30) == pytest.approx(0.529824, abs=1e-6)
    assert stats.wilcoxon_p(6, 21, 0, 0) == pytest.approx(2 / 64)
    assert stats.wilcoxon_p(0, 0, 0, 0) == 1
    assert stats.verdict(df, "c", "b") == "worse" and stats.verdict(df, "a", "b") == "no difference"
    assert stats.friedman_p(3, 5.991) == pytest.approx(0.05, abs=1e-3)
    assert stats.upper_gamma(0.5, 1.92) == pytest.approx(0.05, abs=1e-3)
    assert stats.cd_groups({"a": 1.0, "b": 1.4, "c": 3.0}, 0.5) == [["a", "b"]]
    holes = df.union(spark.createDataFrame([("9", "a", 0.5), ("9", "b", None), ("9", "c", 0.1)], df.schema))
    assert stats.complete_cases(holes).filter("dataset = '9'").count() == 0
    front = spark.createDataFrame([("x", 0.9, 5.0), ("y", 0.8, 1.0), ("z", 0.7, 2.0)], "method string, score double, seconds double")
    assert {r["method"] for r in stats.pareto(front).collect()} == {"x", "y"}


def test_downsampling(spark, shifted):
    out = preprocess.downsample(shifted, max_series=9, max_channels=2, max_len=32)
    assert out.groupBy("label").count().collect().__len__() == 3 and out.count() == 9
    assert preprocess.check_shape(out) == (2, 32)


def test_suite_keeps_every_labelled_series(spark, tmp_path):
    rows = [(i, [float((i * j) % 7) for j in range(64)], str(i % 3) if i % 4 else None) for i in range(800)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label string").write.parquet(str(tmp_path / "embeddings.parquet"))
    for s in synth.SUITE:
        if s.name in ("embeddings_label", "embeddings_4x16_label"):
            assert s.build(spark, str(tmp_path)).count() == 600


def test_gradients():
    rng = np.random.default_rng(0)
    x, w, b, c = rng.normal(size=(5, 3)), *(learned.Tensor(rng.normal(size=s)) for s in ((3, 4), (1, 4), (2, 4)))

    def loss():
        z = (learned.Tensor(x) @ w + b).tanh()
        one = ((learned._gaps(z, c) + 1.0).power(-1).log().sum(axis=1).sigmoid()).mean()
        return one + (learned._beside(z, z.relu()).max(axis=1) * 0.3).sum() - (z[[0, 0, 3]] * z[[1, 2, 4]]).exp().mean()

    for p in (w, b, c):
        for q in (w, b, c):
            q.grad = None
        loss().backward()
        for at in np.ndindex(p.v.shape):
            kept = p.v[at]
            p.v[at] = kept + 1e-6
            up = loss().v
            p.v[at] = kept - 1e-6
            assert p.grad[at] == pytest.approx((up - loss().v) / 2e-6, abs=1e-6)
            p.v[at] = kept


@pytest.mark.parametrize("name", sorted(learned.MODELS))
def test_learned_codes_tell_shapes_apart(name):
    rng = np.random.default_rng(2)
    family, t = np.arange(60) % 3, np.linspace(0, 1, 48)
    x = K.znorm(np.array([[np.sin((2 + 3 * f) * np.pi * t), np.cos((1 + 2 * f) * np.pi * t)] for f in family]) + 0.2 * rng.normal(size=(60, 2, 48)))
    scores = [metrics.rand_index_of(learned.clusters(name, np.arange(60), x, 3, s).tolist(), family.tolist()) for s in (0, 1)]
    assert max(scores) > 0.75
    same = learned.fit(name, np.arange(60), x, 3, 5)(x)
    assert np.allclose(same, learned.fit(name, np.arange(60), x, 3, 5)(x)) and np.isfinite(same).all()


@pytest.mark.parametrize(("name", "mode"), [("sliding", "joint"), ("sliding", "split"), ("euclid", "joint")])
def test_every_pair_in_cells_equals_pairs(spark, shifted, name, mode):
    want = {(r["id_a"], r["id_b"]): r for r in D.pair_distances(D.all_pairs(shifted), name, mode).collect()}
    got = D.every_pair(shifted, name, mode, cell_bytes=12_000).collect()  # eight series a range
    assert len(got) == len(want) == 45 * 44 // 2 == len({(r["id_a"], r["id_b"]) for r in got})
    for r in got:
        w = want[r["id_a"], r["id_b"]]
        assert r["dist"] == pytest.approx(w["dist"], abs=1e-9) and (r["shift"], r["shifts"]) == (w["shift"], w["shifts"])
    assert D.every_pair(shifted.limit(1), name, mode).count() == D.every_pair(shifted.limit(0), name, mode).count() == 0


def test_pair_queries_take_any_number_of_pairs(spark):
    n = 2_010  # 2,019,045 pairs
    df = spark.range(n).select(F.col("id").alias("series_id"), F.array(F.array(F.col("id") % 2 * 2.0 - 1, F.lit(1.0) - F.col("id") % 2 * 2)).alias("channels"))
    out = core._joint(df).agg(F.count(F.lit(1)), F.count_distinct("id_a"), F.count_if(F.col("id_a") >= F.col("id_b")), F.count_if((F.col("dist") == 0) & (F.col("shift") == 0))).first()
    assert tuple(out) == (n * (n - 1) // 2, n - 1, 0, 2 * (n // 2) * (n // 2 - 1) // 2)


def test_pam_build_writes_its_series_once(spark, monkeypatch):
    """The table of distances reads the series several times: what makes them from the orders must not run each time."""
    plans, table = [], B.distance_table

    def seen(df, *a, **o):
        plans.append(df._jdf.queryExecution().optimizedPlan().toString())
        return table(df, *a, **o)

    monkeypatch.setattr(B, "distance_table", seen)
    assert len(core.pam_build(spark, "/root/testdata/sf0.001").collect()) == 3
    assert plans and not any("Join" in p or "Aggregate" in p for p in plans)


def test_maps_to_vectors_take_few_series_at_once(spark):
    """Convolutions hold many values for each of a series': a whole Arrow batch of them outgrows an executor."""
    df = spark.range(0, 1000, 1, 1).select(F.col("id").alias("series_id"), F.array(F.array(F.col("id") * 1.0, F.lit(1.0))).alias("channels"))
    out = B.RepresentationKMeans(2, lambda x: np.stack([x[:, 0, 0] * 2, np.full(len(x), len(x))], axis=1)).vectors(df).collect()
    assert sorted((r["series_id"], r["x"][0]) for r in out) == [(i, i * 2.0) for i in range(1000)]
    assert max(r["x"][1] for r in out) <= 128


def test_learned_codes_of_many_series_take_bounded_memory():
    """A map is applied to blocks of series; the gated pass and the convolutions have the gradients of finite differences."""
    import tracemalloc

    rng = np.random.default_rng(0)
    x = rng.normal(size=(6000, 1, 40))
    tracemalloc.start()
    try:
        learned.clusters("triplet_convolution", np.arange(6000), x, 3, 0, 2)
        assert tracemalloc.get_traced_memory()[1] < 64 << 20  # all intermediate values of one branch at once take 46 MB, of all of them several times that
    finally:
        tracemalloc.stop()
    y, d = rng.normal(size=(5, 2, 7)), 2
    gate, new = learned.dense(rng, d + 3, 3), learned.dense(rng, d + 3, 3)
    taps = [*(learned.Tensor(rng.normal(size=(d, 4))) for _ in range(3)), learned.Tensor(rng.normal(size=(1, 4)))]
    g = rng.normal(size=(7, 5, 3))
    losses = [(lambda: (learned._gated(y.transpose(2, 0, 1), gate, new) * g).sum(), [*gate, *new]), (lambda: (learned._convolved_top(y, taps, 2) * rng_free).sum(), taps)]
    rng_free = rng.normal(size=(5, 4))
    for loss, weights in losses:
        for w in weights:
            w.grad = None
        loss().backward()
        for w in weights:
            for i in np.ndindex(w.v.shape):
                was, h = w.v[i], 1e-6
                w.v[i] = was + h
                up = loss().v
                w.v[i] = was - h
                down = loss().v
                w.v[i] = was
                assert w.grad[i] == pytest.approx((up - down) / (2 * h), abs=1e-6)


def test_ranges_of_every_pair_follow_the_cores(spark):
    """A series travels once for every range: more shuffle partitions than cores make no more of them."""
    df = spark.range(1280).select(F.col("id").alias("series_id"), F.array(F.array(F.sin("id"), F.cos("id"), F.lit(1.0))).alias("channels"))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "400")
    try:
        out = D.every_pair(df, every_lag=False)
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert out.columns == ["id_a", "id_b", "dist", "shift"] and out.count() == 1280 * 1279 // 2
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert "hashpartitioning(i#" in plan and ", 36), REPARTITION_BY_NUM" in plan

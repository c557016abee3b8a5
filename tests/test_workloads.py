import numpy as np
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from shapeclust.functions import kernels as K
from shapeclust.operators import baselines as B
from shapeclust.operators import distance as D
from shapeclust.operators import experiments as X
from shapeclust.operators import local, preprocess, stats
from shapeclust.plans import workloads as W
from shapeclust.sources import synth

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["w03", "w08", "w09", "w10", "w11", "w12", "w13", "w14", "w19"])
def test_comparisons_cover_the_suite(spark, monkeypatch, name):
    """All datasets, ten seeds, the methods that each comparison names."""
    asked = []

    def runs(spark, d, names, methods, seeds=range(1), sample=None, rounds=10):
        asked.append((len(W.datasets(names)), set(methods), len(seeds), sample))
        rows = [(n, m, s, 0.5 + 0.01 * len(m) * (s + 1), 1.0, None) for n in ("x", "y", "z") for m in methods for s in range(2)]
        return spark.createDataFrame(rows, X._RUNS)

    monkeypatch.setattr(W, "runs", runs)
    monkeypatch.setattr(W, "smallest", lambda spark, d, n: [s.name for s in W.SUITE[:n]])
    monkeypatch.setattr(W, "one_channel", lambda spark, d: [s.name for s in W.SUITE[:9]])
    rows = getattr(W, name)(spark, SF).collect()
    for datasets, methods, seeds, sample in asked:
        assert (datasets, seeds) == {"w14": (8, 5), "w19": (9, 10)}.get(name, (30, 10))
        assert methods <= set(local.registry()) and methods <= set(B.registry())
        assert name not in ("w12", "w19") or sample == W.SAMPLE
    needed = {"w10": {"barycentre", "eigen_first_extension", "eigen_library_extension"}, "w11": {"eigen_joint_split", "features"}, "w12": {"pam_dtw_joint", "pam_dtw_split", "markov_field", "fuzzy"}, "w13": set(W.LEARNED), "w14": {"pam_dtw_split", "learned_graph_autoencoder", "spectral"}, "w19": {"pam_dtw_joint", "barycentre", "fractional", "msm_subgradient", "graph"}}
    assert needed.get(name, set()) <= asked[0][1]
    metrics = {r["metric"] for r in rows}
    assert {"seconds", "rand_index", "on_frontier"} <= metrics if name == "w14" else {"wilcoxon_p", "verdict", "friedman_p", "mean_rank", "wins", "rank1"} <= metrics


def test_summary_by_hand(spark):
    rng = np.random.default_rng(1)
    table = {m: np.round(rng.uniform(0, 1, 12) + b, 6) for m, b in (("a", 0.0), ("b", 0.9), ("c", 0.05))}
    scores = spark.createDataFrame([(str(i), m, float(v)) for m, vs in table.items() for i, v in enumerate(vs)], "dataset string, method string, score double")
    got = {(r["method"], r["metric"]): r["value"] for r in W.summary("w", scores, "a").filter("dataset = 'all'").collect()}
    for m in ("b", "c"):
        d = table[m] - table["a"]
        rank = np.argsort(np.argsort(abs(d))) + 1
        p = stats.wilcoxon_p(12, float(rank[d > 0].sum()), float(rank[d < 0].sum()), 0.0)
        assert got[m, "wilcoxon_p"] == pytest.approx(p) and got[m, "verdict"] == (0.0 if p >= 0.05 else np.sign(rank[d > 0].sum() - rank[d < 0].sum()))
        assert (got[m, "wins"], got[m, "losses"]) == ((d > 0).sum(), (d < 0).sum())
    order = np.stack([table[m] for m in "abc"])
    ranks = {m: float(np.mean(3 - np.argsort(np.argsort(order, axis=0), axis=0)[i])) for i, m in enumerate("abc")}
    assert all(got[m, "mean_rank"] == pytest.approx(r) for m, r in ranks.items()) and got["b", "verdict"] == 1.0
    cd = stats.nemenyi_cd(3, 12)
    assert got["all", "critical_difference"] == pytest.approx(cd) and got["all", "datasets"] == 12
    for i, group in enumerate(stats.cd_groups(ranks, cd), 1):
        assert {m for m in "abc" if (m, f"group_{i}") in got} == set(group)


@pytest.fixture(scope="module")
def frames(spark):
    make = lambda n, **o: preprocess.znorm(synth.planted(spark, n=n, k=3, level=0.3, **o))
    return {"small": (make(30, length=24, channels=2, max_shift=4), 3), "large": (make(90, length=40, channels=3, max_shift=5), 3)}


def test_runs_of_small_and_large_datasets(spark, frames):
    every, none = X.gather(spark, frames)
    assert none == [] and every["large"].x.shape == (90, 3, 40)
    some, rest = X.gather(spark, frames, most=30 * 2 * 24 * 8)
    assert list(some) == ["small"] and rest == ["large"]
    methods = ["sum_joint", "kmeans", "pam_dtw_joint", "graph", "dct_kmeans"]
    dealt = {(r["dataset"], r["method"], r["seed"]): r["score"] for r in X.run_grid(spark, every, methods, range(2), 3).collect()}
    assert len(dealt) == 2 * len(methods) * 2
    known = B.registry(3)
    one_by_one = X.run_large(spark, {"large": frames["large"]}, {m: known[m] for m in ("sum_joint", "kmeans", "dct_kmeans")}, range(2)).collect()
    assert {(r["method"], r["seed"]): round(r["score"], 9) for r in one_by_one} == {(m, s): round(dealt["large", m, s], 9) for m in ("sum_joint", "kmeans", "dct_kmeans") for s in range(2)}
    few = {"tiny": X.Small("tiny", np.arange(2), np.zeros((2, 1, 8)), np.array([0, 1]), 5)}
    refused = X.run_grid(spark, few, ["kmeans"], range(1)).first()
    assert refused["score"] is None and "clusters" in refused["error"]


def test_nearest_grid_is_the_distributed_one(spark, frames):
    data, _ = X.gather(spark, frames)
    measures = {"euclid": ("euclid", "joint", {}), "sliding_split": ("sliding", "split", {}), "dtw": ("dtw", "joint", {"band_pct": 10})}
    got = {(r["dataset"], r["method"]): r["score"] for r in X.nearest_grid(spark, data, measures).collect()}
    for name, (df, _) in frames.items():
        train, test = D.split_even_odd(df)
        for label, (measure, mode, options) in measures.items():
            assert got[name, label] == pytest.approx(D.nn1_accuracy(test, train, measure, mode, **options).first()["accuracy"])


def test_downsampled_in_memory():
    rng = np.random.default_rng(0)
    s = X.Small("s", np.arange(100), rng.normal(size=(100, 5, 60)), np.repeat([0, 1, 2], [70, 20, 10]), 3)
    out = X.downsampled(s, 20, 3, 30)
    assert out.x.shape == (20, 3, 30) and np.bincount(out.labels).tolist() == [14, 4, 2] and np.allclose(out.x, K.znorm(out.x))
    same = X.downsampled(s)
    assert same.x.shape == s.x.shape and (same.ids == s.ids).all()


def test_timed_runs(spark):
    slow = spark.range(4).repartition(4).select(F.udf(lambda v: __import__("time").sleep(30) or v, "long")("id").alias("id"))
    assert W.measure_within(spark, lambda: W.consume(slow), 3) is None
    assert W.measure_within(spark, lambda: W.consume(spark.range(5)), 30) < 30

    def refuse():
        raise ValueError("too large")

    assert W.measure_within(spark, refuse, 5) is None
    rows = W.sweep(spark, "t", [(12, 16, 1), (12, 24, 1)], {"ok": lambda df, k: df.count(), "no": lambda df, k: refuse()}).collect()
    assert [(r["method"], r["value"] is None) for r in rows] == [("ok", False), ("no", True)] * 2


def test_one_pair_is_made_of_the_events(spark):
    import pyarrow.parquet as pq

    rows = pq.read_table(f"{SF}/events.parquet", columns=["event_id", "user_id", "ts", "value"]).to_pandas()
    at = rows["ts"].astype("datetime64[us]").astype("int64").to_numpy()
    t = np.minimum((at - at.min()) / (at.max() - at.min() + 1) * 32 // 1, 31).astype(int)
    want = np.zeros((2, 5, 32))
    np.add.at(want, (rows["event_id"].to_numpy() % 2, rows["user_id"].to_numpy() % 5, t), rows["value"].to_numpy())
    np.testing.assert_allclose(W.event_pair(spark, SF, 32, 5), want, atol=1e-9)
    found = W.w07(spark, SF, lengths=(16,), channels=(3,), base=(16, 2)).collect()
    assert len(found) == 8 and {r["dataset"] for r in found} == {"events"}
    with pytest.raises(AnalysisException):
        W.w07(spark, f"{SF}/none")


def test_the_longest_runs_start_first():
    """As seen on one core: a Markov field of six channels takes longer than medoids of the same series, medoids longer than sums."""
    rng = np.random.default_rng(0)
    s = X.Small("s", np.arange(413), rng.normal(size=(413, 6, 167)), np.arange(413) % 5, 5)
    one = X.Small("one", np.arange(500), rng.normal(size=(500, 1, 83)), np.arange(500) % 25, 25)
    assert sorted(["sum_joint", "pam_dtw_joint", "markov_field", "fuzzy"], key=lambda m: -X.expected(s, m)) == ["markov_field", "pam_dtw_joint", "sum_joint", "fuzzy"]
    assert X.expected(one, "msm_subgradient") > X.expected(one, "barycentre") > X.expected(one, "markov_field")
    assert all(X.expected(one, m) > 0 for m in local.registry())


def test_elastic_rows_read_whole_datasets(spark, monkeypatch):
    asked = []

    def nearest(spark, data, measures):
        asked.append(({n: s.x.shape for n, s in data.items()}, len(measures)))
        return spark.createDataFrame([(n, m, 0.5, 1.0) for n in data for m in measures], "dataset string, method string, score double, seconds double")

    monkeypatch.setattr(W.X, "nearest_grid", nearest)
    W.w06(spark, SF)
    small, large = W.suite(spark, SF)
    assert not large and asked == [({n: s.x.shape for n, s in small.items()}, 15)] and len(small) == 30

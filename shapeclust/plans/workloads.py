"""The experiments, re-expressed: each gives rows (workload, method, dataset, n, l, d, k, metric, value).

Comparisons run over the whole suite with ten seeds (w14: its eight smallest datasets, five): every run of a small dataset is
one unit of work (`operators/experiments.py`). Each comparison ends with its tests: per method mean, wins, ties and losses,
the two-sided Wilcoxon p and verdict (1 better, -1 worse, 0 no difference) against the baseline, mean rank, first places;
for all, the Friedman p, Nemenyi's critical difference and the groups that it joins. The sweeps' defaults are sizes for a
small machine. Every size, the datasets, the methods and the seeds are parameters. A sweep cancels a method's run after
`timeout` seconds and records null for it and for what follows, as it does where a method refuses the size.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..operators import baselines as B
from ..operators import centroid as C
from ..operators import distance as D
from ..operators import experiments as X
from ..operators import learned, preprocess, stats
from ..operators import methods as M
from ..operators.cluster import ShapeClusterer
from ..sources import synth
from ..sources.synth import SUITE
from ..sources.tables import load
from . import series_sql as Q
from .core_queries import _OFF_TIE, ELASTIC_ROWS, SUPPLIER, r6, z
from .registry import query

SCHEMA = "workload string, method string, dataset string, n int, l int, d int, k int, metric string, value double"
SEEDS = range(10)  # of the comparisons over the whole suite
_SUITES: dict[tuple, dict[str, X.Small]] = {}  # the last session's suite: in files, or gathered, at most X.MOST_BYTES


def measure(fn: Callable[[], object], repeat: int = 1) -> float:
    """Least wall seconds of `repeat` runs."""
    best = float("inf")
    for _ in range(repeat):
        began = time.time()
        fn()
        best = min(best, time.time() - began)
    return best


def measure_within(spark: SparkSession, fn: Callable[[], object], timeout: float) -> float | None:
    """Wall seconds of one run; None if it refuses the data, or is not done after `timeout`: its Spark jobs are cancelled."""
    group, out = f"timed-{uuid.uuid4().hex}", {}

    def work():
        spark.sparkContext.setJobGroup(group, "a timed run", interruptOnCancel=True)
        began = time.time()
        try:
            fn()
            out["seconds"] = time.time() - began
        except ValueError:
            out["seconds"] = None
        except Exception as e:  # a cancelled run ends so
            out["error"] = e

    thread = InheritableThread(target=work, daemon=True)
    thread.start()
    thread.join(timeout)
    if thread.is_alive():
        spark.sparkContext.cancelJobGroup(group)
        thread.join(timeout)
        return None
    if "error" in out:
        raise out["error"]
    return out["seconds"]


def consume(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


def sweep(spark: SparkSession, name: str, points: list[tuple[int, int, int]], runs: dict[str, Callable], k: int = 3, timeout: float = 60) -> DataFrame:
    """Seconds of each method at each (n, l, d); runs[method](df, k) does the work on z-scored planted series."""
    rows, stopped = [], set()
    for n, length, d in points:
        df = preprocess.znorm(synth.planted(spark, length=length, n=n, channels=d, k=k, max_shift=max(1, length // 10), level=0.3)).persist()
        df.count()
        for method, run in runs.items():
            value = None
            if method not in stopped:
                value = measure_within(spark, lambda run=run, df=df: run(df, k), timeout)
                if value is None:
                    stopped.add(method)
            rows.append((name, method, "synth", n, length, d, k, "seconds", value))
        df.unpersist()
    return table(spark, rows)


def datasets(names: list[str] | None = None):
    return [s for s in SUITE if names is None or s.name in names]


def suite_frames(spark: SparkSession, sf_dir: str, names=None) -> dict[str, tuple[DataFrame, int]]:
    return {s.name: (preprocess.znorm(s.build(spark, sf_dir)), s.k) for s in datasets(names)}


def suite(spark: SparkSession, sf_dir: str, names=None) -> tuple[dict[str, X.Small], dict[str, tuple[DataFrame, int]]]:
    """The datasets, stored once a session; where no plain folder is shared with the executors, those that fit the bound
    gathered, and frames of those that do not."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _SUITES:
        _SUITES.clear()
        try:
            _SUITES[key] = X.store(spark, sf_dir, SUITE)
        except ValueError:
            _SUITES[key] = X.gather(spark, suite_frames(spark, sf_dir))[0]
    wanted = [s.name for s in datasets(names)]
    missing = [n for n in wanted if n not in _SUITES[key]]
    return {n: _SUITES[key][n] for n in wanted if n in _SUITES[key]}, suite_frames(spark, sf_dir, missing) if missing else {}


def smallest(spark: SparkSession, sf_dir: str, count: int) -> list[str]:
    """The datasets of fewest values."""
    small, _ = suite(spark, sf_dir)
    return sorted(small, key=lambda n: (small[n].x.size, n))[:count]


def runs(spark: SparkSession, sf_dir: str, names, methods: list[str], seeds=SEEDS, sample: dict | None = None, rounds: int = 10) -> DataFrame:
    """(dataset, method, seed, score, seconds, error) of all runs. sample: limits of a downsampled side (series, channels,
    points); larger datasets are then downsampled by Spark first."""
    small, large = suite(spark, sf_dir, names)
    if sample is not None:
        limits = {"max_series": sample["series"], "max_channels": sample["channels"], "max_len": sample["points"]}
        if large:
            small |= X.gather(spark, {n: (preprocess.znorm(preprocess.downsample(df, **limits)), k) for n, (df, k) in large.items()})[0]
            large = {}
        small = {n: X.downsampled(s, **sample) for n, s in small.items()}
    out = X.run_grid(spark, small, methods, seeds, rounds)
    if large:
        known = B.registry(rounds)
        out = out.unionByName(X.run_large(spark, large, {m: known[m] for m in methods}, seeds))
    return out


def rand_scores(spark: SparkSession, sf_dir: str, names, methods: list[str], seeds=SEEDS, sample: dict | None = None, rounds: int = 10) -> DataFrame:
    """(dataset, method, score): the Rand index, mean over seeds; a method that refuses a dataset has no score there."""
    found = runs(spark, sf_dir, names, methods, seeds, sample, rounds).collect()  # a row per run
    rows = [(n, m, *([float(np.mean(v))] if None not in (v := [r["score"] for r in found if (r["dataset"], r["method"]) == (n, m)]) else [None])) for n, m in sorted({(r["dataset"], r["method"]) for r in found})]
    return spark.createDataFrame(rows, "dataset string, method string, score double")


def as_rows(name: str, scores: DataFrame, metric: str = "rand_index") -> DataFrame:
    whole = F.lit(None).cast("int")
    return scores.select(F.lit(name).alias("workload"), "method", "dataset", whole.alias("n"), whole.alias("l"), whole.alias("d"), whole.alias("k"), F.lit(metric).alias("metric"), F.round("score", 6).alias("value"))


def summary(name: str, scores: DataFrame, baseline: str, alpha: float = 0.05, cd_alpha: float = 0.10) -> DataFrame:
    """The scores, and the comparison's statistics over complete cases."""
    spark, base = scores.sparkSession, as_rows(name, scores)
    whole = F.lit(None).cast("int")

    def rows(df, column, metric):
        return df.select(F.lit(name).alias("workload"), "method", F.lit("all").alias("dataset"), whole.alias("n"), whole.alias("l"), whole.alias("d"), whole.alias("k"), F.lit(metric).alias("metric"), F.col(column).cast("double").alias("value"))

    scores = stats.complete_cases(scores).persist()
    ranks = {r["method"]: (r["mean_rank"], r["datasets"]) for r in stats.mean_ranks(scores).collect()}  # a row per method
    tested = []
    for m in sorted(set(ranks) - {baseline}):
        r = stats.wilcoxon_ranks(scores, m, baseline).first()
        p = stats.wilcoxon_p(r["n"], r["w_plus"], r["w_minus"], r["ties"])
        tested += [(m, "wilcoxon_p", p), (m, "verdict", 0.0 if p >= alpha else 1.0 if r["w_plus"] > r["w_minus"] else -1.0)]
    if len(ranks) > 1:
        f = stats.friedman(scores).first()
        tested += [("all", "datasets", float(f["n"])), ("all", "friedman", f["statistic"]), ("all", "friedman_p", stats.friedman_p(f["k"], f["statistic"]))]
        if len(ranks) <= len(stats.NEMENYI_Q[cd_alpha]) + 1:
            cd = stats.nemenyi_cd(len(ranks), f["n"], cd_alpha)
            tested.append(("all", "critical_difference", cd))
            tested += [(m, f"group_{i}", 1.0) for i, g in enumerate(stats.cd_groups({m: r for m, (r, _) in ranks.items()}, cd), 1) for m in g]
    wtl = stats.win_tie_loss(scores, baseline)
    extra = spark.createDataFrame([(name, m, "all", None, None, None, None, metric, float(v)) for m, metric, v in tested], SCHEMA)
    return reduce(DataFrame.unionByName, [base, rows(stats.mean_score(scores), "mean_score", "mean_rand_index"), rows(stats.mean_ranks(scores), "mean_rank", "mean_rank"), rows(stats.rank1_counts(scores), "rank1", "rank1"), *[rows(wtl, c, c) for c in ("wins", "ties", "losses")], extra])


def _clusterer(method, rounds=10, **options):
    return lambda df, k: consume(ShapeClusterer(k, method, max_iter=rounds, **options).fit(df).transform(df))


SUM, EIGEN, KM = M.SumCentroid(), M.EigenCentroid(), M.LockstepKMeans()
_UPDATES = {m: (lambda df, k, x=x: consume(C.by_method(df.withColumns({"cluster": (F.col("series_id") % k).cast("int"), "shift": F.lit(0)}), x))) for m, x in (("sum", SUM), ("eigen", EIGEN), ("mean", KM))}


@query("w01")
def w01(spark, d, n=200, lengths=(64, 256, 1024), timeout=60, **o):
    """Centroid update, length varied: the sum stays linear, the eigenvector centroid does not."""
    return sweep(spark, "w01", [(n, x, 1) for x in lengths], _UPDATES, timeout=timeout, **o)


@query("w02")
def w02(spark, d, counts=(250, 1000, 4000), length=512, timeout=60, **o):
    """Centroid update, count varied."""
    return sweep(spark, "w02", [(n, length, 1) for n in counts], _UPDATES, timeout=timeout, **o)


#: Names of the compared methods by group.
SCALABLE = ["kmeans", "sum_joint", "eigen_joint_split", "eigen_first_extension", "eigen_library_extension", "barycentre", "common_pca", "spectral"]
PAIRWISE = ["pam_dtw_joint", "pam_dtw_split", "fuzzy", "markov_field"]
LEARNED = [f"learned_{m}" for m in learned.MODELS]
REPRESENTED = ["dct_kmeans", "dilated_kmeans"]
#: Limits of a downsampled dataset.
SAMPLE = {"series": 500, "channels": 15, "points": 500}


@query("w03")
def w03(spark, d, names=None, seeds=SEEDS, **o):
    """k-means against the three eigenvector extensions."""
    return summary("w03", rand_scores(spark, d, names, ["kmeans", "eigen_joint_split", "eigen_first_extension", "eigen_library_extension"], seeds, **o), "kmeans")


_W04 = "pairs AS MATERIALIZED (SELECT (SELECT min(series_id) FROM z) AS id_a, series_id AS id_b FROM (SELECT DISTINCT series_id FROM z))"
_W04_ROW = "SELECT 'w04' AS workload, 'sliding_{m}' AS method, id_b::VARCHAR AS dataset, NULL::INTEGER AS n, NULL::INTEGER AS l, NULL::INTEGER AS d, NULL::INTEGER AS k, 'dist' AS metric, round({v}, 6) + 0.0 AS value FROM {t} GROUP BY id_b"


@query("w04", f"WITH {Q.view(SUPPLIER)}, {_W04}, {Q.sliding('z', 'z', 'pairs', True, 'bj')}, {Q.sliding('z', 'z', 'pairs', False, 'bs')} {_W04_ROW.format(m='joint', v='any_value(1 - score)', t='bj')} UNION ALL {_W04_ROW.format(m='split', v=f'avg(1 - score) + {_OFF_TIE}', t='bs')}")
def w04(spark, d):
    """Split and joint lags of every supplier against the one of least id."""
    s = z(spark, d, SUPPLIER)
    first = s.orderBy("series_id").limit(1)
    pairs = s.select(F.col("series_id").alias("id_b"), F.col("channels").alias("b")).crossJoin(F.broadcast(first.select(F.col("series_id").alias("id_a"), F.col("channels").alias("a"))))
    rows = [D.pair_distances(pairs, "sliding", mode).select(F.lit("w04").alias("workload"), F.lit(f"sliding_{mode}").alias("method"), F.col("id_b").cast("string").alias("dataset"), F.lit(None).cast("int").alias("n"), F.lit(None).cast("int").alias("l"), F.lit(None).cast("int").alias("d"), F.lit(None).cast("int").alias("k"), F.lit("dist").alias("metric"), r6(F.col("dist") + (_OFF_TIE if mode == "split" else 0.0)).alias("value")) for mode in ("joint", "split")]
    return rows[0].unionByName(rows[1])


def nn1_scores(spark, d, names, measures, sample=None) -> DataFrame:
    """(dataset, method, score, seconds): 1-NN accuracy."""
    small, large = suite(spark, d, names)
    if sample is not None:
        limits = {"max_series": sample["series"], "max_channels": sample["channels"], "max_len": sample["points"]}
        small |= X.gather(spark, {n: (preprocess.znorm(preprocess.downsample(df, **limits)), k) for n, (df, k) in large.items()})[0]
        small, large = {n: X.downsampled(s, **sample) for n, s in small.items()}, {}
    out = X.nearest_grid(spark, small, measures)
    rows = []
    for n, (df, _) in large.items():
        train, test = D.split_even_odd(df)
        for label, (name, mode, options) in measures.items():
            began = time.time()
            rows.append((n, label, D.nn1_accuracy(test, train, name, mode, **options).first()["accuracy"], time.time() - began))
    return out.unionByName(spark.createDataFrame(rows, out.schema)) if rows else out


def accuracy_summary(name: str, scores: DataFrame, baseline: str, side: str = "") -> DataFrame:
    """As `summary`, with mean accuracy and, per method, its time as a multiple of the baseline's."""
    scores = scores.persist()
    took = {r["method"]: r["s"] for r in scores.groupBy("method").agg(F.sum("seconds").alias("s")).collect()}  # a row per method
    ratio = scores.sparkSession.createDataFrame([(name, m, "all", None, None, None, None, "runtime_ratio", s / max(took[baseline], 1e-9)) for m, s in took.items()], SCHEMA)
    out = summary(name, scores.select("dataset", "method", "score"), baseline).unionByName(ratio)
    return out.withColumn("metric", F.concat(F.when(F.col("metric") == "rand_index", F.lit("accuracy")).when(F.col("metric") == "mean_rand_index", F.lit("mean_accuracy")).otherwise(F.col("metric")), F.lit(side)))


@query("w05")
def w05(spark, d, names=None, sample=SAMPLE):
    """1-NN accuracy of both sliding distances against Euclid, with and without downsampling."""
    measures = {"euclid": ("euclid", "joint", {}), "sliding_joint": ("sliding", "joint", {}), "sliding_split": ("sliding", "split", {})}
    full = accuracy_summary("w05", nn1_scores(spark, d, names, measures), "euclid")
    return full.unionByName(accuracy_summary("w05", nn1_scores(spark, d, names, measures, sample), "euclid", "_downsampled"))


@query("w06")
def w06(spark, d, names=None, sample=None):
    """The fourteen elastic rows against joint sliding, on whole datasets; `sample` (as SAMPLE) downsamples them."""
    measures = {"sliding_joint": ("sliding", "joint", {})} | {f"{m}_{mode}_{o.get('band_pct', o.get('c', o.get('lam')))}": (m, mode, o) for m, mode, o in ELASTIC_ROWS}
    return accuracy_summary("w06", nn1_scores(spark, d, names, measures, sample), "sliding_joint")


def event_pair(spark: SparkSession, d: str, length: int, channels: int) -> np.ndarray:
    """(2, channels, length): the events of even and of odd ids as two series. Channels are groups of users, points equal
    parts of the whole time, values the sums of what falls there; the engine sums, the driver gets the cells in use."""
    events = load(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "value").dropna()
    first, last = events.agg(F.min("at"), F.max("at")).first()
    out = np.zeros((2, channels, length))
    if first is None:
        return out
    t = F.floor((F.col("at") - first) / (last - first + 1) * length).cast("int")
    cells = events.groupBy(F.pmod("event_id", F.lit(2)).alias("side"), F.pmod("user_id", F.lit(channels)).alias("channel"), F.least(t, F.lit(length - 1)).alias("t")).agg(F.sum("value").alias("value"))
    side, channel, t, value = (np.asarray(x.combine_chunks()) for x in cells.toArrow().columns)  # at most 2 x channels x length rows
    out[side, channel, t] = value
    return out


@query("w07")
def w07(spark, d, lengths=(64, 256, 1024, 8192), channels=(5, 50, 1500), base=(1024, 50), limit=20.0):
    """One pair of `events`: joint sliding against move-split-merge split, length and channels varied; with the work each
    takes (points transformed, cells filled). A measure beyond `limit` seconds by its last point's time is left out."""
    rows = []
    for points in ([(x, base[1]) for x in lengths], [(base[0], c) for c in channels]):
        rate = 0.0
        for length, c in points:
            a, b = K.znorm(event_pair(spark, d, length, c))[:, None]
            value = measure(lambda a=a, b=b: K.sliding(a, b))
            rows += [("w07", "sliding_joint", "events", 1, length, c, 0, m, v) for m, v in (("seconds", value), ("points", float(2 * c * K.padded(length))))]
            cells = float(length * length * c)
            value = measure(lambda a=a, b=b: K.elastic("msm", a, b, False, c=1.0)) if rate * cells <= limit else None
            rate = value / cells if value else rate
            rows += [("w07", "msm_split", "events", 1, length, c, 0, m, v) for m, v in (("seconds", value), ("cells", cells))]
    return table(spark, rows)


@query("w08")
def w08(spark, d, names=None, seeds=SEEDS, **o):
    """The design grid: distance and centroid joint or split."""
    return summary("w08", rand_scores(spark, d, names, ["sum_joint", "sum_joint_split", "sum_split_joint", "sum_split_split"], seeds, **o), "sum_joint_split")


@query("w09")
def w09(spark, d, names=None, seeds=SEEDS, **o):
    """Nine combinations of normalising members and centroids."""
    return summary("w09", rand_scores(spark, d, names, [f"sum_{m}/{c}" for m in ("joint", "split", "none") for c in ("joint", "split", "none")], seeds, **o), "sum_joint/joint")


@query("w10")
def w10(spark, d, names=None, seeds=SEEDS, **o):
    """Methods that scale, against multichannel k-means."""
    return summary("w10", rand_scores(spark, d, names, SCALABLE, seeds, **o), "kmeans")


@query("w11")
def w11(spark, d, names=None, seeds=SEEDS, **o):
    """The feature pipeline, compared on the datasets it completes, whole and downsampled."""
    methods = ["sum_joint", "eigen_joint_split", "features", "features_hierarchical"]
    full = summary("w11", rand_scores(spark, d, names, methods, seeds, **o), "sum_joint")
    less = summary("w11", rand_scores(spark, d, names, methods, seeds, SAMPLE, **o), "sum_joint")
    return full.unionByName(less.withColumn("metric", F.concat("metric", F.lit("_downsampled"))))


@query("w12")
def w12(spark, d, names=None, seeds=SEEDS, sample=SAMPLE, **o):
    """Methods that do not scale, on downsampled data."""
    return summary("w12", rand_scores(spark, d, names, ["sum_joint", *PAIRWISE], seeds, sample, **o), "sum_joint")


@query("w13")
def w13(spark, d, names=None, seeds=SEEDS, **o):
    """Small learned representations, and fixed ones in the place of pre-trained models."""
    return summary("w13", rand_scores(spark, d, names, ["sum_joint", *LEARNED, *REPRESENTED], seeds, **o), "sum_joint")


@query("w14")
def w14(spark, d, names=None, seeds=range(5), groups=(SCALABLE, PAIRWISE, LEARNED, REPRESENTED), **o):
    """Mean Rand index against the seconds of all runs, by group of methods, and the methods that no other beats in both."""
    names = smallest(spark, d, 8) if names is None else names
    every = [m for g in groups for m in g]
    found = runs(spark, d, names, every, seeds, **o).filter("score is not null").groupBy("method").agg(F.avg("score").alias("score"), F.sum("seconds").alias("seconds")).collect()  # a row per method
    best = {r["method"] for r in stats.pareto(spark.createDataFrame(found, "method string, score double, seconds double")).collect()}
    base = next((r["seconds"] for r in found if r["method"] == "sum_joint"), None)
    rows = [("w14", r["method"], "all", None, None, None, None, m, v) for r in found for m, v in (("rand_index", r["score"]), ("seconds", r["seconds"]), ("runtime_ratio", r["seconds"] / base if base else None), ("on_frontier", float(r["method"] in best)))]
    return table(spark, rows)


@query("w15")
def w15(spark, d, counts=(100, 300), length=256, channels=10, timeout=60, **o):
    """Clustering time, count varied, several channels."""
    return sweep(spark, "w15", [(n, length, channels) for n in counts], {"sum_joint": _clusterer(SUM), "eigen_joint_split": _clusterer(EIGEN), "kmeans": _clusterer(KM)}, timeout=timeout, **o)


@query("w16")
def w16(spark, d, counts=(100, 300, 1000), length=256, timeout=30, **o):
    """Clustering time, count varied, one channel, without sampling."""
    return sweep(spark, "w16", [(n, length, 1) for n in counts], {"sum": _clusterer(SUM), "eigen": _clusterer(EIGEN), "msm_subgradient": _clusterer(M.SubgradientMSM(), 2)}, timeout=timeout, **o)


@query("w17")
def w17(spark, d, lengths=(64, 256, 1024), n=100, channels=5, timeout=60, **o):
    """Clustering time, length varied: the eigenvector's grows with the cube."""
    return sweep(spark, "w17", [(n, x, channels) for x in lengths], {"sum_joint": _clusterer(SUM, 3), "eigen_joint_split": _clusterer(EIGEN, 3)}, timeout=timeout, **o)


@query("w18")
def w18(spark, d, channels=(5, 20, 50), n=100, length=128, timeout=60, **o):
    """Clustering time, channels varied."""
    return sweep(spark, "w18", [(n, length, c) for c in channels], {"sum_joint": _clusterer(SUM, 5), "eigen_joint_split": _clusterer(EIGEN, 5)}, timeout=timeout, **o)


def one_channel(spark: SparkSession, d: str) -> list[str]:
    small, large = suite(spark, d)
    return [n for n, s in small.items() if s.x.shape[1] == 1] + [n for n in large if n.startswith(("part_", "customer_", "document_", "embeddings_label"))]


@query("w19")
def w19(spark, d, names=None, seeds=SEEDS, sample=SAMPLE, **o):
    """One-channel comparison against k-means; on downsampled data, as the medoid method takes part."""
    names = one_channel(spark, d) if names is None else list(names)
    methods = ["kmeans", "sum_joint", "eigen_joint_split", "pam_dtw_joint", "graph", "barycentre", "fractional", "spectral", "msm_subgradient"]
    return summary("w19", rand_scores(spark, d, names, methods, seeds, sample, **o), "kmeans")


@query("w20")
def w20(spark, d, lengths=(64, 256, 1024), n=60, timeout=30, **o):
    """One-channel clustering time, length varied; the subgradient method stops first."""
    return sweep(spark, "w20", [(n, x, 1) for x in lengths], {"sum": _clusterer(SUM, 3), "eigen": _clusterer(EIGEN, 3), "msm_subgradient": _clusterer(M.SubgradientMSM(), 2)}, timeout=timeout, **o)

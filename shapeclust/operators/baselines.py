"""Clustering baselines that are not one additive scan per iteration.

Each has fit(df) -> DataFrame (series_id, cluster, ...). Those of quadratic cost refuse inputs beyond a stated bound.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.ml.feature import DCT, PCA
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs
from ..functions import kernels as K
from ..sources.tables import materialise
from .distance import all_pairs, pair_distances
from .preprocess import check_shape, to_numpy


def distance_table(df: DataFrame, name: str = "dtw", mode: str = "joint", max_pairs: int = 2_000_000, **options) -> DataFrame:
    """(a, b, dist) for all ordered pairs a <> b."""
    half = pair_distances(all_pairs(df, max_pairs=max_pairs), name, mode, **options).select(F.col("id_a").alias("a"), F.col("id_b").alias("b"), F.round("dist", 9).alias("dist"))
    return half.union(half.select(F.col("b").alias("a"), F.col("a").alias("b"), "dist"))


def pam_build(table: DataFrame, ids: DataFrame, k: int) -> list[int]:
    """Greedy medoids of a table without self pairs."""
    full = table.union(ids.select(F.col("series_id").alias("a"), F.col("series_id").alias("b"), F.lit(0.0).alias("dist"))).persist()
    try:
        return greedy_medoids(full, k)
    finally:
        full.unpersist()


def greedy_medoids(full: DataFrame, k: int) -> list[int]:
    """Each time the id (ties: the least) whose addition lowers the total distance most."""
    medoids: list[int] = []
    for _ in range(k):
        if medoids:
            near = full.filter(F.col("b").isin(medoids)).groupBy("a").agg(F.min("dist").alias("d"))
            cost = full.join(near, "a").groupBy("b").agg(F.round(F.sum(F.least("dist", "d")), 6).alias("c")).filter(~F.col("b").isin(medoids))
        else:
            cost = full.groupBy("b").agg(F.round(F.sum("dist"), 6).alias("c"))
        best = cost.orderBy("c", "b").first()
        if best is None:
            break
        medoids.append(best["b"])
    return medoids


@dataclass
class Medoids:
    """PAM: greedy build, then the best improving swap until none."""

    k: int
    distance: str = "dtw"
    mode: str = "joint"
    band_pct: float = 100
    max_pairs: int = 2_000_000
    max_swaps: int = 100

    def fit(self, df: DataFrame) -> DataFrame:
        options = {} if self.distance in ("euclid", "sliding") else {"band_pct": self.band_pct}
        table, ids = distance_table(df, self.distance, self.mode, self.max_pairs, **options), df.select("series_id")
        full = materialise(table.union(ids.select(F.col("series_id").alias("a"), F.col("series_id").alias("b"), F.lit(0.0).alias("dist"))))
        medoids = greedy_medoids(full, self.k)
        for _ in range(self.max_swaps):
            swap = best_swap(full, medoids)
            if swap is None:
                break
            medoids[medoids.index(swap[0])] = swap[1]
        self.medoids = sorted(medoids)
        return assign_medoids(full, self.medoids)


def assign_medoids(full: DataFrame, medoids: list[int]) -> DataFrame:
    """(series_id, cluster, medoid, dist): the nearest medoid, ties to the least id."""
    order = {m: i for i, m in enumerate(medoids)}
    number = F.create_map(*[F.lit(x) for m, i in order.items() for x in (m, i)])
    best = full.filter(F.col("b").isin(medoids)).groupBy("a").agg(F.min(F.struct("dist", "b")).alias("x"))
    return best.select(F.col("a").alias("series_id"), number[F.col("x.b")].alias("cluster"), F.col("x.b").alias("medoid"), F.col("x.dist").alias("dist"))


def best_swap(full: DataFrame, medoids: list[int]) -> tuple[int, int] | None:
    """(out, in) that lowers the total most, from one pass: for each candidate and medoid, what every series would pay."""
    own = Window.partitionBy("a").orderBy("dist", "b")
    near = full.filter(F.col("b").isin(medoids)).withColumn("r", F.row_number().over(own)).groupBy("a").agg(F.max(F.when(F.col("r") == 1, F.col("b"))).alias("m"), F.max(F.when(F.col("r") == 1, F.col("dist"))).alias("d1"), F.coalesce(F.max(F.when(F.col("r") == 2, F.col("dist"))), F.lit(float("inf"))).alias("d2"))
    tried = full.filter(~F.col("b").isin(medoids)).join(near, "a").withColumn("out", F.explode(F.array(*[F.lit(m) for m in medoids])))
    pay = F.least("dist", F.when(F.col("m") == F.col("out"), F.col("d2")).otherwise(F.col("d1"))) - F.col("d1")
    best = tried.groupBy("out", "b").agg(F.round(F.sum(pay), 6).alias("delta")).orderBy("delta", "out", "b").first()
    return (best["out"], best["b"]) if best is not None and best["delta"] < 0 else None


def series_features(df: DataFrame) -> DataFrame:
    """(series_id, features): per channel mean, deviation, least, greatest, first-difference energy, lag-1 autocorrelation,
    mean crossings; and the correlation of every pair of channels. All inside the engine."""
    d, length = check_shape(df)
    cols = []
    for i in range(d):
        row = F.get("channels", F.lit(i))
        m, s = exprs.mean(row), exprs.deviation(row)
        step = F.zip_with(F.slice(row, 2, length - 1), F.slice(row, 1, length - 1), lambda b, a: b - a)
        centred = exprs.centre_row(row)
        lag1 = exprs.dot(F.slice(centred, 2, length - 1), F.slice(centred, 1, length - 1))
        crossing = exprs.total(F.zip_with(F.slice(centred, 2, length - 1), F.slice(centred, 1, length - 1), lambda b, a: F.when(a * b < 0, 1.0).otherwise(0.0)))
        cols += [m, s, F.array_min(row), F.array_max(row), exprs.dot(step, step), F.when(s > 1e-12, lag1 / (s * s * length)).otherwise(0.0), crossing]
    for i in range(d):
        for j in range(i + 1, d):
            a, b = F.get("channels", F.lit(i)), F.get("channels", F.lit(j))
            scale = exprs.deviation(a) * exprs.deviation(b)
            cols.append(F.when(scale > 1e-12, (exprs.dot(a, b) / length - exprs.mean(a) * exprs.mean(b)) / scale).otherwise(0.0))
    return df.select("series_id", F.array(*cols).alias("features"))


def vector_kmeans(df: DataFrame, k: int, seed: int = 0, rounds: int = 20, init: str = "hash") -> DataFrame:
    """(series_id, cluster): the engine's own k-means on rows (series_id, x array<double>)."""
    from .cluster import ShapeClusterer
    from .methods import LockstepKMeans

    one = df.select("series_id", F.array("x").alias("channels"))
    return ShapeClusterer(k, LockstepKMeans(), max_iter=rounds, init=init, seed=seed, early_stop=init != "linear").fit(one).transform(one).select("series_id", "cluster")


def moments(df: DataFrame, column: str = "x") -> tuple[int, np.ndarray, np.ndarray]:
    """(rows, mean, covariance) of short arrays, from additive sums of each task: first for the mean, then around it."""

    def added(rows):
        parts = rows.select(F.posexplode("acc").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect()  # a value per cell
        return np.array([r["v"] for r in sorted(parts, key=lambda r: r["i"])])

    def run(batches: Iterator[pa.RecordBatch], mean) -> Iterator[pa.RecordBatch]:
        acc = None
        for b in batches:
            if b.num_rows:
                x = np.asarray(b.column(0).flatten(), dtype=np.float64).reshape(b.num_rows, -1)
                new = np.append(x.sum(axis=0), len(x)) if mean is None else ((x - mean).T @ (x - mean)).ravel()
                acc = new if acc is None else acc + new
        if acc is not None:
            yield pa.RecordBatch.from_arrays([pa.array([acc], pa.list_(pa.float64()))], names=["acc"])

    sums = added(df.select(column).mapInArrow(lambda b: run(b, None), "acc array<double>"))
    if not len(sums):
        return 0, np.zeros(0), np.zeros((0, 0))
    n, mean = int(sums[-1]), sums[:-1] / sums[-1]
    return n, mean, added(df.select(column).mapInArrow(lambda b: run(b, mean), "acc array<double>")).reshape(len(mean), -1) / n


def varied_features(mean: np.ndarray, cov: np.ndarray, most: int, alike: float = 0.95) -> list[int]:
    """The features of largest relative spread, without constant ones and without those that correlate above `alike` with
    one chosen before."""
    std = np.sqrt(np.maximum(np.diag(cov), 0))
    chosen: list[int] = []
    for i in sorted(np.flatnonzero(std > 1e-6).tolist(), key=lambda i: (-std[i] / (abs(mean[i]) + 1e-9), i)):
        if len(chosen) < most and all(abs(cov[i, j]) <= alike * std[i] * std[j] for j in chosen):
            chosen.append(i)
    return sorted(chosen)


def scaled_features(features: DataFrame, mean: np.ndarray, std: np.ndarray, chosen: list[int]) -> DataFrame:
    """(series_id, x): the chosen entries of `features`, z-scored."""
    return features.select("series_id", F.array(*[(F.get("features", F.lit(i)) - float(mean[i])) / float(std[i]) for i in chosen]).alias("x"))


def ward(centres: np.ndarray, weight: np.ndarray, k: int) -> np.ndarray:
    """Cluster numbers of weighted points by Ward's agglomeration down to k; for few points (cubic)."""
    own, c, w = np.arange(len(centres)), centres.astype(np.float64).copy(), weight.astype(np.float64).copy()
    live = list(range(len(centres)))
    while len(live) > k:
        p, m = c[live], w[live]
        cost = ((p[:, None] - p[None]) ** 2).sum(axis=2) * (m[:, None] * m[None] / (m[:, None] + m[None]))
        cost[np.tril_indices(len(live))] = np.inf
        i, j = (live[x] for x in np.unravel_index(cost.argmin(), cost.shape))
        c[i], w[i] = (w[i] * c[i] + w[j] * c[j]) / (w[i] + w[j]), w[i] + w[j]
        own[own == j] = i
        live.remove(j)
    return np.unique(own, return_inverse=True)[1]


@dataclass
class FeaturePipeline:
    """Automatic features: statistics within and between channels, the most varied and least redundant of them, scaled; then
    k-means, or ('hierarchical') Ward's agglomeration of at most `micro` k-means centres with their weights."""

    k: int
    top_features: int = 20
    seed: int = 0
    linkage: str = "kmeans"
    micro: int = 100
    rounds: int = 20
    init: str = "hash"

    def fit(self, df: DataFrame) -> DataFrame:
        f = series_features(df)
        n, mean, cov = moments(f, "features")
        if not n:
            return df.select("series_id", F.lit(0).alias("cluster"))
        x = scaled_features(f, mean, np.sqrt(np.maximum(np.diag(cov), 0)), varied_features(mean, cov, self.top_features))
        if self.linkage != "hierarchical":
            return vector_kmeans(x, self.k, self.seed, self.rounds, self.init)
        x = x.persist()
        fine = vector_kmeans(x, min(n, max(self.k, self.micro)), self.seed, self.rounds, self.init)
        rows = x.join(fine, "series_id").select("cluster", F.posexplode("x").alias("i", "v")).groupBy("cluster", "i").agg(F.avg("v").alias("v"), F.count(F.lit(1)).alias("n")).orderBy("cluster", "i").collect()  # micro * features values
        names = sorted({r["cluster"] for r in rows})
        merged = ward(np.array([r["v"] for r in rows]).reshape(len(names), -1), np.array([r["n"] for r in rows]).reshape(len(names), -1)[:, 0], self.k)
        x.unpersist()
        return fine.select("series_id", F.create_map(*[F.lit(int(v)) for c, m in zip(names, merged, strict=True) for v in (c, m)])[F.col("cluster")].alias("cluster"))


#: Series that a map from series to vectors takes at once.
FEATURED_ROWS = 128


@dataclass
class RepresentationKMeans:
    """k-means on a vector per series: 'dct' or 'pca' in the engine, 'dilated' random dilated convolutions, or any function
    from (n, channels, length) to (n, p). Stand-ins for learned and pre-trained representations, which need libraries and
    weights that are not here."""

    k: int
    featurizer: object = "dct"
    size: int = 32
    seed: int = 0
    rounds: int = 20
    init: str = "hash"

    def vectors(self, df: DataFrame) -> DataFrame:
        if self.featurizer in ("dct", "pca"):
            v = df.select("series_id", array_to_vector(F.flatten("channels")).alias("raw"))
            if self.featurizer == "dct":
                out = DCT(inputCol="raw", outputCol="d").transform(v).select("series_id", F.slice(vector_to_array("d"), 1, self.size).alias("x"))
                return out
            n = v.select(F.size(vector_to_array("raw")).alias("n")).first()["n"]
            return PCA(k=min(self.size, n), inputCol="raw", outputCol="v").fit(v).transform(v).select("series_id", vector_to_array("v").alias("x"))
        f = self.featurizer if callable(self.featurizer) else random_convolutions(self.size, self.seed)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for at in range(0, whole.num_rows, FEATURED_ROWS):  # a row's intermediate values are many times its own
                    b = whole.slice(at, FEATURED_ROWS)
                    yield pa.RecordBatch.from_arrays([b.column(0), pa.array(list(np.asarray(f(to_numpy(b.column(1))), dtype=np.float64)), pa.list_(pa.float64()))], names=["series_id", "x"])

        return df.select("series_id", "channels").mapInArrow(run, "series_id bigint, x array<double>")

    def fit(self, df: DataFrame) -> DataFrame:
        return vector_kmeans(self.vectors(df), self.k, self.seed, self.rounds, self.init)


def random_convolutions(count: int, seed: int):
    """Random dilated kernels over all channels; each gives its maximum and its share of positive values."""

    def f(x: np.ndarray) -> np.ndarray:
        rng, (n, d, length) = np.random.default_rng(seed), x.shape
        kernels = []
        for _ in range(count):
            size = int(rng.choice([3, 5, 7]))
            gap = int(2 ** rng.uniform(0, max(0.0, np.log2(max(1, (length - 1) / (size - 1))))))
            w, bias = rng.normal(size=(d, size)), rng.uniform(-1, 1)
            kernels.append((gap, w - w.mean(axis=1, keepdims=True), bias))
        out, rows = np.empty((n, 2 * count)), max(1, (1 << 15) // max(1, d * length))  # of series, that stay in the cache
        for a in range(0, n, rows):
            part, to = np.asarray(x[a : a + rows]), out[a : a + rows]
            for i, (gap, w, bias) in enumerate(kernels):
                wide = length - gap * (w.shape[1] - 1)
                y = np.zeros((len(to), max(1, wide)))
                if wide > 0:
                    for t in range(w.shape[1]):
                        late = part[:, :, t * gap : t * gap + wide]
                        y += late[:, 0] * w[0, t] if d == 1 else np.einsum("ndl,d->nl", late, w[:, t])
                    y += bias
                y.max(axis=1, out=to[:, 2 * i])
                to[:, 2 * i + 1] = np.count_nonzero(y > 0, axis=1) / y.shape[1]
        return out

    return f


@dataclass
class LearnedKMeans:
    """A small learned representation (see `learned`), trained on the driver with a bounded sample of the series (those of
    least hashed id), applied to every series by a map, scaled, then k-means."""

    k: int
    kind: str = "clustering_autoencoder"
    seed: int = 0
    rounds: int = 20
    init: str = "hash"

    def fit(self, df: DataFrame) -> DataFrame:
        from . import learned

        bounded = df.select("series_id", "channels").orderBy(F.xxhash64("series_id"), "series_id").limit(learned.MOST).toArrow()
        if not bounded.num_rows:
            return df.select("series_id", F.lit(0).alias("cluster"))
        f = learned.fit(self.kind, np.asarray(bounded.column(0)), to_numpy(bounded.column(1).combine_chunks()), self.k, self.seed)
        v = RepresentationKMeans(self.k, f).vectors(df)
        _, mean, cov = moments(v)
        std = np.sqrt(np.diag(cov))
        return vector_kmeans(v.select("series_id", F.array(*[(F.get("x", F.lit(i)) - float(m)) / float(s if s > 1e-9 else 1) for i, (m, s) in enumerate(zip(mean, std, strict=True))]).alias("x")), self.k, self.seed, self.rounds, self.init)


@dataclass
class FuzzyFeatureWeighted:
    """Fuzzy memberships over weighted features; features that vary less inside clusters weigh more. An interpretation:
    the text gives no formulas. The rounds run on a features table of a few doubles per series."""

    k: int
    m: float = 2.0
    rounds: int = 15
    seed: int = 0

    def fit(self, df: DataFrame) -> DataFrame:
        f = series_features(df)
        n, mean, cov = moments(f, "features")
        if not n:
            return df.select("series_id", F.lit(0).alias("cluster"), F.array().cast("array<double>").alias("memberships"))
        std = np.sqrt(np.maximum(np.diag(cov), 0))
        x = scaled_features(f, mean, std, np.flatnonzero(std > 1e-6).tolist())  # a constant feature tells nothing apart
        mixed = F.pmod(F.pmod("series_id", F.lit(1_000_003)) * 7919 + self.seed * 104_729, F.lit(1_000_003))
        centres = np.array([r["x"] for r in x.orderBy(mixed, "series_id").limit(self.k).collect()])
        weights = np.ones(centres.shape[1]) / max(1, centres.shape[1])
        for _ in range(self.rounds):
            centres, weights = self._step(x, centres, weights)
        return self.memberships(x, centres, weights)

    def _degrees(self, x, centres, weights):
        d = (((x[:, None] - centres[None]) ** 2) * weights).sum(axis=2) + 1e-12
        u = d ** (-1 / (self.m - 1))
        return u / u.sum(axis=1, keepdims=True)

    def _step(self, f, centres, weights):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            acc = np.zeros((len(centres), 2 * len(weights) + 1))
            for b in batches:
                if b.num_rows:
                    x = np.asarray(b.column(1).flatten()).reshape(-1, len(weights))
                    u = self._degrees(x, centres, weights) ** self.m
                    acc += np.concatenate([u.T @ x, np.einsum("nk,nkp->kp", u, (x[:, None] - centres[None]) ** 2), u.sum(axis=0)[:, None]], axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(range(len(centres)), pa.int32()), pa.array(acc.tolist(), pa.list_(pa.float64()))], names=["cluster", "acc"])

        parts = f.mapInArrow(run, "cluster int, acc array<double>").select("cluster", F.posexplode("acc").alias("i", "v")).groupBy("cluster", "i").agg(F.sum("v").alias("v")).collect()
        acc, p = np.zeros((len(centres), 2 * len(weights) + 1)), len(weights)
        for r in parts:
            acc[r["cluster"], r["i"]] = r["v"]
        new = acc[:, :p] / np.maximum(acc[:, -1:], 1e-12)
        inside = 1 / (acc[:, p : 2 * p].sum(axis=0) + 1e-9)
        return new, inside / inside.sum()

    def memberships(self, f, centres, weights) -> DataFrame:
        """(series_id, cluster, memberships)"""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                if b.num_rows:
                    u = self._degrees(np.asarray(b.column(1).flatten()).reshape(-1, len(weights)), centres, weights)
                    yield pa.RecordBatch.from_arrays([b.column(0), pa.array(u.argmax(axis=1).astype(np.int32)), pa.array(u.tolist(), pa.list_(pa.float64()))], names=["series_id", "cluster", "memberships"])

        return f.mapInArrow(run, "series_id bigint, cluster int, memberships array<double>")


def sparse_precision(cov: np.ndarray, rho: float, rounds: int = 500, tol: float = 1e-7) -> np.ndarray:
    """Precision matrices (..., d, d) with an L1 penalty off the diagonal, by alternating directions until both copies
    agree; all matrices advance together. Up to two rows the optimum is known: the inverse with the shrunk covariance."""
    d = cov.shape[-1]
    if d <= 2:
        off = np.where(np.eye(d, dtype=bool), cov, np.sign(cov) * np.maximum(np.abs(cov) - rho, 0))
        return np.linalg.inv(off)
    z = np.broadcast_to(np.eye(d), cov.shape).copy()
    u, diagonal = np.zeros_like(z), np.eye(d, dtype=bool)
    for _ in range(rounds):
        w, q = np.linalg.eigh(z - u - cov)
        x = (q * ((w + np.sqrt(w**2 + 4)) / 2)[..., None, :]) @ np.swapaxes(q, -1, -2)
        new = np.where(diagonal, x + u, np.sign(x + u) * np.maximum(np.abs(x + u) - rho, 0))
        u = u + x - new
        moved, z = np.abs(new - z).max(initial=0.0), new
        if moved < tol and np.abs(x - z).max(initial=0.0) < tol:
            break
    return z


@dataclass
class MarkovField:
    """Sparse precision matrices of windows as features, then k-means. Cubic in the channels; refuses large inputs. An
    interpretation: the text names the method only."""

    k: int
    window: int = 20
    rho: float = 0.1
    max_series: int = 2000
    seed: int = 0
    rounds: int = 20
    init: str = "hash"

    def fit(self, df: DataFrame) -> DataFrame:
        if df.count() > self.max_series:
            raise ValueError("too many series for this method: downsample first")
        return RepresentationKMeans(self.k, self.features, seed=self.seed, rounds=self.rounds, init=self.init).fit(df)

    def features(self, x: np.ndarray) -> np.ndarray:
        """Upper triangles of the mean precision matrices of windows that overlap by half."""
        d, length = x.shape[1:]
        window = min(self.window, length)
        parts = np.lib.stride_tricks.sliding_window_view(x, window, axis=2)[:, :, :: max(1, self.window // 2)].transpose(0, 2, 1, 3)
        centred = parts - parts.mean(axis=-1, keepdims=True)
        cov = centred @ np.swapaxes(centred, -1, -2) / max(1, window - 1) + 1e-3 * np.eye(d)
        i, j = np.triu_indices(d)
        return sparse_precision(cov, self.rho).mean(axis=1)[:, i, j]


def plane(cov: np.ndarray) -> np.ndarray:
    """The two leading eigenvectors as rows, each with its largest component positive."""
    v = np.linalg.eigh(cov)[1][:, ::-1][:, :2].T
    return v * np.sign(v[np.arange(len(v)), np.abs(v).argmax(axis=1)])[:, None]


def graph_edges(df: DataFrame, length: int = 8, bins: int = 12) -> DataFrame:
    """(series_id, channel, src, dst, w): nodes are the rounded angles of subsequences in the plane of their two principal
    components, fitted over all series and channels; edges follow the order in time within a channel."""
    cut = F.transform(F.sequence(F.lit(1), F.size("row") - length + 1), lambda i: F.slice("row", i, length))
    sub = df.select("series_id", F.posexplode("channels").alias("channel", "row")).filter(F.size("row") >= length).select("series_id", "channel", F.posexplode(cut).alias("t", "s"))
    n, mean, cov = moments(sub, "s")
    axes = plane(cov) if n else np.zeros((2, length))
    x, y = (F.round(exprs.dot(F.col("s"), F.array(*map(F.lit, v.tolist()))) - float(v @ mean) if n else F.lit(0.0), 9) for v in axes)
    node = F.pmod(F.floor((F.atan2(y, x) / (2 * np.pi) + 0.5) * bins), F.lit(bins)).cast("int")
    nodes = sub.select("series_id", "channel", "t", node.alias("src"))
    steps = nodes.withColumn("dst", F.lead("src").over(Window.partitionBy("series_id", "channel").orderBy("t"))).filter("dst is not null")
    return steps.groupBy("series_id", "channel", "src", "dst").agg(F.count(F.lit(1)).alias("w"))


@dataclass
class SubsequenceGraph:
    """Edge weights of each series' path through the graphs of its channels and several subsequence lengths, as shares, then
    k-means. Lengths beyond the series' are left out; series without any edge are a group of their own weights, all zero."""

    k: int
    lengths: tuple[int, ...] = (8, 16)
    bins: int = 8
    seed: int = 0
    rounds: int = 20
    init: str = "hash"

    def fit(self, df: DataFrame) -> DataFrame:
        d, length = check_shape(df)
        lengths, size = [x for x in self.lengths if x < length], self.bins * self.bins
        parts = df.select("series_id", F.lit(-1).alias("i"), F.lit(0.0).alias("w"))
        for n, x in enumerate(lengths):
            parts = parts.union(graph_edges(df, x, self.bins).select("series_id", ((F.col("channel") * len(lengths) + n) * size + F.col("src") * self.bins + F.col("dst")).alias("i"), F.col("w").cast("double")))
        per = parts.groupBy("series_id").agg(F.map_from_entries(F.collect_list(F.struct("i", "w"))).alias("m"), F.sum("w").alias("s"))
        weights = F.transform(F.sequence(F.lit(0), F.lit(max(1, size * len(lengths) * d) - 1)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0.0)) / F.greatest("s", F.lit(1.0)))
        return vector_kmeans(per.select("series_id", weights.alias("x")), self.k, self.seed, self.rounds, self.init)


def registry(max_iter: int = 20, init: str = "hash") -> dict:
    """run(df, k, seed) -> (series_id, cluster) by name. With init='linear' every start is one that SQL can repeat, and
    exactly max_iter rounds are run."""
    from . import learned
    from . import methods as M
    from .cluster import ShapeClusterer

    def loop(method, **options):
        options = {"init": init, "early_stop": init != "linear"} | options
        return lambda df, k, seed: ShapeClusterer(k, method, max_iter=max_iter, seed=seed, force=True, **options).fit(df).transform(df).select("series_id", "cluster")

    def other(cls, **options):
        if cls is not FuzzyFeatureWeighted:
            options |= {"rounds": max_iter, "init": init}
        return lambda df, k, seed: cls(k, seed=seed, **options).fit(df).select("series_id", "cluster")

    return {
        "sum_joint": loop(M.SumCentroid()),
        "sum_joint_split": loop(M.SumCentroid("joint", "split")),
        "sum_split_joint": loop(M.SumCentroid("split", "joint")),
        "sum_split_split": loop(M.SumCentroid("split", "split")),
        **{f"sum_{m}/{c}": loop(M.SumCentroid(znorm_members=m, znorm_centroid=c)) for m in ("joint", "split", "none") for c in ("joint", "split", "none")},
        "kmeans": loop(M.LockstepKMeans()),
        "eigen_joint_split": loop(M.EigenCentroid()),
        "eigen_first_extension": loop(M.EigenCentroid("split")),
        "eigen_library_extension": loop(M.EigenCentroid(), init="members"),
        "spectral": loop(M.SpectralCentroid()),
        "barycentre": loop(M.Barycentre(band_pct=10)),
        "common_pca": loop(M.CommonPCA()),
        "fractional": loop(M.FractionalShape(band_pct=10)),
        "msm_subgradient": loop(M.SubgradientMSM()),
        "pam_dtw_joint": lambda df, k, seed: Medoids(k, band_pct=10).fit(df).select("series_id", "cluster"),
        "pam_dtw_split": lambda df, k, seed: Medoids(k, mode="split", band_pct=10).fit(df).select("series_id", "cluster"),
        "features": other(FeaturePipeline),
        "features_hierarchical": other(FeaturePipeline, linkage="hierarchical"),
        "fuzzy": other(FuzzyFeatureWeighted),
        "markov_field": other(MarkovField),
        "graph": other(SubsequenceGraph),
        "dct_kmeans": other(RepresentationKMeans),
        "dilated_kmeans": other(RepresentationKMeans, featurizer="dilated", size=50),
        "pca_kmeans": other(RepresentationKMeans, featurizer="pca", size=8),
        **{f"learned_{kind}": other(LearnedKMeans, kind=kind) for kind in learned.MODELS},
    }

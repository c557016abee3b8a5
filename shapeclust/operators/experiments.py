"""Comparisons of methods over many small datasets: one run (dataset, method, seed) is one unit of work.

A clustering of a few hundred series is over sooner than a Spark job has started, so the suite is not clustered dataset by
dataset: the datasets that fit a bound travel once to every worker, and tasks take runs, the longest first. Larger datasets
are clustered by the distributed clusterer, one after another.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..sources import dense
from ..sources.synth import planted_values
from . import distance as D
from . import local, metrics
from .preprocess import to_numpy

#: Bytes of all datasets that are sent to every worker.
MOST_BYTES = 128 << 20


@dataclass
class Small:
    """One dataset in memory: z-scored series (n, channels, length), their ids, labels as numbers, and its classes."""

    name: str
    ids: np.ndarray
    x: np.ndarray
    labels: np.ndarray
    k: int


class Stored(Small):
    """A dataset in the files of `dense.store`: workers map it into memory when they get it."""

    def __init__(self, name: str, path: str, column: int, k: int):
        self.opened = name, path, column, k
        labels = np.load(f"{path}.labels.npy", mmap_mode="r")[:, column]
        ids, x = np.load(f"{path}.ids.npy", mmap_mode="r"), np.load(f"{path}.x.npy", mmap_mode="r")
        self.whole = not len(labels) or labels.min() >= 0
        if not self.whole:  # only labelled series belong to a dataset
            kept = np.flatnonzero(labels >= 0)
            ids, x, labels = ids[kept], x[kept], labels[kept]
        super().__init__(name, np.asarray(ids), x.view(np.ndarray), np.asarray(labels), k)

    def __reduce__(self):
        return Stored, self.opened


def store(spark: SparkSession, sf_dir: str, suite: list) -> dict[str, Small]:
    """All datasets: views in files, each once, the views side by side; planted ones in memory, smallest first."""
    folder, views = dense.shared_folder(spark), {}
    for s in suite:
        if s.view:
            views.setdefault(s.view, []).append(s)
    with ThreadPoolExecutor(4) as pool:
        stored = {v: pool.submit(inheritable_thread_target(spark)(dense.store), spark, sf_dir, v, [s.labels(spark, sf_dir) for s in of], folder) for v, of in views.items()}
        paths = {v: f.result() for v, f in stored.items()}
    out = {}
    for s in suite:
        if s.view:
            out[s.name] = Stored(s.name, paths[s.view], views[s.view].index(s), s.k)
        else:
            x, labels = planted_values(k=s.k, **dict(s.options))
            out[s.name] = Small(s.name, np.arange(len(x)), K.znorm(x), labels, s.k)
    return {n: s for n, s in sorted(out.items(), key=lambda e: (e[1].x.size, e[0])) if len(s.ids)}


def gather(spark: SparkSession, frames: dict[str, tuple[DataFrame, int]], most: int = MOST_BYTES) -> tuple[dict[str, Small], list[str]]:
    """The datasets (series_id, channels, label) that fit the bound together, smallest first, and the names of the others.
    Sizes are counted by one job before anything is fetched by another."""
    if not frames:
        return {}, []
    whole = None
    for name, (df, _) in frames.items():
        one = df.select(F.lit(name).alias("dataset"), F.col("series_id").cast("bigint").alias("series_id"), "channels", F.col("label").cast("string").alias("label"))
        whole = one if whole is None else whole.unionByName(one)
    whole = whole.persist()
    try:
        counted = whole.groupBy("dataset").agg(F.sum(F.size("channels") * F.size(F.get("channels", F.lit(0))) * 8).alias("bytes")).collect()  # a row per dataset
        size, total, chosen = {r["dataset"]: r["bytes"] for r in counted}, 0, []
        for name in sorted(frames, key=lambda n: (size.get(n, 0), n)):
            if total + size.get(name, 0) <= most:
                chosen.append(name)
                total += size.get(name, 0)
        table = whole.filter(F.col("dataset").isin(chosen)).toArrow()  # at most `most` bytes of values
    finally:
        whole.unpersist()
    out, of = {}, np.array(table.column("dataset").to_pylist())
    for name in chosen:
        mine = table.take(pa.array(np.flatnonzero(of == name)))
        if mine.num_rows:
            mine = mine.take(pa.array(np.argsort(np.asarray(mine.column("series_id")))))
            out[name] = Small(name, np.asarray(mine.column("series_id")), to_numpy(mine.column("channels").combine_chunks()), np.unique(np.array(mine.column("label").to_pylist()), return_inverse=True)[1], frames[name][1])
    return out, [n for n in frames if n not in chosen]


def downsampled(s: Small, series: int = 500, channels: int = 15, points: int = 500, seed: int = 0) -> Small:
    """At most so many series (each class by its share, one at least, least hash first), channels (a seeded choice) and
    points (polyphase): each only beyond its limit."""
    from .cluster import mix_ids

    x, ids, labels = s.x, s.ids, s.labels
    if len(ids) > series:
        hashed, kept = mix_ids(ids, seed), []
        for c in np.unique(labels):
            mine = np.flatnonzero(labels == c)
            kept += mine[np.argsort(hashed[mine], kind="stable")][: max(1, round(len(mine) * series / len(ids)))].tolist()
        kept = np.sort(kept)
        x, ids, labels = x[kept], ids[kept], labels[kept]
    if x.shape[1] > channels:
        x = x[:, np.sort(np.random.default_rng(seed).permutation(x.shape[1])[:channels])]
    if x.shape[2] > points:
        x = np.array([[K.resample_polyphase(c, points, x.shape[2])[:points] for c in row] for row in x])
    return Small(s.name, ids, K.znorm(x), labels, s.k)


def rand_of(own: np.ndarray, label: np.ndarray) -> float:
    """Rand index from the contingency table."""
    cells = np.unique(np.stack([own, label]), axis=1, return_counts=True)[1].astype(np.float64)
    pairs = lambda c: (c * (c - 1) / 2).sum()
    a, b, t = (pairs(np.unique(v, return_counts=True)[1].astype(np.float64)) for v in (own, label, np.zeros(len(own))))
    return float((t + 2 * pairs(cells) - a - b) / t) if t else 1.0


def expected(s: Small, method: str) -> float:
    """About the seconds of one run on one core, from runs seen; it only decides which runs start first."""
    n, d, _ = s.x.shape
    if method.startswith("pam"):
        value = 4e-8 * n
    elif method.startswith("msm"):
        value = 6e-5 + 1e-5 * s.k
    elif method.startswith(("bary", "frac")):
        value = 1e-5 + 8e-7 * s.k
    elif method.startswith("markov"):  # more than two channels take rounds of decompositions
        value = 4e-5 if d > 2 else 1e-6
    elif method.startswith(("sum", "eigen", "spectral")):
        value = 3e-7 + 6e-8 * s.k
    else:
        value = 4e-7
    return value * s.x.size + (0.4 if method.startswith("learned") else 0.0)


_RUNS = "dataset string, method string, seed int, score double, seconds double, error string"


def run_grid(spark: SparkSession, data: dict[str, Small], methods: list[str], seeds, max_iter: int = 20) -> DataFrame:
    """(dataset, method, seed, score, seconds, error) of every run; the score is the Rand index, null where a method refuses
    the data. Methods that do not depend on the seed run once and count for all seeds, methods that do the same to one channel
    once for all of them."""
    shared = spark.sparkContext.broadcast(data)
    stand = {(n, m): local.stand_in(m, data[n].x.shape[1]) for n in data for m in methods}
    for_all = {}
    for (n, m), run_as in stand.items():
        for_all.setdefault((n, run_as), []).append(m)
    jobs = sorted(((n, m, int(s)) for n, m in for_all for s in (list(seeds)[:1] if m in local.SEEDLESS else seeds)), key=lambda j: -expected(data[j[0]], j[1]))
    slots = max(1, spark.sparkContext.defaultParallelism * 16)
    every = list(seeds)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = local.registry(max_iter)
        for b in parts:
            for name, method, seed in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                s, began, score, error = shared.value[name], time.time(), None, None
                try:
                    score = rand_of(known[method](s.ids, s.x, s.k, seed), s.labels)
                except ValueError as e:
                    error = str(e)
                took = time.time() - began
                rows = [(name, m, x, score, took, error) for m in for_all[name, method] for x in (every if method in local.SEEDLESS else [seed])]
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.string(), pa.int32(), pa.float64(), pa.float64(), pa.string()), strict=True)], names=["dataset", "method", "seed", "score", "seconds", "error"])

    groups = {}
    for n, m, s in jobs:  # runs that share their vectors stay together
        groups.setdefault((n, m) if m in local.FEATURED else (n, m, s), []).append((n, m, s))
    listed = spark.createDataFrame([(*j, i % slots) for i, g in enumerate(groups.values()) for j in g], "dataset string, method string, seed int, slot int")
    return listed.repartitionByRange(slots, "slot").sortWithinPartitions("method", "dataset", "seed").select("dataset", "method", "seed").mapInArrow(run, _RUNS)


def nearest_grid(spark: SparkSession, data: dict[str, Small], measures: dict[str, tuple[str, str, dict]]) -> DataFrame:
    """(dataset, method, score, seconds): 1-NN accuracy of odd ids against even ones; ties go to the lower id. A task takes a
    block of odd ids; measures that are the same for one channel, and labels of the same series, share their search."""
    shared, every, shares = spark.sparkContext.broadcast(data), {}, {}
    for n, s in data.items():
        for label, (measure, mode, options) in measures.items():
            same = (s.opened[1] if isinstance(s, Stored) and s.whole else n, measure, "joint" if s.x.shape[1] == 1 else mode, tuple(sorted(options.items())))
            shares.setdefault(same, []).append((n, label))
    jobs = []
    for i, of in enumerate(shares.values()):
        s = data[of[0][0]]
        test, (measure, _, _) = np.flatnonzero(s.ids % 2 != 0), measures[of[0][1]]
        every[i] = of
        work = len(s.ids) * s.x[0].size * (1 if measure == "euclid" else 2 * s.x.shape[2])
        size = max(64, min(len(test), (1 << 34) // max(1, work)) // 64 * 64)
        jobs += [(i, a, a + size, float(work * min(size, len(test) - a))) for a in range(0, max(1, len(test)), size)]
    jobs.sort(key=lambda j: -j[3])
    slots = max(1, min(len(jobs), spark.sparkContext.defaultParallelism * 16))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in parts:
            for i, first, last in zip(*(b.column(c).to_pylist() for c in range(3)), strict=True):
                name, label = every[i][0]
                s, began, (measure, mode, options) = shared.value[name], time.time(), measures[label]
                train, test = np.flatnonzero(s.ids % 2 == 0), np.flatnonzero(s.ids % 2 != 0)[first:last]
                near = np.zeros(0, np.int64)
                if len(train) and len(test):
                    to = np.asarray(s.x[train])
                    if measure in ("euclid", "sliding"):
                        near = train[K.first_nearest(measure, np.asarray(s.x[test]), to, mode == "joint")]
                    else:
                        near = train[np.concatenate([np.round(D.to_all(measure, s.x[test[a : a + 64]], to, mode, **options), K.DECIMALS).argmin(axis=1) for a in range(0, len(test), 64)])]
                took = time.time() - began
                rows = [(n, m, int((shared.value[n].labels[near] == shared.value[n].labels[test[: len(near)]]).sum()), len(near), took) for n, m in every[i]]
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["dataset", "method", "hits", "n", "seconds"])

    listed = spark.createDataFrame([(*j[:3], i % slots) for i, j in enumerate(jobs)], "job int, first int, last int, slot int")
    found = listed.repartitionByRange(slots, "slot").select("job", "first", "last").mapInArrow(run, "dataset string, method string, hits bigint, n bigint, seconds double")
    return found.groupBy("dataset", "method").agg(F.when(F.sum("n") > 0, F.sum("hits") / F.sum("n")).alias("score"), F.sum("seconds").alias("seconds"))


def run_large(spark: SparkSession, frames: dict[str, tuple[DataFrame, int]], methods: dict, seeds) -> DataFrame:
    """The same rows for datasets beyond the bound, by the distributed methods run(df, k, seed)."""
    rows = []
    for name, (df, k) in frames.items():
        df = df.persist()
        for m, run in methods.items():
            for seed in seeds:
                began, score, error = time.time(), None, None
                try:
                    score = metrics.rand_index(run(df, k, seed).join(df.select("series_id", "label"), "series_id")).first()[0]
                except ValueError as e:
                    error = str(e)
                rows.append((name, m, int(seed), score, time.time() - began, error))
        df.unpersist()
    return spark.createDataFrame(rows, _RUNS)

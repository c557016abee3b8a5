"""The iterative clusterer: one scan per iteration, partial sums merged in a tree, centroids broadcast.

Every iteration's plan is scan -> map -> merge over the same input; only the broadcast state differs, so lineage does not
grow and a lost executor costs its tasks alone. Assignments are not stored between iterations: two rounds are equal if
each cluster's count and hashes of ids are, and the final assignment is computed from the final state.
"""

from __future__ import annotations

import json
import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import strategy
from .methods import Method, ScatterCentroid, SumCentroid
from .preprocess import check_shape, normalised, to_numpy

_PARTIAL = "cluster int, part int, sums array<double>, n bigint, inertia double, changed bigint, mix bigint, low bigint"
#: Partial rows up to this many bytes go straight to the driver; more are merged by tasks first.
DIRECT_BYTES = 32 << 20


def mix_ids(ids: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of ids, the same everywhere."""
    z = ids.astype(np.uint64) + np.uint64((0x9E3779B97F4A7C15 * (seed + 1)) & 0xFFFFFFFFFFFFFFFF)
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def initial_cluster(ids: np.ndarray, k: int, init: str, seed: int) -> np.ndarray:
    """'hash': pseudo-random by id and seed; 'linear': (id * 7 + seed) mod k, which SQL can repeat."""
    if init == "linear":
        return (ids * 7 + seed) % k
    return (mix_ids(ids, seed) % np.uint64(k)).astype(np.int64)


def _scan(method: Method, shared, k: int, d: int, length: int, init: str, seed: int, before, worst: bool, by_channel: int = 0):
    """Partial sums of one scan. With by_channel (a number of salts) the members themselves are given out instead, a row per
    series and channel (part: channel + 1, n: salt), and what the scan saw as part 0."""
    shape = (1, 0) if by_channel else method.shape(d, length)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now = shared.value if shared is not None else None
        past = before.value if before is not None else None
        total, n, inertia, changed = np.zeros((k, *shape)), np.zeros(k, np.int64), np.zeros(k), np.zeros(k, np.int64)
        mixed, low, far = np.zeros(k, np.uint64), np.zeros(k, np.int64), (-1.0, None)
        for b in batches:
            if not b.num_rows:
                continue
            ids, x = np.asarray(b.column(0)), to_numpy(b.column(1))
            first = initial_cluster(ids, k, init, seed)
            if now is None:
                own, lag, dist, base = first, np.zeros(x.shape[:2], dtype=np.int64), np.zeros(len(x)), method.start(k, d, length)
            else:
                (own, lag, dist), base = method.assign(x, now), now
            if by_channel:
                y = method.members(x, lag)
                salt = np.repeat((mix_ids(ids, 1) % np.uint64(by_channel)).astype(np.int64), d)
                parts, none = np.tile(np.arange(1, d + 1, dtype=np.int32), len(x)), pa.array(np.zeros(len(salt), np.int64))
                flat = pa.FixedSizeListArray.from_arrays(pa.array(np.ascontiguousarray(y).ravel()), length).cast(pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(own, d).astype(np.int32)), pa.array(parts), flat, pa.array(salt), pa.array(np.zeros(len(salt))), none, none, none], names=_COLUMNS)
            else:
                total += method.accumulate(x, own, lag, base)
            n += np.bincount(own, minlength=k)
            inertia += np.bincount(own, dist, minlength=k)
            if now is not None and before is not None:
                old = method.assign(x, past)[0] if past is not None else first
                changed += np.bincount(own, old != own, minlength=k).astype(np.int64)
            h = mix_ids(ids)
            np.bitwise_xor.at(mixed, own, h)
            np.add.at(low, own, (h & np.uint64(0xFFFFFF)).astype(np.int64))
            if worst and dist.max() > far[0]:
                far = (float(dist.max()), x[int(dist.argmax())].copy())
        used = np.flatnonzero(n).tolist()
        rows = [(c, p, total[c].reshape(shape[0], -1)[p].tolist(), int(n[c]) if p == 0 else 0, float(inertia[c]) if p == 0 else 0.0, int(changed[c]) if p == 0 else 0, int(mixed[c].astype(np.int64)) if p == 0 else 0, int(low[c]) if p == 0 else 0) for c in used for p in range(shape[0])]
        if far[1] is not None:
            rows.append((-1, 0, far[1].ravel().tolist(), 0, far[0], 0, 0, 0))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), _TYPES, strict=True)], names=_COLUMNS)

    return run


_COLUMNS = ["cluster", "part", "sums", "n", "inertia", "changed", "mix", "low"]
_TYPES = [pa.int32(), pa.int32(), pa.list_(pa.float64()), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int64()]


def _merge_rows(table: pa.Table) -> pa.Table:
    """One row for all rows of a (cluster, part); for the worst series (cluster -1) the worst of all."""
    c, p = table.column("cluster")[0].as_py(), table.column("part")[0].as_py()
    inertia = np.asarray(table.column("inertia"))
    sums = table.column("sums").combine_chunks()
    if c < 0:
        return table.slice(int(inertia.argmax()), 1).select(_COLUMNS)
    total = np.asarray(sums.flatten()).reshape(len(sums), -1).sum(axis=0)
    mix = np.bitwise_xor.reduce(np.asarray(table.column("mix")))
    row = [c, p, total.tolist(), *(int(np.asarray(table.column(x)).sum()) if x != "inertia" else float(inertia.sum()) for x in ("n", "inertia", "changed")), int(mix), int(np.asarray(table.column("low")).sum())]
    return pa.table([pa.array([v], t) for v, t in zip(row, _TYPES, strict=True)], names=_COLUMNS)


def _scatters(length: int):
    """Members sorted by (cluster, part, n = salt): their scatter matrix and sum, a row for each; other rows pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, acc, count = None, None, 0

        def flush():
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip([now[0], now[1], acc.ravel(), count, 0.0, 0, 0, 0], _TYPES, strict=True)], names=_COLUMNS)

        for b in batches:
            part = np.asarray(b.column(1))
            if (part == 0).any():
                yield b.filter(pa.array(part == 0))
            rows = np.flatnonzero(part > 0)
            if not len(rows):
                continue
            b = b.take(pa.array(rows))
            keys = np.stack([np.asarray(b.column(i)) for i in (0, 1, 3)], axis=1)
            x = np.asarray(b.column(2).flatten()).reshape(-1, length)
            cuts = np.concatenate([[0], np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1, [len(x)]])
            for s, e in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                key = tuple(keys[s].tolist())
                if key != now:
                    if now is not None:
                        yield flush()
                    now, acc, count = key, np.zeros((length + 1, length)), 0
                acc[:-1] += x[s:e].T @ x[s:e]
                acc[-1] += x[s:e].sum(axis=0)
                count += e - s
        if now is not None:
            yield flush()

    return run


def _decompose(method: ScatterCentroid, length: int):
    """By (cluster, part): adds the matrices up and gives the centroid's channel; what the scans saw is passed on."""

    def run(table: pa.Table) -> pa.Table:
        if table.column("part")[0].as_py() == 0:
            return _merge_rows(table)
        acc, n = np.zeros((length + 1, length)), 0
        for i in range(table.num_rows):
            acc += np.asarray(table.column("sums")[i].values).reshape(length + 1, length)
            n += table.column("n")[i].as_py()
        row = [table.column("cluster")[0].as_py(), table.column("part")[0].as_py(), method.finish_channel(acc[:-1], acc[-1], n), 0, 0.0, 0, 0, 0]
        return pa.table([pa.array([v], t) for v, t in zip(row, _TYPES, strict=True)], names=_COLUMNS)

    return run


def merge(partial: DataFrame, salt: int) -> DataFrame:
    """Adds partial rows up: by (cluster, part, salt), then by (cluster, part)."""
    if salt > 1:
        salted = partial.withColumn("salt", F.spark_partition_id() % salt)
        partial = salted.groupBy("cluster", "part", "salt").applyInArrow(_merge_rows, _PARTIAL)
    return partial.groupBy("cluster", "part").applyInArrow(_merge_rows, _PARTIAL)


@dataclass
class ShapeClusterModel:
    """Final state, history, and prediction for new series."""

    method: Method
    state: np.ndarray
    history: list[dict] = field(default_factory=list)
    k: int = 0

    def transform(self, df: DataFrame, id_col: str = "series_id", column: str = "channels") -> DataFrame:
        """(id, cluster, shift, shifts, dist): a map without a shuffle. shift is the first channel's."""
        shared, method = df.sparkSession.sparkContext.broadcast(self.state), self.method

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                if b.num_rows:
                    own, lag, dist = method.assign(to_numpy(b.column(1)), shared.value)
                    yield pa.RecordBatch.from_arrays([b.column(0), pa.array(own.astype(np.int32)), pa.array(lag[:, 0].astype(np.int32)), pa.array(list(lag.astype(np.int32)), pa.list_(pa.int32())), pa.array(dist)], names=[id_col, "cluster", "shift", "shifts", "dist"])

        return df.select(F.col(id_col).cast("bigint").alias(id_col), column).mapInArrow(run, f"{id_col} bigint, cluster int, shift int, shifts array<int>, dist double")

    def centroids(self, spark: SparkSession) -> DataFrame:
        """(cluster, channel, values)"""
        rows = [(c, d, v.tolist()) for c, s in enumerate(self.state) for d, v in enumerate(s)]
        return spark.createDataFrame(rows, "cluster int, channel int, values array<double>")

    def trace(self, spark: SparkSession) -> DataFrame:
        """One row per iteration: changed (-1 where not counted), inertia, seconds, bytes broadcast, transforms."""
        return spark.createDataFrame([tuple(h[c] for c in ("iter", "changed", "inertia", "seconds", "bytes_broadcast", "ffts", "clusters_used")) for h in self.history], "iter int, changed bigint, inertia double, seconds double, bytes_broadcast bigint, ffts bigint, clusters_used int")

    def save(self, spark: SparkSession, path: str) -> None:
        kind = [type(self.method).__name__, self.method.__dict__, list(self.state.shape)]
        self.centroids(spark).withColumn("method", F.lit(json.dumps(kind))).coalesce(1).write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> ShapeClusterModel:
        from . import methods

        rows = spark.read.parquet(path).orderBy("cluster", "channel").collect()  # k * channels rows
        name, options, shape = json.loads(rows[0]["method"])
        return cls(getattr(methods, name)(**options), np.array([r["values"] for r in rows]).reshape(shape), k=shape[0])


@dataclass
class ShapeClusterer:
    """k-way refinement. The default is the joint-channel sum-centroid clustering; `method` takes any other."""

    k: int
    method: Method = field(default_factory=SumCentroid)
    max_iter: int = 100
    tol: float = 0.0
    init: str = "hash"
    seed: int = 0
    on_empty: str = "keep"
    count_changes: bool = False
    persist: bool = True
    force: bool = False
    early_stop: bool = True

    def fit(self, df: DataFrame, id_col: str = "series_id", column: str = "channels") -> ShapeClusterModel:
        spark, method, k = df.sparkSession, self.method, self.k
        if k < 1:
            raise ValueError("at least one cluster")
        if self.on_empty not in ("keep", "farthest", "zero") or self.init not in ("hash", "linear", "members"):
            raise ValueError("unknown option")
        if method.needs_znorm and normalised(df, column) == "none" and not self.force:
            raise ValueError("z-score the series first (preprocess.znorm), or pass force=True")
        data = df.select(F.col(id_col).cast("bigint").alias("id"), F.col(column).alias("x"))
        if self.persist:
            data = data.persist(StorageLevel.MEMORY_AND_DISK)
        try:
            return self._run(spark, data, method, k)
        finally:
            if self.persist:
                data.unpersist()

    def _run(self, spark: SparkSession, data: DataFrame, method: Method, k: int) -> ShapeClusterModel:
        d, length = check_shape(data, "x")
        if not length:
            return ShapeClusterModel(method, method.start(k, 1, 1), k=k)
        total = data.count()
        if k > total:
            raise ValueError(f"{k} clusters for {total} series")
        tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
        size = int(np.prod(method.shape(d, length)))
        plan = strategy.plan_scan(k, d, length, k * size, tasks, isinstance(method, ScatterCentroid))
        state = method.start(k, d, length)
        history: list[dict] = []
        if self.init == "members":
            mixed = F.pmod(F.pmod("id", F.lit(1_000_003)) * 7919 + self.seed * 104_729, F.lit(1_000_003))  # SQL can repeat it
            picked = data.orderBy(mixed, "id").limit(k).collect()
            state = np.array([r["x"] for r in picked], dtype=np.float64)
        else:
            state = self._update(spark, data, None, None, state, plan, d, length)[0]
        marks, past, count = None, None, self.tol > 0 or self.count_changes
        for t in range(1, self.max_iter + 1):
            began = time.time()
            new, stats = self._update(spark, data, state, (past if t > 1 else None) if count else False, state, plan, d, length)
            fresh = tuple(stats["marks"])
            history.append({"iter": t, "changed": stats["changed"] if count else -1, "inertia": stats["inertia"], "seconds": time.time() - began, "bytes_broadcast": int(state.nbytes), "ffts": total * (d + k) + k * d, "clusters_used": stats["used"]})
            done = (self.early_stop and fresh == marks) or (self.tol > 0 and stats["changed"] <= self.tol * total)
            if done or t == self.max_iter:
                break
            marks, past, state = fresh, state, new
        return ShapeClusterModel(method, state, history, k)

    def _update(self, spark, data, state, past, base, plan, d, length):
        """One scan: the next state and what the scan saw. past: False (changes not counted), None (against the start), or
        the state before."""
        k, method = self.k, self.method
        shared = spark.sparkContext.broadcast(state) if state is not None else None
        before = spark.sparkContext.broadcast(past) if past is not False and state is not None else None
        init = "linear" if self.init == "members" else self.init
        partial = data.mapInArrow(_scan(method, shared, k, d, length, init, self.seed, before, self.on_empty == "farthest", plan.salt if plan.by_channel else 0), _PARTIAL)
        tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
        if plan.by_channel:
            summed = partial.repartition("cluster", "part", "n").sortWithinPartitions("cluster", "part", "n").mapInArrow(_scatters(length), _PARTIAL)
            rows = summed.groupBy("cluster", "part").applyInArrow(_decompose(method, length), _PARTIAL).collect()  # k * d channels
        else:
            rows = (partial if plan.accumulator_bytes * tasks <= DIRECT_BYTES else merge(partial, plan.salt)).collect()
        shape = (d + 1, length) if plan.by_channel else method.shape(d, length)
        total, n, marks = np.zeros((k, shape[0], int(np.prod(shape[1:])))), np.zeros(k, np.int64), [[0, 0, 0] for _ in range(k)]
        inertia, changed, far = 0.0, 0, (-1.0, None)
        for r in sorted(rows, key=lambda r: (r["cluster"], r["part"], r["sums"])):
            if r["cluster"] < 0:
                far = max(far, (r["inertia"], r["sums"]), key=lambda f: f[0])
                continue
            c = r["cluster"]
            if r["sums"]:
                total[c, r["part"]] += r["sums"]
            n[c] += r["n"]
            inertia, changed = inertia + r["inertia"], changed + r["changed"]
            marks[c] = [marks[c][0] + r["n"], marks[c][1] ^ r["mix"], marks[c][2] + r["low"]]
        new = total[:, 1:].reshape(k, d, length) if plan.by_channel else method.finish(total.reshape(k, *shape), n, base)
        for c in np.flatnonzero(n == 0):
            new[c] = base[c] if self.on_empty == "keep" else 0.0
            if self.on_empty == "farthest" and far[1] is not None and new[c].size == len(far[1]):
                new[c], far = np.reshape(far[1], new[c].shape), (-1.0, None)
        for b in (shared, before):
            if b is not None:
                b.unpersist()
        return new, {"marks": [tuple(m) for m in marks], "inertia": inertia, "changed": changed, "used": int((n > 0).sum())}

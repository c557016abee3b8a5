"""Joint-channel clustering of series too large for one row: one row per channel, (series_id, channel, values).

A wide row of 2^17 steps and 1,500 channels would hold 1.5 GB. Here no task holds more than one channel's centroids, the
correlation spectra of a bounded number of series, and one running sum: spectra add up over channels, so a series is
compared channel by channel. Centroids stay tables; they are dealt to the tasks with the series and never broadcast.
Results are those of `cluster.ShapeClusterer` with the joint distance and the joint centroid.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import exprs
from ..functions import kernels as K
from ..plans import strategy
from ..sources.tables import materialise
from .cluster import initial_cluster

_SUMS = "cluster int, channel int, values array<double>"


def to_tall(df: DataFrame, id_col: str = "series_id", column: str = "channels") -> DataFrame:
    return df.select(F.col(id_col).cast("bigint").alias("series_id"), F.posexplode(column).alias("channel", "values"))


def to_wide(df: DataFrame) -> DataFrame:
    """Back to one row per series; only for series that fit in a row."""
    ordered = F.array_sort(F.collect_list(F.struct("channel", "values")))
    return df.groupBy("series_id").agg(F.transform(ordered, lambda x: x["values"]).alias("channels"))


def check_tall(df: DataFrame) -> tuple[int, int, int]:
    """(series, channels, length); raises on unequal shapes, missing or repeated channels, nulls or NaN. Empty: zeros."""
    bad = F.exists("values", lambda x: x.isNull() | F.isnan(x)) | F.col("values").isNull()
    each = df.groupBy("series_id").agg(
        F.count(F.lit(1)).alias("n"), F.min("channel").alias("low"), F.max("channel").alias("high"), F.sum("channel").alias("numbers"),
        F.min(F.size("values")).alias("short"), F.max(F.size("values")).alias("long"), F.max(bad.cast("int")).alias("bad"),
    )
    whole = (F.col("low") == 0) & (F.col("high") == F.col("n") - 1) & (F.col("numbers") * 2 == F.col("n") * (F.col("n") - 1))
    found = each.agg(F.count(F.lit(1)), F.min("n"), F.max("n"), F.min("short"), F.max("long"), F.max("bad"), F.count_if(~whole)).first()
    if not found[0]:
        return 0, 0, 0
    if found[5]:
        raise ValueError("null or NaN values: interpolate first")
    if found[1] != found[2] or found[3] != found[4] or found[6]:
        raise ValueError(f"series of unequal shape: channels {found[1]}..{found[2]}, lengths {found[3]}..{found[4]}, {found[6]} with missing or repeated channels")
    return found[0], found[1], found[3]


def _rows(column: pa.ListArray) -> np.ndarray:
    return np.asarray(column.flatten(), dtype=np.float64).reshape(len(column), -1)


def _nearest(width: int, length: int):
    """Streams rows sorted by (block, part, channel, kind, id), a channel's centroids (kind 0) before its series."""
    size = K.padded(length)

    def close(block: int, spectra: dict, power: dict, own: np.ndarray) -> pa.RecordBatch:
        ids = np.array(list(spectra), dtype=np.int64)
        dist, lag = np.empty((len(ids), width)), np.empty((len(ids), width), dtype=np.int64)
        for i, ident in enumerate(spectra):
            scale = np.sqrt(own) * np.sqrt(power[ident])
            scores = K.all_lags(np.fft.irfft(spectra[ident], size, axis=-1), length) / np.where(scale > 0, scale, 1)[:, None]
            best, lag[i] = K.best_lag(np.where(scale[:, None] > 0, scores, 0))
            dist[i] = np.round(1 - best, K.DECIMALS)
        near = dist.argmin(axis=1)
        row = np.arange(len(ids))
        return pa.RecordBatch.from_arrays([pa.array(ids), pa.array((block * width + near).astype(np.int32)), pa.array(lag[row, near].astype(np.int32)), pa.array(dist[row, near])], names=["series_id", "cluster", "shift", "dist"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, at, spectra, power, own, templates = None, None, {}, {}, np.zeros(width), None
        for batch in batches:
            block, part, channel, kind, ident = (np.asarray(batch.column(i)).tolist() for i in range(5))
            for i, values in enumerate(_rows(batch.column(5))):
                if (block[i], part[i]) != group:
                    if spectra:
                        yield close(group[0], spectra, power, own)
                    group, at, spectra, power, own = (block[i], part[i]), None, {}, {}, np.zeros(width)
                if channel[i] != at:
                    at, templates = channel[i], np.zeros((width, size // 2 + 1), dtype=complex)
                spectrum = np.fft.rfft(values, size)
                if kind[i] == 0:
                    templates[ident[i] - block[i] * width] = spectrum
                    own[ident[i] - block[i] * width] += values @ values
                elif ident[i] in spectra:
                    spectra[ident[i]] += templates * np.conj(spectrum)
                    power[ident[i]] += values @ values
                else:
                    spectra[ident[i]] = templates * np.conj(spectrum)
                    power[ident[i]] = values @ values
        if spectra:
            yield close(group[0], spectra, power, own)

    return run


def assign(df: DataFrame, centroids: DataFrame, k: int, shape: tuple[int, int, int] | None = None, task_bytes: int = strategy.TASK_BYTES) -> DataFrame:
    """(series_id, cluster, shift, dist) of the nearest of `k` centroids (cluster, channel, values); a centroid that is
    missing counts as zero. One shuffle: series are dealt to parts whose spectra fit `task_bytes`, centroids go to each
    part. Where one series' spectra with all centroids do not fit, blocks of centroids are compared and the best kept."""
    n, _, length = shape or check_tall(df)
    if not n:
        return df.sparkSession.createDataFrame([], "series_id bigint, cluster int, shift int, dist double")
    spectrum = 16 * (K.padded(length) // 2 + 1)
    width = max(1, min(k, task_bytes // spectrum))
    blocks = -(-k // width)
    parts = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-n * width * spectrum // task_bytes))
    every = lambda m, name: F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias(name)
    part = F.pmod(F.xxhash64("series_id"), F.lit(parts)).cast("int").alias("part")
    series = df.select(every(blocks, "block"), part, F.col("channel").cast("int"), F.lit(1).alias("kind"), F.col("series_id").alias("id"), "values")
    given = centroids.select(F.expr(f"cast(cluster div {width} as int)").alias("block"), every(parts, "part"), F.col("channel").cast("int"), F.lit(0).alias("kind"), F.col("cluster").cast("bigint").alias("id"), "values")
    dealt = series.unionByName(given).repartition("block", "part").sortWithinPartitions("block", "part", "channel", "kind", "id")
    found = dealt.mapInArrow(_nearest(width, length), "series_id bigint, cluster int, shift int, dist double")
    if blocks == 1:
        return found
    best = found.groupBy("series_id").agg(F.min(F.struct("dist", "cluster", "shift")).alias("b"))
    return best.select("series_id", "b.cluster", "b.shift", "b.dist")


def _sums_of(keys: list, sums: list) -> pa.RecordBatch:
    cluster, channel = zip(*keys, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(cluster, pa.int32()), pa.array(channel, pa.int32()), pa.array(sums, pa.list_(pa.float64()))], names=["cluster", "channel", "values"])


def _add_before_shuffle(task_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], np.ndarray] = {}
        for batch in batches:
            keys = zip(np.asarray(batch.column(0)).tolist(), np.asarray(batch.column(1)).tolist(), strict=True)
            for key, values in zip(keys, _rows(batch.column(2)), strict=True):
                if key in held:
                    held[key] += values
                    continue
                if held and (len(held) + 1) * values.nbytes > task_bytes // 4:
                    for key_, sums in held.items():
                        yield _sums_of([key_], [sums])
                    held = {}
                held[key] = values.copy()
        for key, sums in held.items():
            yield _sums_of([key], [sums])

    return run


def _add_sorted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    group, total = None, None
    for batch in batches:
        keys = zip(np.asarray(batch.column(0)).tolist(), np.asarray(batch.column(1)).tolist(), strict=True)
        for key, values in zip(keys, _rows(batch.column(2)), strict=True):
            if key == group:
                total += values
            else:
                if group is not None:
                    yield _sums_of([group], [total])
                group, total = key, values.copy()
    if group is not None:
        yield _sums_of([group], [total])


def update(df: DataFrame, assigned: DataFrame, previous: DataFrame | None = None, task_bytes: int = strategy.TASK_BYTES) -> DataFrame:
    """Joint sum centroids (cluster, channel, values) of the members (series_id, cluster, shift). Members are aligned and
    z-scored over all channels by two numbers per series; sums are added up before and after one shuffle. A cluster
    without members keeps its row of `previous`."""
    moved = df.join(assigned.select("series_id", "cluster", "shift"), "series_id").withColumn("values", exprs.shift_row(F.col("values"), F.col("shift")))
    sums = moved.groupBy("series_id").agg(F.sum(exprs.total(F.col("values"))).alias("s"), F.sum(exprs.dot(F.col("values"), F.col("values"))).alias("q"), F.sum(F.size("values")).alias("n"))
    scale = sums.select("series_id", (F.col("s") / F.col("n")).alias("mean"), F.sqrt(F.greatest(F.lit(0.0), F.col("q") / F.col("n") - F.pow(F.col("s") / F.col("n"), 2))).alias("std"))
    scored = F.transform("values", lambda x: F.when(F.col("std") > 1e-12, (x - F.col("mean")) / F.col("std")).otherwise(F.lit(0.0)))
    members = moved.join(scale, "series_id").select(F.col("cluster").cast("int"), F.col("channel").cast("int"), scored.alias("values"))
    partial = members.mapInArrow(_add_before_shuffle(task_bytes), _SUMS)
    total = partial.repartition("cluster", "channel").sortWithinPartitions("cluster", "channel").mapInArrow(_add_sorted, _SUMS)
    whole = total.groupBy("cluster").agg(F.sum(exprs.total(F.col("values"))).alias("s"), F.sum(exprs.dot(F.col("values"), F.col("values"))).alias("q"), F.sum(F.size("values")).alias("n"))
    # unit norm, then z-score: the norm cancels but for the test of what counts as zero
    unit = whole.select("cluster", F.sqrt("q").alias("norm"), (F.col("s") / F.col("n")).alias("mean"), F.sqrt(F.greatest(F.lit(0.0), F.col("q") / F.col("n") - F.pow(F.col("s") / F.col("n"), 2))).alias("std"))
    fine = (F.col("norm") > 1e-12) & (F.col("std") / F.col("norm") > 1e-12)
    out = total.join(unit, "cluster").select("cluster", "channel", F.transform("values", lambda x: F.when(fine, (x - F.col("mean")) / F.col("std")).otherwise(F.lit(0.0))).alias("values"))
    if previous is None:
        return out
    return out.unionByName(previous.join(assigned.select("cluster").distinct(), "cluster", "left_anti").select("cluster", "channel", "values"))


@dataclass
class TallClusterer:
    """k-way refinement over tall series; assignments and centroids are tables, checkpointed in every round."""

    k: int
    max_iter: int = 100
    init: str = "hash"
    seed: int = 0
    early_stop: bool = True
    task_bytes: int = strategy.TASK_BYTES

    def fit(self, df: DataFrame) -> tuple[DataFrame, DataFrame, int]:
        """(assignment: series_id, cluster, shift, dist; centroids: cluster, channel, values; rounds run)."""
        k, init, seed = self.k, self.init, self.seed
        shape = check_tall(df)
        if not shape[0]:
            spark = df.sparkSession
            return assign(df, df, k, shape), spark.createDataFrame([], _SUMS), 0
        if not 1 <= k <= shape[0]:
            raise ValueError(f"{k} clusters for {shape[0]} series")

        def begin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                own = initial_cluster(np.asarray(b.column(0)), k, init, seed)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(own.astype(np.int32)), pa.array(np.zeros(len(own), np.int32))], names=["series_id", "cluster", "shift"])

        now = df.filter("channel = 0").select("series_id").mapInArrow(begin, "series_id bigint, cluster int, shift int")
        centroids, done = None, 0
        for done in range(1, self.max_iter + 1):  # noqa: B007
            centroids = materialise(update(df, now, centroids, self.task_bytes))
            new = materialise(assign(df, centroids, k, shape, self.task_bytes))
            same = new.join(now.select("series_id", F.col("cluster").alias("was")), "series_id").filter("cluster <> was").isEmpty()
            now = new
            if same and self.early_stop:
                break
        return now, centroids, done

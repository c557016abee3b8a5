"""Centroid updates of given members: rows (cluster, shift, channels) to one centroid per cluster.

`sum_sql` is the sum centroid as joins-free relational algebra (explode, partial sums, windows); `sum_kernel` does the same
with local sums per task. Both agree.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs
from ..functions import kernels as K
from . import methods as M
from .cluster import _COLUMNS, _PARTIAL, _TYPES, merge
from .preprocess import to_numpy


def _shifted(df: DataFrame):
    return exprs.shift_each(F.col("channels"), F.col("shifts")) if "shifts" in df.columns else exprs.shift(F.col("channels"), F.col("shift"))


def sum_sql(df: DataFrame, by: str = "cluster", mode: str = "joint", znorm_members: str = "joint", znorm_centroid: str = "joint") -> DataFrame:
    """(cluster, channel, t, value): one shuffle of partial sums, at most clusters x channels x length rows per task."""
    members = _shifted(df)
    if znorm_members != "none":
        members = exprs.znorm(members, "series" if znorm_members == "joint" else "channel")
    rows = df.select(by, F.posexplode(members).alias("channel", "row")).select(by, "channel", F.posexplode("row").alias("t", "v"))
    sums = rows.groupBy(by, "channel", "t").agg(F.sum("v").alias("s"), F.count(F.lit(1)).alias("n"))
    whole = Window.partitionBy(by) if mode == "joint" else Window.partitionBy(by, "channel")
    centring = Window.partitionBy(by) if znorm_members != "split" else Window.partitionBy(by, "channel")
    centred = sums.withColumn("s", F.col("s") - F.avg("s").over(centring))
    unit = centred.withColumn("u", F.sqrt(F.sum(F.col("s") * F.col("s")).over(whole))).select(by, "channel", "t", F.when(F.col("u") > 1e-12, F.col("s") / F.col("u")).otherwise(0.0).alias("value"))
    if znorm_centroid == "none":
        return unit
    over = Window.partitionBy(by) if znorm_centroid == "joint" else Window.partitionBy(by, "channel")
    scaled = unit.withColumn("m", F.avg("value").over(over)).withColumn("d", F.stddev_pop("value").over(over))
    return scaled.select(by, "channel", "t", F.when(F.col("d") > 1e-12, (F.col("value") - F.col("m")) / F.col("d")).otherwise(0.0).alias("value"))


def by_method(df: DataFrame, method: M.Method, previous: dict[int, np.ndarray] | None = None, salt: int = 1) -> DataFrame:
    """(cluster, channel, values) of any method's update; clusters are numbers from 0. `previous`: states aligned to."""
    shape = df.agg(F.max("cluster"), F.max(F.size("channels")), F.max(F.size(F.get("channels", F.lit(0))))).first()
    if shape[0] is None:
        return df.sparkSession.createDataFrame([], "cluster int, channel int, values array<double>")
    k, d, length = shape[0] + 1, shape[1], shape[2]
    base = method.start(k, d, length)
    for c, state in (previous or {}).items():
        base[c] = state
    lags = F.col("shifts") if "shifts" in df.columns else F.array_repeat(F.col("shift").cast("int"), d)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros((k, *method.shape(d, length))), np.zeros(k, np.int64)
        for b in batches:
            if b.num_rows:
                own = np.asarray(b.column(0)).astype(np.int64)
                lag = np.array(b.column(1).to_pylist(), dtype=np.int64)
                total += method.accumulate(to_numpy(b.column(2)), own, lag, base)
                n += np.bincount(own, minlength=k)
        rows = [(c, p, total[c, p].ravel().tolist(), int(n[c]) if p == 0 else 0, 0.0, 0, 0, 0) for c in np.flatnonzero(n).tolist() for p in range(total.shape[1])]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), _TYPES, strict=True)], names=_COLUMNS)

    merged = merge(df.select(F.col("cluster").cast("int"), lags.alias("l"), "channels").mapInArrow(run, _PARTIAL), salt)

    def finish(table: pa.Table) -> pa.Table:
        c = table.column("cluster")[0].as_py()
        order = np.argsort(np.asarray(table.column("part").combine_chunks()))
        sums = np.array([table.column("sums")[int(i)].as_py() for i in order]).reshape(1, *method.shape(d, length))
        n = np.array([int(np.asarray(table.column("n").combine_chunks()).sum())])
        out = method.finish(sums, n, base[c : c + 1])[0]
        return pa.table({"cluster": pa.array([c] * len(out), pa.int32()), "channel": pa.array(range(len(out)), pa.int32()), "values": pa.array(out.tolist(), pa.list_(pa.float64()))})

    return merged.groupBy("cluster").applyInArrow(finish, "cluster int, channel int, values array<double>")


def sum_centroid(df: DataFrame, mode: str = "joint", znorm_members: str = "joint", znorm_centroid: str = "joint") -> DataFrame:
    return by_method(df, M.SumCentroid(mode, mode, znorm_members, znorm_centroid))


def mean_centroid(df: DataFrame) -> DataFrame:
    return by_method(df, M.LockstepKMeans())


def eigen_centroid(df: DataFrame, solver: str = "eigh") -> DataFrame:
    return by_method(df, M.EigenCentroid(solver=solver))


def spectral_centroid(df: DataFrame) -> DataFrame:
    return by_method(df, M.SpectralCentroid())


def dba_centroid(df: DataFrame, previous: dict[int, np.ndarray], band_pct: float = 100) -> DataFrame:
    return by_method(df, M.Barycentre(band_pct), previous)


def alignment_objective(df: DataFrame, centroids: DataFrame) -> DataFrame:
    """Per cluster, the sum of the members' products with the centroid (cluster, values of one channel end to end)."""
    return df.join(F.broadcast(centroids), "cluster").groupBy("cluster").agg(F.sum(exprs.dot(F.flatten(_shifted(df)), F.col("centroid"))).alias("objective"))


def kernel_sum(members: np.ndarray, lag: np.ndarray, mode: str = "joint", znorm_members: str = "joint", znorm_centroid: str = "joint") -> np.ndarray:
    """The update of one cluster in numpy."""
    return K.finish_centroid(K.aligned_members(members, lag, znorm_members).sum(axis=0), mode, znorm_centroid)

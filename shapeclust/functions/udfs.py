"""SQL functions over series: Arrow UDFs, a grouped aggregate and table functions, registered by `register(spark)`."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernels as K

_SERIES = T.ArrayType(T.ArrayType(T.DoubleType()))


#: Values that a function may hold in one worker.
MOST_VALUES = 1 << 25


def _bounded(values: int) -> None:
    if values > MOST_VALUES:
        raise ValueError(f"more than {MOST_VALUES} values in one group: use the operators, which add partial sums")


def _stack(s: pd.Series) -> np.ndarray:
    """array<array<double>> rows of one shape to (n, channels, length)."""
    return np.array([[np.asarray(c, dtype=np.float64) for c in row] for row in s])


def _by_shape(f, a: pd.Series, b: pd.Series) -> list:
    """f over batches of equal shape; null arguments give null."""
    out: list = [None] * len(a)
    groups: dict = {}
    for i, (x, y) in enumerate(zip(a, b, strict=True)):
        if x is not None and y is not None and len(x) and len(x[0]):
            groups.setdefault((len(x), len(x[0])), []).append(i)
    for rows in groups.values():
        for i, v in zip(rows, f(_stack(a.iloc[rows]), _stack(b.iloc[rows])), strict=True):
            out[i] = v
    return out


def _distance(f):
    @F.pandas_udf(T.DoubleType())
    def run(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for a, b in batches:
            yield pd.Series(_by_shape(f, a, b), dtype="float64")

    return run


sliding_dist = _distance(lambda a, b: K.sliding(a, b)[0])
sliding_dist_split = _distance(lambda a, b: K.sliding(a, b, False)[0])


@F.pandas_udf(T.IntegerType())
def sliding_shift(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series(_by_shape(lambda x, y: K.sliding(x, y)[1], a, b), dtype="Int32")


@F.pandas_udf(T.DoubleType())
def ncc_at(a: pd.Series, b: pd.Series, lag: pd.Series) -> pd.Series:
    """Normalised joint correlation at one lag; null outside the lags."""
    full = _by_shape(lambda x, y: list(K.correlate(x, y, True) / np.maximum(np.sqrt((x**2).sum(axis=(1, 2)) * (y**2).sum(axis=(1, 2))), 1e-300)[:, None]), a, b)
    return pd.Series([None if v is None or abs(w) > len(v) // 2 else float(v[len(v) // 2 + w]) for v, w in zip(full, lag, strict=True)], dtype="float64")


@F.udf(_SERIES, useArrow=True)
def znorm(channels):
    return K.znorm(np.array(channels, dtype=np.float64)).tolist() if channels is not None else None


@F.udf(_SERIES, useArrow=True)
def shift_series(channels, lag):
    return K.shift(np.array(channels, dtype=np.float64)[None], np.array([lag]))[0].tolist() if channels is not None and lag is not None else None


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def sum_centroid_agg(values: pd.Series) -> list:
    """Aggregate of aligned one-channel members (arrays) to their sum centroid. A group is one worker's, at most MOST_VALUES
    values: larger ones belong to `centroid.sum_centroid`, which adds partial sums."""
    _bounded(sum(len(v) for v in values))
    x = np.stack([np.asarray(v, dtype=np.float64) for v in values])[:, None]
    return K.finish_centroid(K.aligned_members(x, np.zeros(len(x), dtype=np.int64)).sum(axis=0))[0].tolist()


@F.udtf(returnType=T.StructType().add("lag", T.IntegerType()).add("value", T.DoubleType()))
class XcorrLags:
    """Raw joint cross-correlation of two series, a row per lag."""

    def eval(self, a, b):
        if a is not None and b is not None:
            x, y = (np.array([list(c) for c in v], dtype=np.float64)[None] for v in (a, b))
            for w, v in enumerate(K.correlate(x, y, True)[0]):
                yield w - (x.shape[2] - 1), float(v)


@F.udtf(returnType=T.StructType().add("series_id", T.LongType()).add("cluster", T.IntegerType()).add("shift", T.IntegerType()).add("dist", T.DoubleType()))
class ClusterSeries:
    """cluster_series(TABLE(...) WITH SINGLE PARTITION, k): clusters one partition's rows (series_id, channels) in memory, at
    most MOST_VALUES values: larger tables belong to `ShapeClusterer`."""

    def __init__(self):
        self.rows, self.k, self.values = [], 1, 0

    def eval(self, row, k):
        self.rows.append((row["series_id"], [list(c) for c in row["channels"]]))
        self.values += sum(map(len, self.rows[-1][1]))
        _bounded(self.values)
        self.k = k

    def terminate(self):
        from ..operators.cluster import initial_cluster
        from ..operators.methods import SumCentroid

        if not self.rows:
            return
        self.rows.sort()
        ids, x = np.array([r[0] for r in self.rows]), K.znorm(np.array([r[1] for r in self.rows], dtype=np.float64))
        method, state = SumCentroid(), np.zeros((self.k, *x.shape[1:]))
        own, lag, dist, last = initial_cluster(ids, self.k, "linear", 0), np.zeros(x.shape[:2], dtype=np.int64), None, None
        for _ in range(100):
            new = method.finish(method.accumulate(x, own, lag, state), np.bincount(own, minlength=self.k), state)
            state = np.where((np.bincount(own, minlength=self.k) > 0)[:, None, None], new, state)
            own, lag, dist = method.assign(x, state)
            if last is not None and (own == last).all():
                break
            last = own
        for i, c, w, d in zip(ids.tolist(), own.tolist(), lag[:, 0].tolist(), dist.tolist(), strict=True):
            yield i, c, w, d


def register(spark: SparkSession) -> None:
    for name, f in {"sliding_dist": sliding_dist, "sliding_dist_split": sliding_dist_split, "sliding_shift": sliding_shift, "ncc_at": ncc_at, "series_znorm": znorm, "shift_series": shift_series, "sum_centroid_agg": sum_centroid_agg}.items():
        spark.udf.register(name, f)
    for name in K.ELASTIC:
        spark.udf.register(f"series_{name}", _distance(lambda a, b, name=name: K.elastic(name, a, b)))
    spark.udtf.register("xcorr_lags", XcorrLags)
    spark.udtf.register("cluster_series", ClusterSeries)

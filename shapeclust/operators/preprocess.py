"""From raw series to z-scored ones of one length: normalising, resampling, gap filling, downsampling, shape checks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs
from ..functions import kernels as K


def znorm(df: DataFrame, scope: str = "channel", column: str = "channels") -> DataFrame:
    """z-score in Spark's engine; the column's metadata says how it was normalised."""
    return df.withColumn(column, exprs.znorm(F.col(column), scope)).withMetadata(column, {"znorm": scope})


def normalised(df: DataFrame, column: str = "channels") -> str:
    return df.schema[column].metadata.get("znorm", "none")


def check_shape(df: DataFrame, column: str = "channels", *more: Column) -> tuple:
    """(channels, length, the values of more aggregates) of all rows, by one aggregate; raises on unequal shapes, nulls or NaN.
    Empty input: (0, 0, ...)."""
    flat = F.flatten(column)
    found = df.agg(
        F.min(F.size(column)), F.max(F.size(column)), F.min(F.array_min(F.transform(column, F.size))), F.max(F.array_max(F.transform(column, F.size))),
        F.max(F.exists(flat, lambda x: x.isNull() | F.isnan(x)).cast("int")), F.count(F.lit(1)), *more,
    ).first()
    if not found[5]:
        return 0, 0, *found[6:]
    if found[0] != found[1] or found[2] != found[3]:
        raise ValueError(f"series of unequal shape: channels {found[0]}..{found[1]}, lengths {found[2]}..{found[3]}")
    if found[4]:
        raise ValueError("null or NaN values: interpolate first")
    return found[0], found[2], *found[6:]


def to_numpy(column: pa.Array) -> np.ndarray:
    """array<array<double>> to (n, channels, length), without a copy per row."""
    n = len(column)
    inner = column.flatten()
    flat = np.asarray(inner.flatten(), dtype=np.float64)
    d = len(inner) // n if n else 0
    return flat.reshape(n, d, -1) if n else np.zeros((0, 0, 0))


def from_numpy(x: np.ndarray) -> pa.Array:
    n, d, length = x.shape
    rows = pa.ListArray.from_arrays(pa.array(np.arange(0, n * d * length + 1, max(1, length), dtype=np.int32)[: n * d + 1]), pa.array(np.ascontiguousarray(x, dtype=np.float64).ravel()))
    return pa.ListArray.from_arrays(pa.array(np.arange(0, n * d + 1, max(1, d), dtype=np.int32)[: n + 1]), rows)


def map_series(df: DataFrame, f, column: str = "channels") -> DataFrame:
    """Applies f to every batch of (n, channels, length) values; all other columns pass."""
    at = df.columns.index(column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = list(b.columns)
            out[at] = from_numpy(f(to_numpy(b.column(at)))) if b.num_rows else b.column(at)
            yield pa.RecordBatch.from_arrays(out, names=b.schema.names)

    return df.mapInArrow(run, df.schema)


def _map_ragged(df: DataFrame, f, column: str) -> DataFrame:
    """Applies f to each channel of each row; lengths may differ."""
    at = df.columns.index(column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = list(b.columns)
            rows = [[f(np.array(c, dtype=np.float64)).tolist() for c in row] for row in b.column(at).to_pylist()]
            out[at] = pa.array(rows, pa.list_(pa.list_(pa.float64())))
            yield pa.RecordBatch.from_arrays(out, names=b.schema.names)

    return df.mapInArrow(run, df.schema)


def resample(df: DataFrame, length: int | None = None, column: str = "channels") -> DataFrame:
    """Linear resampling to `length`, or to the longest of the dataset."""
    if length is None:
        length = df.agg(F.max(F.array_max(F.transform(column, F.size)))).first()[0] or 0
    return _map_ragged(df, lambda c: K.resample_linear(c, length), column)


def interpolate(df: DataFrame, column: str = "channels") -> DataFrame:
    """Null slots: linear between known neighbours, the nearest at the ends, zero without any."""

    def fill(c: np.ndarray) -> np.ndarray:
        known = np.flatnonzero(~np.isnan(c))
        return np.interp(np.arange(len(c)), known, c[known]) if len(known) else np.zeros(len(c))

    return _map_ragged(df, fill, column)


def stratified(df: DataFrame, most: int, label: str = "label", id_col: str = "series_id", seed: int = 0) -> DataFrame:
    """Exactly round(share * most) rows of each label (one at least), those with the least hash; repeatable. The rank is
    over ids, so no series travels before the choice."""
    order = Window.partitionBy(label).orderBy(F.xxhash64(F.col(id_col), F.lit(seed)), id_col)
    sizes = df.groupBy(label).agg(F.count(F.lit(1)).alias("__n")).withColumn("__share", F.greatest(F.lit(1), F.round(F.col("__n") * most / F.sum("__n").over(Window.partitionBy()), 0)))
    total = sizes.agg(F.sum("__n")).first()[0] or 0
    if total <= most:
        return df
    kept = df.select(id_col, label, F.row_number().over(order).alias("__r")).join(F.broadcast(sizes.select(label, "__share")), label).filter("__r <= __share").select(id_col)
    return df.join(kept, id_col, "left_semi")


def downsample(df: DataFrame, max_series: int = 500, max_channels: int = 15, max_len: int = 500, label: str = "label", column: str = "channels", seed: int = 0) -> DataFrame:
    """Stratified series, a seeded choice of channels, polyphase resampling in time; each only beyond its limit."""
    d, length = check_shape(df, column)
    out = stratified(df, max_series, label, seed=seed) if label in df.columns else df
    if d > max_channels:
        chosen = np.sort(np.random.default_rng(seed).permutation(d)[:max_channels]).tolist()
        out = out.withColumn(column, F.array(*[F.get(column, F.lit(i)) for i in chosen]))
    if length > max_len:
        out = map_series(out, lambda x: np.stack([np.stack([K.resample_polyphase(c, max_len, length)[:max_len] for c in row]) for row in x]), column)
    return out

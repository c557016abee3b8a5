"""Series views as arrays in files of the folder that driver and executors share.

A view's rows are dealt by ranges of ids and each task lays its own out as a dense array (id, channel, time), z-scored,
which takes one shuffle of the table's rows where `complete` and `widen` take a grid and two. Files are mapped into
memory by those who read them, so that the workers of a machine share one copy and none holds a view whole.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterator
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from . import series as S
from .tables import load

#: Rows of a view that one task lays out, about.
TASK_ROWS = 2_000_000


def shared_folder(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir that plain file functions can write; a ValueError where that is no such place."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base is None and spark.sparkContext.master.startswith("local"):  # everything is one process' machine
        return tempfile.mkdtemp(prefix="shapeclust-")
    at = urlparse(base or "")
    if at.scheme not in ("", "file") or not at.path:
        raise ValueError(f"no plain folder shared with the executors: {base}")
    path = f"{at.path}/scratch/{spark.sparkContext.applicationId}/series-{uuid.uuid4().hex[:12]}"
    os.makedirs(path)
    return path


def _rows(spark: SparkSession, d: str, view: str) -> tuple[DataFrame, str]:
    """(series_id, cell, v0, ...) and what becomes of a cell's rows: 'sum', 'mean' then 'linear', or 'only' one. A cell is
    channel * length + t; where there are several values they are the channels and a cell is t."""
    length = S.VIEWS[view].length
    if view in ("series_supplier_month_multi", "series_supplier_flags", "series_part_month"):
        items, t = load(spark, d, "lineitem"), S.month_index(F.col("l_shipdate"))
        items = items.filter(t.between(0, length - 1))
        if view == "series_part_month":
            return items.select(F.col("l_partkey").alias("series_id"), t.alias("cell"), F.col("l_quantity").alias("v0")), "sum"
        if view == "series_supplier_flags":
            channel = (F.array_position(F.array(*map(F.lit, S.FLAGS)), F.concat_ws("|", "l_returnflag", "l_linestatus")) - 1).cast("int")
            return items.filter(channel >= 0).select(F.col("l_suppkey").alias("series_id"), (channel * length + t).alias("cell"), F.lit(1.0).alias("v0")), "sum"
        return items.select(F.col("l_suppkey").alias("series_id"), t.alias("cell"), *[F.col(c).alias(f"v{i}") for i, c in enumerate(("l_quantity", "l_extendedprice", "l_discount", "l_tax"))]), "mean"
    if view == "series_customer_month":
        t = S.month_index(F.col("o_orderdate"))
        return load(spark, d, "orders").filter(t.between(0, length - 1)).select(F.col("o_custkey").alias("series_id"), t.alias("cell"), F.col("o_totalprice").alias("v0")), "sum"
    return S.VIEWS[view].build(spark, d).select("series_id", (F.col("channel") * length + F.col("t")).alias("cell"), F.col("value").alias("v0")), "only"


def fill_linear(x: np.ndarray) -> np.ndarray:
    """Slots that are NaN, along the last axis: as `series.fill_linear`."""
    t, known = np.arange(x.shape[-1]), ~np.isnan(x)
    before = np.maximum.accumulate(np.where(known, t, -1), axis=-1)
    after = np.minimum.accumulate(np.where(known, t, len(t))[..., ::-1], axis=-1)[..., ::-1]
    at = lambda i: np.take_along_axis(x, np.clip(i, 0, len(t) - 1), -1)
    v0, v1 = at(before), at(after)
    between = v0 + (v1 - v0) * (t - before) / np.where(after > before, after - before, 1)
    out = np.where(known, x, np.where(before < 0, v1, np.where(after >= len(t), v0, between)))
    return np.where(known.any(axis=-1, keepdims=True), out, 0.0)


def laid_out(ids: np.ndarray, cell: np.ndarray, values: list[np.ndarray], channels: int, length: int, how: str) -> tuple[np.ndarray, np.ndarray]:
    """(ids in order, series (n, channels, length)) of the rows."""
    own, index = np.unique(ids, return_inverse=True)
    size = channels * length // len(values)
    flat, cells = index * size + cell, len(own) * size
    out = np.zeros((len(values), cells))
    for v, to in zip(values, out, strict=True):
        if how == "only":
            to[flat] = v
            continue
        known = ~np.isnan(v)  # nulls
        to[:] = np.bincount(flat[known], v[known], cells)
        if how == "mean":
            n = np.bincount(flat[known], minlength=cells)
            to[:] = np.where(n > 0, to / np.maximum(n, 1), np.nan)
    x = out.reshape(len(values), len(own), -1, length)
    x = np.ascontiguousarray(x[0] if len(values) == 1 else x[:, :, 0].transpose(1, 0, 2))
    return own, fill_linear(x) if how == "mean" else x


def store(spark: SparkSession, d: str, view: str, labels: list[DataFrame], folder: str) -> str:
    """Writes <folder>/<view>.ids.npy, .x.npy (z-scored) and .labels.npy (n, len(labels); -1: none), in the order of ids; gives
    their common path. Labels are (series_id, label) with one row per id, and become the numbers of the sorted labels."""
    v = S.VIEWS[view]
    rows, how = _rows(spark, d, view)
    columns = rows.columns[2:]
    rows = rows.filter("series_id is not null").select(F.col("series_id").cast("bigint").alias("series_id"), F.col("cell").cast("int").alias("cell"), *[F.col(c).cast("double").alias(c) for c in columns])
    for i, df in enumerate(labels):  # rows of cell -1 - i hold a label
        df = df.select(F.col("series_id").cast("bigint").alias("series_id"), F.col("label").cast("string").alias("label")).filter("label is not null")
        names = sorted(r["label"] for r in df.select("label").distinct().collect())  # classes
        code = (F.array_position(F.array(*map(F.lit, names)), F.col("label")) - 1) if names else F.lit(None)
        rows = rows.unionByName(df.select("series_id", F.lit(-1 - i).alias("cell"), *[code.cast("double").alias(c) for c in columns]))
    source = {"series_supplier_month_multi": "lineitem", "series_supplier_flags": "lineitem", "series_part_month": "lineitem", "series_customer_month": "orders"}.get(view)
    parts = spark.sparkContext.defaultParallelism
    if source:
        parts = max(parts, -(-load(spark, d, source).count() // TASK_ROWS))
    base, most = f"{folder}/{view}", len(labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        ids, cell = np.asarray(table.column(0)), np.asarray(table.column(1))
        values = [np.asarray(table.column(c)) for c in range(2, table.num_columns)]
        mine = cell >= 0
        if not mine.any():
            return
        own, x = laid_out(ids[mine], cell[mine], [y[mine] for y in values], v.channels, v.length, how)
        found = np.full((len(own), most), -1, dtype=np.int32)
        at = np.searchsorted(own, ids[~mine])
        hit = own[np.minimum(at, len(own) - 1)] == ids[~mine]
        found[at[hit], -1 - cell[~mine][hit]] = values[0][~mine][hit].astype(np.int32)
        path = f"{base}.{uuid.uuid4().hex}"
        for name, a in (("ids", own), ("x", K.znorm(x)), ("labels", found)):
            np.save(f"{path}.{name}.npy", a)
        yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([int(own[0])]), pa.array([len(own)])], names=["path", "first", "n"])

    if not source:
        rows = rows.persist()  # ranges are found by a pass of their own
    found = rows.repartitionByRange(parts, "series_id").mapInArrow(run, "path string, first bigint, n bigint").collect()  # a row per task
    if not source:
        rows.unpersist()
    found = sorted(found, key=lambda r: r["first"])
    total = sum(r["n"] for r in found)
    for name, shape, kind in (("ids", (total,), np.int64), ("x", (total, v.channels, v.length), np.float64), ("labels", (total, most), np.int32)):
        whole, at = np.lib.format.open_memmap(f"{base}.{name}.npy", mode="w+", dtype=kind, shape=shape) if total else np.zeros(shape, kind), 0
        for r in found:
            whole[at : at + r["n"]] = np.load(f"{r['path']}.{name}.npy", mmap_mode="r")
            os.remove(f"{r['path']}.{name}.npy")
            at += r["n"]
        if total:
            whole.flush()
        else:
            np.save(f"{base}.{name}.npy", whole)
    return base

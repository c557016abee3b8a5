"""Shared folder, written intermediates, and small Arrow helpers."""

from __future__ import annotations

import contextlib
import ctypes
import os
import re
import tempfile
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; a temporary one only where that is unset."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or (sc._jsc.sc().getCheckpointDir().get() if sc._jsc.sc().getCheckpointDir().isDefined() else None)
    if not found:
        found = "file://" + tempfile.mkdtemp(prefix="shapeclust-shared-")
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A new path for `label` below the shared folder."""
    return f"{shared_dir(spark)}/scratch/{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex[:12]}"


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write to the shared folder and read again: cuts the lineage, and the rows outlive any executor."""
    path = scratch(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(df: DataFrame) -> None:
    """Deletes what `materialise` wrote for a table that nothing reads any more."""
    drop_path(df.sparkSession, df.scratch_path)


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a scratch path through Hadoop's file system."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def unused(name: str, columns: set[str]) -> str:
    """A column name that is not among `columns` (compared without case), which it joins."""
    while name.lower() in {c.lower() for c in columns}:
        name = f"_{name}"
    columns.add(name)
    return name


def give_back() -> None:
    """Gives this process' freed memory back to the system."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def tidy(run):
    """For mapInArrow: gives freed memory back when a task ends; workers that wait would keep it."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return wrapped


def slices(batch: pa.RecordBatch, rows: int = 1 << 16):
    """A batch in parts, so that the other side never holds a large one whole."""
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def parallelism(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def least_hashed(df: DataFrame, limit: int, hashed: str, total: int | None = None) -> DataFrame:
    """The `limit` rows of least hash of a column of distinct values. Of tables far above that limit only rows whose hash
    lies under a bound, which four times the limit meet on average, are sorted: else every task would hand on `limit`."""
    total = df.count() if total is None else total
    if total > 8 * limit:
        df = df.filter(F.xxhash64(hashed) < F.lit(-(1 << 63) + (limit << 66) // total))
    return df.orderBy(F.xxhash64(hashed), hashed).limit(limit)


def crc_bucket(column: str, buckets: int):
    """crc32 of the id as text, modulo `buckets`; null ids fall in none (null)."""
    return F.crc32(F.col(column).cast("string")) % F.lit(buckets)


def crc_mod(value, buckets: int):
    return None if value is None else zlib.crc32(str(value).encode()) % buckets


def ascii_lower_words(text: str | None) -> list[bytes]:
    """Words between ASCII white space, A-Z lower-cased; null is empty."""
    return text.encode().lower().split() if text else []


def batches_of(rows: list, schema: pa.Schema):
    """One record batch from row tuples."""
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in schema]
    return pa.RecordBatch.from_arrays([pa.array(list(c), type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def local_of(uri: str) -> str | None:
    """The path of a file: URI (or of a plain path), None for other schemes."""
    if uri.startswith("file:"):
        return "/" + uri[5:].lstrip("/")
    return uri if os.path.isabs(uri) else None


def whole_groups(batches, keys: int):
    """Tables of whole groups from batches sorted by their first `keys` columns, with each group's bounds.

    Rows of the group that a batch leaves open are carried to the next one; only one group has to fit in memory.
    """
    import numpy as np

    held: list[pa.RecordBatch] = []

    def cut(table: pa.Table):
        change = np.zeros(table.num_rows, dtype=bool)
        change[:1] = True
        for i in range(keys):
            k = np.asarray(table.column(i).combine_chunks())
            change[1:] |= k[1:] != k[:-1]
        return np.flatnonzero(change)

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        first = [batch.column(i)[0] for i in range(keys)]
        if len(held) > 1 and all(held[0].column(i)[0] == first[i] for i in range(keys)) and all(batch.column(i)[batch.num_rows - 1] == first[i] for i in range(keys)):
            continue  # still the same open group
        table = pa.Table.from_batches(held).combine_chunks()
        starts = cut(table)
        if len(starts) > 1:
            yield table.slice(0, int(starts[-1])), np.append(starts[:-1], starts[-1])
        held = table.slice(int(starts[-1])).to_batches()
    if held:
        table = pa.Table.from_batches(held).combine_chunks()
        yield table, np.append(cut(table), table.num_rows)

"""Readers of the given tables, and of other formats with an explicit schema."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"unknown table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_with_schema(spark: SparkSession, path: str, form: str, schema: T.StructType | str, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet; text formats are never inferred."""
    if form not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"unknown format {form}")
    return spark.read.format(form).schema(schema).options(**options).load(path)


def write(df: DataFrame, path: str, form: str = "parquet", by: list[str] | None = None, mode: str = "error") -> None:
    """Parquet, ORC, JSON, CSV or noop, partitioned by `by`."""
    out = df.write.format(form).mode(mode if form != "noop" else "overwrite")
    if by:
        out = out.partitionBy(*by)
    out.save(path) if form != "noop" else out.save()


def write_bucketed(df: DataFrame, table: str, path: str, key: str, buckets: int) -> None:
    """A bucketed and sorted table: later joins and aggregations on `key` need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").format("parquet").option("path", path).saveAsTable(table)


def materialise(df: DataFrame) -> DataFrame:
    """Checkpointed in the folder that driver and executors share (spark.checkpoint.dir; a temporary one only where that is
    unset), so that later plans do not hold what came before, and the rows outlive any executor."""
    sc = df.sparkSession.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(sc.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="shapeclust-"))
    return df.checkpoint()

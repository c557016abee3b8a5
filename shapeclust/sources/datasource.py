"""`shape_synth`: planted series as a Python data source, batch and stream."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "series_id bigint, channels array<array<double>>, label string"


def make(i: int, length: int, channels: int, k: int, max_shift: int) -> tuple:
    """One series: its family is i mod k, its shift follows from i."""
    lag = (i * 7919) % (2 * max_shift + 1) - max_shift
    at = (np.arange(length) - lag) / length * (i % k + 1)
    rows = [(np.sin(2 * np.pi * at + c) + 0.1 * np.sin(12.9898 * (i + 1) * (np.arange(length) + 1))).tolist() for c in range(channels)]
    return int(i), rows, str(i % k)


class _Options:
    def __init__(self, options):
        self.n, self.length, self.channels, self.k, self.max_shift, self.parts = (int(options.get(o, v)) for o, v in (("n", 100), ("length", 64), ("channels", 1), ("k", 3), ("max_shift", 5), ("partitions", 4)))

    def rows(self, lo, hi):
        return (make(i, self.length, self.channels, self.k, self.max_shift) for i in range(lo, hi))


class _Range(InputPartition):
    def __init__(self, lo, hi):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.o = _Options(options)

    def partitions(self):
        edges = [self.o.n * i // self.o.parts for i in range(self.o.parts + 1)]
        return [_Range(a, b) for a, b in zip(edges[:-1], edges[1:], strict=True)]

    def read(self, partition):
        return self.o.rows(partition.lo, partition.hi)


class _Stream(DataSourceStreamReader):
    """`per_batch` new series in every micro-batch, made by the tasks."""

    def __init__(self, options):
        self.o, self.step, self.at = _Options(options), int(options.get("per_batch", 10)), 0

    def initialOffset(self):
        return {"at": 0}

    def latestOffset(self):
        self.at = min(self.o.n, self.at + self.step)
        return {"at": self.at}

    def partitions(self, start, end):
        self.at = max(self.at, end["at"])  # a query that goes on after a stop starts behind what it has
        edges = [start["at"] + (end["at"] - start["at"]) * i // self.o.parts for i in range(self.o.parts + 1)]
        return [_Range(a, b) for a, b in zip(edges[:-1], edges[1:], strict=True)]

    def read(self, partition):
        return self.o.rows(partition.lo, partition.hi)

    def commit(self, end):
        return None


class ShapeSynth(DataSource):
    @classmethod
    def name(cls):
        return "shape_synth"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options)

    def streamReader(self, schema):
        return _Stream(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ShapeSynth)

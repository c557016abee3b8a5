"""The clusterer as a pyspark.ml stage, for pipelines with other estimators."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.ml.util import DefaultParamsReadable, DefaultParamsWritable
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .cluster import ShapeClusterer, ShapeClusterModel
from .methods import SumCentroid
from .preprocess import to_numpy, znorm


class _ShapeParams(Params):
    k = Param(Params._dummy(), "k", "number of clusters", TypeConverters.toInt)
    maxIter = Param(Params._dummy(), "maxIter", "most iterations", TypeConverters.toInt)
    seed = Param(Params._dummy(), "seed", "seed of the start", TypeConverters.toInt)
    distance = Param(Params._dummy(), "distance", "joint or split", TypeConverters.toString)
    centroid = Param(Params._dummy(), "centroid", "joint or split", TypeConverters.toString)
    inputCol = Param(Params._dummy(), "inputCol", "column of channels", TypeConverters.toString)
    idCol = Param(Params._dummy(), "idCol", "column of ids", TypeConverters.toString)

    def __init__(self, **values):
        super().__init__()
        self._setDefault(k=2, maxIter=100, seed=0, distance="joint", centroid="joint", inputCol="channels", idCol="series_id")
        self._set(**values)


class ShapeClustering(_ShapeParams, Estimator, DefaultParamsReadable, DefaultParamsWritable):
    """z-scores the input column and fits the sum-centroid clustering."""

    def _fit(self, dataset: DataFrame) -> ShapeClusteringModel:
        g = self.getOrDefault
        method = SumCentroid(g("distance"), g("centroid"))
        fitted = ShapeClusterer(g("k"), method, max_iter=g("maxIter"), seed=g("seed")).fit(znorm(dataset, column=g("inputCol")), g("idCol"), g("inputCol"))
        return self._copyValues(ShapeClusteringModel(fitted))


class ShapeClusteringModel(_ShapeParams, Model):
    """Adds cluster, shift and dist to the rows; all their columns stay."""

    def __init__(self, fitted: ShapeClusterModel | None = None):
        super().__init__()
        self.fitted = fitted

    def _transform(self, dataset: DataFrame) -> DataFrame:
        from ..functions.kernels import znorm as scaled

        at, method = dataset.columns.index(self.getOrDefault("inputCol")), self.fitted.method
        shared = dataset.sparkSession.sparkContext.broadcast(self.fitted.state)
        schema = T.StructType([*dataset.schema.fields, T.StructField("cluster", T.IntegerType()), T.StructField("shift", T.IntegerType()), T.StructField("dist", T.DoubleType())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                if b.num_rows:
                    own, lag, dist = method.assign(scaled(to_numpy(b.column(at))), shared.value)
                    yield pa.RecordBatch.from_arrays([*b.columns, pa.array(own.astype(np.int32)), pa.array(lag[:, 0].astype(np.int32)), pa.array(dist)], names=[*b.schema.names, "cluster", "shift", "dist"])

        return dataset.mapInArrow(run, schema)

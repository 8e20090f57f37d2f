"""The partition as an ML estimator and model, with save and load."""

from __future__ import annotations

import json

import numpy as np
from pyspark import keyword_only
from pyspark.ml import Estimator, Model
from pyspark.ml.param.shared import HasSeed, Param, Params, TypeConverters
from pyspark.ml.util import DefaultParamsReadable, DefaultParamsWritable
from pyspark.sql import DataFrame, SparkSession, functions as F

from copartite.operators import partition, spectral


class _KParams(HasSeed):
    k = Param(Params._dummy(), "k", "number of joint clusters", TypeConverters.toInt)
    dims = Param(Params._dummy(), "dims", "vectors to use; 0 for the rule", TypeConverters.toInt)

    def getK(self) -> int:
        return self.getOrDefault(self.k)

    def getDims(self) -> int:
        return self.getOrDefault(self.dims)


class CoCluster(Estimator, _KParams, DefaultParamsReadable, DefaultParamsWritable):
    @keyword_only
    def __init__(self, *, k: int = 2, dims: int = 0, seed: int = 42):
        super().__init__()
        self._setDefault(k=2, dims=0, seed=42)
        self._set(**self._input_kwargs)

    def _fit(self, edges: DataFrame) -> CoClusterModel:
        return CoClusterModel(partition.cocluster(edges, self.getK(), dims=self.getDims() or None, seed=self.getSeed()))


class CoClusterModel(Model):
    """transform places rows of an edge table by the fitted columns."""

    def __init__(self, fitted: partition.CoClusters):
        super().__init__()
        self.fitted = fitted

    @property
    def labels(self) -> DataFrame:
        return self.fitted.labels

    def _transform(self, edges: DataFrame) -> DataFrame:
        return partition.fold_in(edges, self.fitted, len(self.fitted.partition.centroids[0]))

    def save(self, path: str) -> None:
        f = self.fitted
        head = {"k": f.k, "sigma": f.factors.sigma.tolist(), "centroids": f.partition.centroids.tolist(), "sse": f.partition.sse}
        spark = f.edges.sparkSession
        spark.createDataFrame([(json.dumps(head),)], "head string").coalesce(1).write.text(f"{path}/head")
        for name, table in (("edges", f.edges), ("vectors", f.factors.vectors), ("embedding", f.embedding), ("labels", f.labels)):
            table.write.parquet(f"{path}/{name}")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> CoClusterModel:
        head = json.loads(spark.read.text(f"{path}/head").select(F.first("value")).first()[0])
        read = lambda name: spark.read.parquet(f"{path}/{name}")
        factors = spectral.Factors(np.array(head["sigma"]), read("vectors"))
        placed = partition.Partition(read("labels"), np.array(head["centroids"]), head["sse"])
        return cls(partition.CoClusters(head["k"], read("edges"), factors, read("embedding"), placed))

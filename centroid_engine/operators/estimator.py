"""The fit as an ML estimator: ``CentroidClusterer().fit(points).transform(points)``."""

from __future__ import annotations

from pyspark.ml.base import Estimator, Model
from pyspark.sql import DataFrame

from centroid_engine.operators.assign import assign
from centroid_engine.operators.fit import KMeansResult, kmeans_fit


class CentroidModel(Model):
    def __init__(self, result: KMeansResult | None = None):
        super().__init__()
        self.result = result

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return assign(dataset, self.result.centroids)


class CentroidClusterer(Estimator):
    def __init__(self, k: int = 4, **how):
        super().__init__()
        self.k, self.how = k, how

    def _fit(self, dataset: DataFrame) -> CentroidModel:
        return CentroidModel(kmeans_fit(dataset, self.k, **self.how))

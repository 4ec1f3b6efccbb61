"""Spark ML surface: an Estimator that learns a fusion and a Transformer that assigns rows with it."""

from __future__ import annotations

from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import LabelTable, labels_from_columns
from .operators import methods as P


class _Shared(Params):
    inputCols = Param(Params._dummy(), "inputCols", "label columns", TypeConverters.toListString)
    predictionCol = Param(Params._dummy(), "predictionCol", "output column", TypeConverters.toString)
    method = Param(Params._dummy(), "method", "name of the fusion method", TypeConverters.toString)
    sampleSize = Param(Params._dummy(), "sampleSize", "rows to fuse; 0 for all", TypeConverters.toInt)
    missing = Param(Params._dummy(), "missing", "policy for missing labels", TypeConverters.toString)

    def __init__(self):
        super().__init__()
        self._setDefault(predictionCol="cluster", method="average_merge", sampleSize=0, missing="expected")

    def labels(self, df: DataFrame) -> LabelTable:
        return labels_from_columns(df, None, self.getOrDefault("inputCols"), missing=self.getOrDefault("missing"))


class PartitionFusion(Estimator, _Shared):
    """Fits by the named method, on all rows or through a sample."""

    def __init__(self, inputCols: list[str], **params):
        super().__init__()
        self._set(inputCols=inputCols, **params)

    def _fit(self, dataset: DataFrame) -> PartitionFusionModel:
        labels, size = self.labels(dataset), self.getOrDefault("sampleSize")
        if size:
            labels = LabelTable(labels.df.sample(min(1.0, 1.2 * size / max(1, labels.df.count())), 1).limit(size), None, labels.sources, labels.weights, labels.scale, labels.missing)
        model = PartitionFusionModel(P.METHODS[self.getOrDefault("method")](labels))
        return self._copyValues(model)


class PartitionFusionModel(Model, _Shared):
    """Assigns each row to the cluster of least cost; null where a cluster of its own is no dearer."""

    def __init__(self, result):
        super().__init__()
        self.result = result

    @property
    def summary(self) -> DataFrame:
        return P.report(self.result)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        labels = self.result.labels
        own = F.xxhash64(F.lit("alone"), "atom_id")  # copies of a split tuple are no cluster
        model = self.result.atoms.select(*labels.sources, "cnt", F.when(F.col("split"), own).otherwise(F.col("cluster")).alias("cluster"))
        out = P.frozen_assignment(dataset, labels, model)
        return out.withColumnRenamed("cluster", self.getOrDefault("predictionCol"))

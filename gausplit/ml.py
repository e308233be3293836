"""Estimator and model in the pyspark.ml manner."""

from __future__ import annotations

from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit.lloyd import assign
from gausplit.split import gaussian_split


class GaussianSplit(Estimator):
    """Finds k while clustering. Options are those of :func:`gausplit.split.gaussian_split`."""

    featuresCol = Param(Params._dummy(), "featuresCol", "array<double> column")
    idCol = Param(Params._dummy(), "idCol", "long id column")
    predictionCol = Param(Params._dummy(), "predictionCol", "output column")

    def __init__(self, featuresCol: str = "features", idCol: str = "id", predictionCol: str = "prediction", **options):
        super().__init__()
        self._set(featuresCol=featuresCol, idCol=idCol, predictionCol=predictionCol)
        self.options = options

    def _fit(self, df: DataFrame) -> GaussianSplitModel:
        points = df.select(F.col(self.getOrDefault("idCol")).alias("id"), F.col(self.getOrDefault("featuresCol")).alias("features"))
        return GaussianSplitModel(gaussian_split(points, **self.options), self.getOrDefault("featuresCol"), self.getOrDefault("predictionCol"))


class GaussianSplitModel(Model):
    def __init__(self, model, features_col: str, prediction_col: str):
        super().__init__()
        self.model, self.features_col, self.prediction_col = model, features_col, prediction_col

    @property
    def k(self) -> int:
        return self.model.k

    def _transform(self, df: DataFrame) -> DataFrame:
        """``df`` with the prediction; all its columns stay as they were, whatever their names. Bad rows get null."""
        if self.prediction_col in df.columns:
            raise ValueError(f"column {self.prediction_col} exists already")
        rows = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row"), F.col(self.features_col).cast("array<double>").alias("features"))
        return assign(rows, self.model.centers).select("row.*", F.col("cid").alias(self.prediction_col))

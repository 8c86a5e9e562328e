"""The discretizer as an estimator of ``pyspark.ml`` pipelines."""

from __future__ import annotations

from pyspark.ml import Estimator, Model
from pyspark.sql import DataFrame

from ..operators import cells, discretize
from ..operators.items import Catalog
from ..spec import Attribute


class HierarchicalDiscretizer(Estimator):
    """Fits a catalog; its model adds a leaf code per attribute."""

    def __init__(self, attributes: list[Attribute], outcome: str = "o", tree_support: float = 0.1, criterion: str = "divergence"):
        super().__init__()
        self.attributes, self.outcome, self.tree_support, self.criterion = attributes, outcome, tree_support, criterion

    def _fit(self, dataset: DataFrame) -> DiscretizerModel:
        return DiscretizerModel(discretize.discretize(dataset, self.attributes, self.tree_support, self.criterion, o=self.outcome))


class DiscretizerModel(Model):
    def __init__(self, catalog: Catalog):
        super().__init__()
        self.catalog = catalog

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return cells.encode(dataset, self.catalog)

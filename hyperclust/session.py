"""A fluent way to the methods, and estimators for pipelines."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.joint import JointModel, JointResult
from hyperclust.operators.multilevel import ClusterResult, multilevel_cut
from hyperclust.operators.views import Relation, degree_scale


@dataclass
class Dataset:
    """Collects the views of one set of objects, then clusters them."""

    graph: Hypergraph | None = None
    views: list[DataFrame] = field(default_factory=list)
    relations: list[Relation] = field(default_factory=list)
    known: DataFrame | None = None
    tied: DataFrame | None = None

    def hypergraph(self, df: DataFrame, edge: str, node: str, **options) -> Dataset:
        self.graph = Hypergraph.from_incidence(df, edge, node, **options)
        return self

    def features(self, view: DataFrame) -> Dataset:
        self.views.append(view)
        return self

    def relation(self, entries: DataFrame) -> Dataset:
        self.relations.append(Relation(entries=degree_scale(entries)))
        return self

    def labels(self, df: DataFrame) -> Dataset:
        self.known = df
        return self

    def pairs(self, df: DataFrame) -> Dataset:
        self.tied = df
        return self

    def cluster(self, k: int, method: str = "joint", **options) -> ClusterResult | JointResult:
        """``cut`` uses the hypergraph alone, ``joint`` all that was given, started from the cut if there is a hypergraph."""
        if method == "cut":
            return multilevel_cut(self.graph, k, **options)
        if method != "joint":
            raise ValueError(f"unknown method {method!r}")
        relations = list(self.relations)
        init: DataFrame | str = "random"
        if self.graph is not None:
            graph = self.graph.saved("joint")
            relations.insert(0, Relation(hg=graph))
            init = multilevel_cut(graph, k).assign
        return JointModel(k, **options).fit(self.views, relations, labels=self.known, pairs=self.tied, init=init)


class MultilevelCut(Estimator):
    """Estimator over (edge, node) rows; the model adds ``prediction`` to rows with the node column."""

    k = Param(Params._dummy(), "k", "number of clusters", TypeConverters.toInt)
    edgeCol = Param(Params._dummy(), "edgeCol", "edge column", TypeConverters.toString)
    nodeCol = Param(Params._dummy(), "nodeCol", "node column", TypeConverters.toString)

    def __init__(self, k: int = 2, edgeCol: str = "e", nodeCol: str = "v") -> None:  # noqa: N803 - names of Spark's own estimators
        super().__init__()
        self._set(k=k, edgeCol=edgeCol, nodeCol=nodeCol)

    def _fit(self, dataset: DataFrame) -> MultilevelCutModel:
        hg = Hypergraph.from_incidence(dataset, self.getOrDefault(self.edgeCol), self.getOrDefault(self.nodeCol))
        return MultilevelCutModel(multilevel_cut(hg, self.getOrDefault(self.k)), self.getOrDefault(self.nodeCol))


class MultilevelCutModel(Model):
    def __init__(self, result: ClusterResult, node: str) -> None:
        super().__init__()
        self.result, self.node = result, node

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return dataset.join(self.result.assign.select(F.col("v").alias(self.node), F.col("c").alias("prediction")), self.node, "left")

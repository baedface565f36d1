"""The weight learner and the resolver as ``pyspark.ml`` estimators, so that they fit into pipelines and parameter maps."""

from __future__ import annotations

from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame

from . import hypergraph, partition


class WeightLearner(Estimator):
    """Edges (doc_id, etype, members, factor) and a key (doc_id, entity_id, mention_id) to a model that weighs edges."""

    def __init__(self, key: DataFrame, mode: str = "pair", min_weight: float = 0.0) -> None:
        super().__init__()
        self.key, self.mode, self.min_weight = key, mode, min_weight

    def _fit(self, dataset: DataFrame) -> WeightModel:
        learned = hypergraph.learn_weights(dataset, self.key, self.mode).select("etype", "weight", "support").collect()  # a row per type
        return WeightModel(dataset.sparkSession.createDataFrame([tuple(r) for r in learned], "etype string, weight double, support bigint"), self.min_weight)


class WeightModel(Model):
    def __init__(self, weights: DataFrame, min_weight: float = 0.0) -> None:
        super().__init__()
        self.weights, self.min_weight = weights, min_weight

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return hypergraph.weigh(dataset, self.weights, self.min_weight)


class _Thresholds(Params):
    """alpha and beta as parameters; all else is in the ``ResolverConfig``."""

    alpha = Param(Params._dummy(), "alpha", "Normalized Cut under which a block is split", TypeConverters.toFloat)
    beta = Param(Params._dummy(), "beta", "relative degree under which a mention is set apart first", TypeConverters.toFloat)

    def _adopt(self, config: partition.ResolverConfig) -> None:
        self.config = config
        self._setDefault(alpha=config.alpha, beta=config.beta)


class HypergraphResolver(Estimator, _Thresholds):
    """Sentences (doc_id, sent_id, text) and a key of theirs to a model that groups the mentions of any sentences."""

    def __init__(self, key: DataFrame, config: partition.ResolverConfig | None = None) -> None:
        super().__init__()
        self.key = key
        self._adopt(config or partition.ResolverConfig())

    def _fit(self, dataset: DataFrame) -> HypergraphResolverModel:
        return self._copyValues(HypergraphResolverModel(partition.Resolver(self.config).fit(dataset, self.key)))


class HypergraphResolverModel(Model, _Thresholds):
    """Weights don't hang on alpha and beta, so ``transform`` takes other values of both without a new fit."""

    def __init__(self, resolver: partition.Resolver) -> None:
        super().__init__()
        self.resolver = resolver
        self._adopt(resolver.config)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return self.resolver.tuned(self.getOrDefault(self.alpha), self.getOrDefault(self.beta)).transform(dataset)

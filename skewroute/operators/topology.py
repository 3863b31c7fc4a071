"""A router for each edge of a job's graph of operators.

Every edge whose receiver keeps state by key has a grouping of its own: another
key column, other parallelism, hence another model. Models of edges that share
key and parameters may be learned together from one scan.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame

from skewroute.operators import routed
from skewroute.operators.router import RouterParams, RoutingModel, SkewRouter


@dataclass(frozen=True)
class Edge:
    """From operator ``source`` to the k instances of ``target``, grouped by the key column."""

    source: str
    target: str
    key: Column
    params: RouterParams


@dataclass
class Topology:
    """The edges of a job and the models that route them."""

    edges: list[Edge]
    models: dict[tuple[str, str], RoutingModel] = field(default_factory=dict)

    def fit(self, learning: dict[str, DataFrame], mode: str = "exact") -> Topology:
        """Learn every edge from its source's learning part."""
        for e in self.edges:
            self.models[e.source, e.target] = SkewRouter(e.params).fit(learning[e.source].select(e.key.alias("key")), mode)
        return self

    def edge(self, source: str, target: str) -> Edge:
        (found,) = (e for e in self.edges if (e.source, e.target) == (source, target))
        return found

    def send(self, df: DataFrame, source: str, target: str) -> DataFrame:
        """Rows of an edge on the partitions of the target's instances, with ``key`` and ``instance``."""
        return routed.place(df.withColumn("key", self.edge(source, target).key), self.models[source, target])

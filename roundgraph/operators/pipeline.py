"""Methods one after another: every one takes a graph and leaves a graph, its results as columns of the node table."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algorithms.components import components
from ..algorithms.distance import bfs
from ..algorithms.forest import spanning_forest
from ..algorithms.keyword import keyword_search
from ..algorithms.rank import pagerank
from ..tables import GraphTables, column, degrees, symmetrize
from .joins import pull_join, push_join
from .subgraph import induced_subgraph, sample_subgraph


@dataclass(frozen=True)
class Pipeline:
    """A lazy chain that starts from a graph; ``graph`` holds what it has come to."""

    graph: GraphTables

    def _with(self, found: DataFrame, how: str, **renamed: str) -> Pipeline:
        """found's columns, renamed, beside those of the nodes with the same id."""
        fresh = found.select("id", *(F.col(c).alias(renamed.get(c, c)) for c in found.columns if c != "id"))
        clash = set(fresh.columns) & set(self.graph.nodes.columns) - {"id"}
        return self._nodes(self.graph.nodes.drop(*clash).join(fresh, "id", how))

    def _nodes(self, nodes: DataFrame) -> Pipeline:
        return Pipeline(GraphTables(nodes, self.graph.edges, self.graph.directed))

    def then(self, step: Callable[[GraphTables], GraphTables]) -> Pipeline:
        return Pipeline(step(self.graph))

    def symmetrized(self) -> Pipeline:
        return Pipeline(GraphTables(self.graph.nodes, symmetrize(self.graph.edges)))

    def sampled(self, percent: int) -> Pipeline:
        return Pipeline(sample_subgraph(self.graph, percent))

    def induced(self, where: str | Column | None = None) -> Pipeline:
        """The nodes for which the condition holds, and the edges between nodes that are left."""
        nodes = self.graph.nodes if where is None else self.graph.nodes.where(column(where))
        edges = induced_subgraph(self.graph, nodes.select("id")).edges
        return Pipeline(GraphTables(nodes, edges, self.graph.directed))

    def pushed(self, on: str = "id1", where: str | None = None, **select: str) -> Pipeline:
        """The edges with node values, and without the columns they had."""
        return Pipeline(GraphTables(self.graph.nodes, push_join(self.graph.nodes, self.graph.edges, on, select, where).df, self.graph.directed))

    def pulled(self, on: str = "id1", edge_filter: str | None = None, having: str | None = None, **folds: str) -> Pipeline:
        return self._with(pull_join(self.graph.nodes, self.graph.edges, on, folds, edge_filter=edge_filter, having=having).df, "inner")

    def degree(self, name: str = "degree", direction: str = "out") -> Pipeline:
        return self._with(degrees(self.graph, direction), "left", degree=name)

    def rank(self, name: str = "r", **options) -> Pipeline:
        return self._with(pagerank(self.graph, **options), "left", r=name)

    def distance(self, source, name: str = "d", **options) -> Pipeline:
        return self._with(bfs(self.graph, source, **options), "left", d=name)

    def keywords(self, words: Sequence[str], rmax: int = 3, **options) -> Pipeline:
        """The nodes that reach all words, with the nearest holder of each."""
        return self._with(keyword_search(self.graph, words, rmax, **options), "inner")

    def components(self, name: str = "p", **options) -> Pipeline:
        return self._with(components(self.graph, **options), "left", p=name)

    def forest(self, **options) -> Pipeline:
        """The spanning forest in place of the edges, both orientations of each."""
        return Pipeline(GraphTables(self.graph.nodes, symmetrize(spanning_forest(self.graph, **options))))

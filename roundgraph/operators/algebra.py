"""Fluent form of the operators: Push(V, E).on("id2").select(p="V.r").where("E.w > 1").count(n="p > 0")."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame

from .joins import Joined, pull_join, push_join


@dataclass(frozen=True)
class Push:
    nodes: DataFrame
    edges: DataFrame
    end: str = "id1"
    outputs: dict = field(default_factory=dict)
    condition: object = None
    counts: dict = field(default_factory=dict)

    def on(self, end: str) -> Push:
        return replace(self, end=end)

    def select(self, **outputs) -> Push:
        return replace(self, outputs={**self.outputs, **outputs})

    def where(self, condition) -> Push:
        return replace(self, condition=condition)

    def count(self, **counts) -> Push:
        return replace(self, counts={**self.counts, **counts})

    def run(self) -> Joined:
        return push_join(self.nodes, self.edges, self.end, self.outputs, self.condition, self.counts)


@dataclass(frozen=True)
class Pull:
    nodes: DataFrame
    edges: DataFrame
    end: str = "id1"
    kept: tuple[str, ...] = ()
    folds: dict = field(default_factory=dict)
    before: object = None
    after: object = None
    counts: dict = field(default_factory=dict)
    plan: str = "auto"

    def on(self, end: str) -> Pull:
        return replace(self, end=end)

    def keep(self, *names: str) -> Pull:
        return replace(self, kept=(*self.kept, *names))

    def fold(self, **folds) -> Pull:
        return replace(self, folds={**self.folds, **folds})

    def edges_where(self, condition) -> Pull:
        return replace(self, before=condition)

    def where(self, condition) -> Pull:
        return replace(self, after=condition)

    def count(self, **counts) -> Pull:
        return replace(self, counts={**self.counts, **counts})

    def by(self, plan: str) -> Pull:
        return replace(self, plan=plan)

    def run(self) -> Joined:
        return pull_join(self.nodes, self.edges, self.end, self.folds, self.kept, self.before, self.after, self.counts, self.plan)

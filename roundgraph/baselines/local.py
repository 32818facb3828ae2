"""Sequential reference methods, for tests and for the baselines' last step on one task."""

from __future__ import annotations

from collections.abc import Iterable


class UnionFind:
    def __init__(self):
        self.parent: dict[int, int] = {}

    def find(self, x: int) -> int:
        self.parent.setdefault(x, x)
        root = x
        while self.parent[root] != root:
            root = self.parent[root]
        while self.parent[x] != root:
            self.parent[x], x = root, self.parent[x]
        return root

    def union(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.parent[max(a, b)] = min(a, b)
        return True


def local_components(nodes: Iterable[int], edges: Iterable[tuple[int, int]]) -> dict[int, int]:
    """Node to its component's smallest node."""
    sets = UnionFind()
    for a, b in edges:
        sets.union(a, b)
    return {n: sets.find(n) for n in nodes}


def local_msf(edges: Iterable[tuple[int, int, float]]) -> list[tuple[int, int, float]]:
    """Edges (smaller end, larger end, weight) taken greedily in the total order of edges."""
    sets, out = UnionFind(), []
    for w, a, b in sorted({(w, min(a, b), max(a, b)) for a, b, w in edges if a != b}):
        if sets.union(a, b):
            out.append((a, b, w))
    return out

"""Query graphs: small, connected, vertex-labelled, undirected; plain driver-side values."""

from __future__ import annotations

import re
from collections import deque
from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property
from itertools import permutations


@dataclass(frozen=True)
class QueryGraph:
    """labels[i] is vertex i's label; edges are pairs (i, j) with i < j, numbered in sorted order."""

    labels: tuple[int, ...]
    edges: tuple[tuple[int, int], ...]

    @staticmethod
    def of(labels: Iterable[int], edges: Iterable[tuple[int, int]]) -> QueryGraph:
        return validate(QueryGraph(tuple(labels), tuple(sorted({(min(e), max(e)) for e in edges}))))

    @property
    def n(self) -> int:
        return len(self.labels)

    @cached_property
    def adjacent(self) -> tuple[frozenset[int], ...]:
        return tuple(frozenset(b if a == v else a for a, b in self.edges if v in (a, b)) for v in range(self.n))

    def degree(self, v: int) -> int:
        return len(self.adjacent[v])

    def eid(self, u: int, v: int) -> int:
        """Number of the edge between u and v."""
        return self.edges.index((min(u, v), max(u, v)))

    def incident(self, v: int) -> list[int]:
        return [e for e, pair in enumerate(self.edges) if v in pair]

    def other(self, e: int, v: int) -> int:
        a, b = self.edges[e]
        return b if a == v else a


def validate(q: QueryGraph) -> QueryGraph:
    """Raises ValueError unless q is connected, loop-free and within its labels."""
    if q.n == 0:
        raise ValueError("a query needs a vertex")
    for a, b in q.edges:
        if a == b:
            raise ValueError(f"loop at vertex {a}")
        if not (0 <= a < q.n and 0 <= b < q.n):
            raise ValueError(f"edge {(a, b)} has no vertex")
    if len(reach(q, 0, range(q.n))) < q.n:
        raise ValueError("a query must be connected")
    return q


def reach(q: QueryGraph, start: int, within: Iterable[int]) -> dict[int, int]:
    """Distance from start of every vertex that paths inside ``within`` reach."""
    allowed, seen, todo = set(within), {start: 0}, deque([start])
    while todo:
        v = todo.popleft()
        for w in sorted(q.adjacent[v] & allowed):
            if w not in seen:
                seen[w] = seen[v] + 1
                todo.append(w)
    return seen


def parse(text: str) -> QueryGraph:
    """Reads ``(a:0)-(b:1)-(c:2), (a)-(c)``: names in order of appearance, a label where first given."""
    names: dict[str, int] = {}
    labels: dict[int, int] = {}
    edges: list[tuple[int, int]] = []
    for chain in text.split(","):
        parts = re.findall(r"\(\s*(\w+)\s*(?::\s*(\d+)\s*)?\)", chain)
        if not parts or re.sub(r"\(\s*\w+\s*(?::\s*\d+\s*)?\)", "v", chain).replace(" ", "") != "-".join("v" * len(parts)):
            raise ValueError(f"not a chain of vertices: {chain.strip()!r}")
        ids = []
        for name, label in parts:
            v = names.setdefault(name, len(names))
            if label:
                if labels.setdefault(v, int(label)) != int(label):
                    raise ValueError(f"two labels for {name}")
            ids.append(v)
        edges += zip(ids, ids[1:], strict=False)
    missing = [n for n, v in names.items() if v not in labels]
    if missing:
        raise ValueError(f"no label for {', '.join(missing)}")
    return QueryGraph.of([labels[v] for v in range(len(names))], edges)


def stats(q: QueryGraph) -> dict:
    """Vertices, edges, average degree, dense flag (average degree of 3 or more), acyclic flag, diameter."""
    average = 2 * len(q.edges) / q.n
    far = max(max(reach(q, v, range(q.n)).values()) for v in range(q.n))
    return {"vertices": q.n, "edges": len(q.edges), "avg_degree": average, "dense": average >= 3, "acyclic": len(q.edges) == q.n - 1, "diameter": far}


def automorphisms(q: QueryGraph) -> int:
    """Label- and edge-preserving permutations; isomorphic matches divided by it are distinct subgraphs."""
    edge_set = set(q.edges)

    def extend(image: list[int]) -> int:
        v = len(image)
        if v == q.n:
            return 1
        total = 0
        for x in range(q.n):
            if x in image or q.labels[x] != q.labels[v] or q.degree(x) != q.degree(v):
                continue
            if all(((u, v) in edge_set) == ((min(image[u], x), max(image[u], x)) in edge_set) for u in range(v)):
                total += extend([*image, x])
        return total

    return extend([])


def connected_orders(q: QueryGraph) -> Iterable[tuple[int, ...]]:
    """All vertex orders in which each vertex after the first has a placed neighbour."""
    for p in permutations(range(q.n)):
        if all(q.adjacent[v] & set(p[:i]) for i, v in enumerate(p) if i):
            yield p

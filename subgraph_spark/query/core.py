"""Core and forest of a query: degree-one vertices are peeled until none is left."""

from __future__ import annotations

from dataclasses import dataclass

from subgraph_spark.query.pattern import QueryGraph


@dataclass(frozen=True)
class Tree:
    """A tree of the forest; edges run from parent to child in breadth-first order from the root."""

    root: int
    edges: tuple[tuple[int, int], ...]

    @property
    def vertices(self) -> set[int]:
        return {self.root, *(c for _, c in self.edges)}


@dataclass(frozen=True)
class CoreForest:
    core_vertices: frozenset[int]
    core_edges: tuple[tuple[int, int], ...]
    trees: tuple[Tree, ...]


def rooted(q: QueryGraph, root: int, edges: set[tuple[int, int]]) -> Tree:
    out, seen, todo = [], {root}, [root]
    while todo:
        v = todo.pop(0)
        for w in sorted(q.adjacent[v]):
            if w not in seen and (min(v, w), max(v, w)) in edges:
                seen.add(w)
                out.append((v, w))
                todo.append(w)
    return Tree(root, tuple(out))


def split(q: QueryGraph) -> CoreForest:
    """A tree query has an empty core and is one tree, rooted at its vertex of highest degree."""
    left = set(range(q.n))
    while True:
        ends = {v for v in left if len(q.adjacent[v] & left) <= 1}
        if not ends:
            break
        left -= ends
    inner = tuple(e for e in q.edges if e[0] in left and e[1] in left)
    outer = {e for e in q.edges if e not in inner}
    if not left:
        root = max(range(q.n), key=lambda v: (q.degree(v), -v))
        return CoreForest(frozenset(), (), (rooted(q, root, outer),) if outer else ())
    trees = tuple(t for v in sorted(left) if (t := rooted(q, v, outer)).edges)
    return CoreForest(frozenset(left), inner, trees)

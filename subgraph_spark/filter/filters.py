"""The relation filter: label relations, tree reducers, and star reducers along an order and back."""

from __future__ import annotations

from subgraph_spark.filter import local
from subgraph_spark.filter.reducer import reduce_star, reduce_tree
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.query.core import CoreForest, split
from subgraph_spark.query.pattern import QueryGraph


def filtering_order(q: QueryGraph, cf: CoreForest | None = None) -> tuple[int, ...]:
    """Vertices of the forest alone first; then the core vertex with most neighbours already placed."""
    cf = cf or split(q)
    order = [v for v in range(q.n) if v not in cf.core_vertices]
    left = set(cf.core_vertices)
    while left:
        v = min(left, key=lambda x: (-len(q.adjacent[x] & set(order)), x))
        order.append(v)
        left.remove(v)
    return tuple(order)


def sizes(rels: RelationSet) -> tuple[int, ...]:
    return tuple(rels.candidates[u].count() if u in rels.candidates else -1 for u in range(rels.q.n))


def relation_filter(q: QueryGraph, g: DataGraph, sweeps: int | str = 2, stars: bool = True, mode: str = "keyset", local_bytes: int = local.LOCAL_BYTES) -> RelationSet:
    """Filtered relations. sweeps: 0 for labels and trees only (with stars=False) up to ``"steady"``.

    The graph's statistics tell the label relations' size beforehand. Up to ``local_bytes`` they are reduced in
    memory, in one job; beyond it by distributed reducers, whose key sets alone are stored. ``mode="chain"`` is
    always distributed.
    """
    rels = by_label(q, g)
    if sweeps == 0 and not stars:
        return rels
    cf = split(q)
    along = [u for u in filtering_order(q, cf) if u in cf.core_vertices] if stars else []
    counts = g.pair_counts()
    if mode == "keyset" and 16 * sum(counts.get((q.labels[a], q.labels[b]), 0) for a, b in q.edges) <= local_bytes:
        return local.reduce(rels, cf, along, sweeps)
    for tree in cf.trees:
        rels = reduce_tree(rels, tree)
    if not stars or sweeps == 0:
        return rels
    done, before = 0, None
    while along and (sweeps == "steady" or done < sweeps):
        for u in along if done % 2 == 0 else along[::-1]:
            rels = reduce_star(rels, u, mode)
        done += 1
        if sweeps == "steady":
            now = sizes(rels)
            if now == before:
                break
            before = now
    if sweeps == "steady":
        rels = RelationSet(rels.q, rels.base, rels.candidates, True, rels.semijoins)
    return rels


def label_only(q: QueryGraph, g: DataGraph) -> RelationSet:
    return by_label(q, g)


def trees_only(q: QueryGraph, g: DataGraph) -> RelationSet:
    return relation_filter(q, g, sweeps=0, stars=True)

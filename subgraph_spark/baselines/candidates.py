"""Candidate pruning as exploration systems do it, and relations made from candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.query.core import rooted
from subgraph_spark.query.pattern import QueryGraph
from subgraph_spark.session import cut


def spanning_tree(q: QueryGraph) -> list[tuple[int, int | None]]:
    """(vertex, parent) in breadth-first order from the vertex of highest degree."""
    root = max(range(q.n), key=lambda v: (q.degree(v), -v))
    return [(root, None), *((c, p) for p, c in rooted(q, root, set(q.edges)).edges)]


def label_candidates(q: QueryGraph, g: DataGraph) -> dict[int, DataFrame]:
    return {u: g.vertices.where(F.col("label") == q.labels[u]).select("v") for u in range(q.n)}


def _prune(q: QueryGraph, g: DataGraph, c: dict[int, DataFrame], u: int, others: list[int]) -> DataFrame:
    """Candidates of u with a neighbour among the candidates of each of ``others``."""
    out = c[u]
    for w in others:
        e = g.edges.where((F.col("la") == q.labels[u]) & (F.col("lb") == q.labels[w])).select("src", "dst")
        near = e.join(c[w].select(F.col("v").alias("dst")), "dst", "left_semi").select(F.col("src").alias("v")).distinct()
        out = out.join(near, "v", "left_semi")
    return cut(out)


def prune_candidates(q: QueryGraph, g: DataGraph, rounds: int | str = 2) -> dict[int, DataFrame]:
    """Rounds along the spanning tree, down and up in turn: a vertex is checked against neighbours visited before.

    ``"steady"`` checks all neighbours until no set changes.
    """
    c = label_candidates(q, g)
    order = [v for v, _ in spanning_tree(q)]
    if rounds == "steady":
        before = None
        while True:
            for u in order:
                c[u] = _prune(q, g, c, u, sorted(q.adjacent[u]))
            now = tuple(c[u].count() for u in range(q.n))
            if now == before:
                return c
            before = now
    for k in range(rounds):
        seq = order if k % 2 == 0 else order[::-1]
        place = {v: i for i, v in enumerate(seq)}
        for u in seq:
            earlier = [w for w in sorted(q.adjacent[u]) if place[w] < place[u]]
            if earlier:
                c[u] = _prune(q, g, c, u, earlier)
    return c


def relations_from_candidates(c: dict[int, DataFrame], q: QueryGraph, g: DataGraph) -> RelationSet:
    """Data edges with both ends in the candidate sets."""
    return RelationSet(q, by_label(q, g).base, dict(c))


def pruned_relations(q: QueryGraph, g: DataGraph, rounds: int | str) -> RelationSet:
    return relations_from_candidates(prune_candidates(q, g, rounds), q, g)


def aux_index(rels: RelationSet, shape: str = "all") -> DataFrame:
    """(eid, key, nbrs): grouped neighbours along the spanning tree's edges, or along all edges, low vertex to high."""
    q = rels.q
    edges = list(range(len(q.edges))) if shape == "all" else [q.eid(v, p) for v, p in spanning_tree(q) if p is not None]
    return rels.long(edges).groupBy("eid", F.col("a").alias("key")).agg(F.sort_array(F.collect_list("b")).alias("nbrs"))

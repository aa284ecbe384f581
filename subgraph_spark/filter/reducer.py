"""Reducers of the relation filter: full reducers of trees, and of the star around a vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.query.core import Tree
from subgraph_spark.session import cut


def _meet(rels: RelationSet, u: int, others: list[int]) -> DataFrame:
    """Keys of u that have a partner in the relation to each of ``others``."""
    edges = [rels.q.eid(u, w) for w in others]
    lower = [e for e in edges if rels.q.edges[e][0] == u]
    upper = [e for e in edges if e not in lower]
    rows = rels.long(edges)
    key = F.when(F.col("eid").isin(lower), F.col("a")) if lower and upper else (F.col("a") if lower else F.col("b"))
    if lower and upper:
        key = key.otherwise(F.col("b"))
    keys = rows.select("eid", key.alias("v")).distinct()
    if len(edges) == 1:
        return keys.select("v")
    return keys.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") == len(edges)).select("v")


def reduce_tree(rels: RelationSet, tree: Tree) -> RelationSet:
    """Leaf to root, then root to leaf; afterwards each tuple is in some match of the tree."""
    children: dict[int, list[int]] = {}
    for p, c in tree.edges:
        children.setdefault(p, []).append(c)
    cost = 2 * (len(tree.edges) - 1)
    for p in [tree.root, *(c for _, c in tree.edges)][::-1]:
        if p in children and (p != tree.root or len(children[p]) > 1 or len(tree.edges) > 1):
            rels = rels.restrict(p, cut(_meet(rels, p, children[p])))
    for p, c in tree.edges:
        if len(tree.edges) > 1:
            rels = rels.restrict(c, cut(_meet(rels, c, [p, *children.get(c, [])])), 0)
    return rels.restrict(tree.root, rels.candidates[tree.root], cost) if tree.root in rels.candidates else rels


def reduce_star(rels: RelationSet, u: int, mode: str = "keyset") -> RelationSet:
    """The star of u and all its neighbours. ``keyset`` meets distinct keys once; ``chain`` runs the semi-joins one by one."""
    near = sorted(rels.q.adjacent[u])
    cost = 2 * (len(near) - 1)
    if mode == "keyset":
        return rels.restrict(u, cut(_meet(rels, u, near)), cost)
    first, *rest = (rels.relation(rels.q.eid(u, w), u) for w in near)
    kept = first
    for r in rest:
        kept = kept.join(r.select("a"), "a", "left_semi")
    # the way back filters every other relation by what the first one holds now, which is this key set
    return rels.restrict(u, cut(kept.select(F.col("a").alias("v")).distinct()), cost)

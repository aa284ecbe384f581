"""The compared systems end to end, in the design space of filter, order, layout and enumeration."""

from __future__ import annotations

from collections.abc import Iterable, Iterator


import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.baselines import candidates, orders
from subgraph_spark.exec import local
from subgraph_spark.exec.common import columns, distinct_from, name
from subgraph_spark.exec.kernels import Enumerator, HashIndex
from subgraph_spark.exec.match import Prepared, enumerate_
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.plan.density import JoinPlan, make_plan
from subgraph_spark.query.core import rooted
from subgraph_spark.query.pattern import QueryGraph

#: The design space: model, filter, cost model, plan space, layout, extras of the enumeration.
DESIGN = [
    ("tree_index_explorer", "native", "candidate pruning", "cardinality", "greedy", "tree index", "none"),
    ("list_index_explorer", "native", "candidate pruning", "cardinality", "greedy", "adjacency list", "failing sets"),
    ("trie_multiway_joiner", "join", "label selection", "cardinality", "optimal", "trie", "set intersection"),
    ("sampled_multiway_joiner", "join", "label selection", "cardinality", "optimal", "adjacency list", "intersection caching"),
    ("holistic", "join", "label selection and semi-joins", "query density", "greedy", "encoded trie", "failing sets, caching, set intersection"),
]


def backtrack(rels: RelationSet, plan: JoinPlan, indexed: list[int], semantics: str, limit: int | None = None, **options) -> DataFrame:
    """Backtracking over an index of the edges ``indexed``; the other edges are looked up in the data graph's edges."""
    q, order, names = rels.q, plan.order, columns(rels.q)
    spark = rels.base.sparkSession
    shared = spark.sparkContext.broadcast(local.collect_relations(rels))
    rank = {u: i for i, u in enumerate(order)}
    first = rels.keys(order[0], intersect=True)

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mine = [b.column("v").to_numpy() for b in batches if b.num_rows]
        if not mine:
            return
        index, check = {}, {}
        for e, (x, y) in enumerate(q.edges):
            a, b = shared.value[e]
            u, w = (x, y) if rank[x] < rank[y] else (y, x)
            lists = HashIndex(a, b) if (u, w) == (x, y) else HashIndex(b, a)
            if e in indexed:
                index[u, w] = lists
            else:
                sets = {k: set(v.tolist()) for k, v in lists.map.items()}
                check[u, w] = lambda p, v, sets=sets: v in sets.get(p, ())
        run = Enumerator(q, order, index, np.unique(np.concatenate(mine)), semantics, limit=limit, check_edges=check, **options)
        yield from local._batches(run.run(), names)

    spread = first.repartition(spark.sparkContext.defaultParallelism, F.xxhash64("v"))
    out = spread.mapInArrow(work, ", ".join(f"{c} long" for c in names))
    return out if limit is None else out.limit(limit)


def _tree_edges(q: QueryGraph, order: tuple[int, ...]) -> list[int]:
    """Edges of the spanning tree; each vertex keeps one that leads to an earlier one, so candidates always exist."""
    tree = {q.eid(v, p) for v, p in candidates.spanning_tree(q) if p is not None}
    keep = []
    for i, v in enumerate(order[1:], 1):
        mine = [q.eid(v, w) for w in order[:i] if w in q.adjacent[v]]
        keep += [e for e in mine if e in tree] or mine[:1]
    return keep


def explore_tree(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """Tree-index explorer: two pruning rounds, path order, an index of tree edges, other edges by look-up."""
    rels = candidates.pruned_relations(q, g, 2)
    plan = orders.order_paths_tree(q, rels)
    return backtrack(rels, plan, _tree_edges(q, plan.order), semantics, limit, cache=False, intersect="merge_vec")


def explore_list(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """List-index explorer: three pruning rounds, adaptive path order, an index of all edges, failing sets."""
    rels = candidates.pruned_relations(q, g, 3)
    plan = orders.order_paths_list(q, rels)
    return backtrack(rels, plan, list(range(len(q.edges))), semantics, limit, cache=False, failing_sets=True, intersect="merge_vec")


def join_sampled(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """Sampled multiway joiner: label relations, catalogue order, direct enumeration with cached intersections."""
    rels = by_label(q, g)
    p = Prepared(q, rels, rels.cards(), orders.plan_sampled(q, g))
    return enumerate_(p, "seeds", semantics, limit, "small", layout="hash", intersect="hybrid_vec", cache=True, failing_sets=False)


def join_trie(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """Trie multiway joiner: label relations, exhaustive order, plain tries, set intersection without caching."""
    rels = by_label(q, g)
    p = Prepared(q, rels, rels.cards(), orders.plan_sampled(q, g))
    return enumerate_(p, "seeds", semantics, limit, "small", layout="trie", intersect="merge_vec", cache=False, failing_sets=False)


def join_pairwise(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """A chain of two-way joins, edge at a time, the smallest relation first."""
    rels = by_label(q, g)
    out, placed = None, []
    for e in orders.plan_pairwise(q, rels.cards()):
        a, b = q.edges[e]
        side = rels.relation(e).select(F.col("a").alias(name(a)), F.col("b").alias(name(b)))
        out = side if out is None else out.join(side, [name(x) for x in (a, b) if x in placed])
        for x in (a, b):
            if x not in placed:
                rule = distinct_from(q, x, placed) if semantics == "iso" else None
                out = out if rule is None else out.where(rule)
                placed.append(x)
    out = out.select(*columns(q))
    return out if limit is None else out.limit(limit)


def explore_plain(q: QueryGraph, g: DataGraph, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """Plain backtracking: labels only, breadth-first order, no pruning."""
    rels = by_label(q, g)
    order = (0, *(c for _, c in rooted(q, 0, set(q.edges)).edges))
    plan = make_plan(q, order)
    return backtrack(rels, plan, _tree_edges(q, order), semantics, limit, cache=False, intersect="merge_vec")


def brute_force(q: QueryGraph, vertices: list[tuple[int, int]], edges: set[tuple[int, int]], semantics: str = "hom") -> list[tuple[int, ...]]:
    """All label-consistent tuples checked one by one, for tiny graphs in memory."""
    from itertools import product

    of = [[v for v, label in vertices if label == want] for want in q.labels]
    ok = lambda m: all((m[a], m[b]) in edges for a, b in q.edges) and (semantics == "hom" or len(set(m)) == q.n)
    return sorted(m for m in product(*of) if ok(m))



SYSTEMS = {"explore_tree": explore_tree, "explore_list": explore_list, "join_sampled": join_sampled, "join_trie": join_trie, "join_pairwise": join_pairwise, "explore_plain": explore_plain}

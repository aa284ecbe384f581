"""Orders of the compared systems: sampled catalogue with exhaustive or greedy search, and path-based orders."""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.baselines.candidates import spanning_tree
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.plan.density import JoinPlan, make_plan
from subgraph_spark.query.core import rooted, split
from subgraph_spark.query.pattern import QueryGraph

#: Largest query that the exhaustive search takes.
OPTIMAL_LIMIT = 10


def build_catalogue(q: QueryGraph, g: DataGraph, h: int = 3, sample: int = 1000) -> DataFrame:
    """(pattern_key, mu, n_sample): mean extensions of sampled tuples of patterns with up to h - 1 vertices.

    A key names the base edge and the new vertex with the placed ends it joins; all are found from a hash
    sample of at most about ``sample`` tuples per relation, so the cost is bounded.
    """
    rels = by_label(q, g)
    cards = rels.cards()
    rows = [(f"edge:{e}", float(n), n) for e, n in cards.items()]
    for e, (a, b) in enumerate(q.edges):
        if h < 3 or not cards[e]:
            continue
        step = max(1, cards[e] // sample)
        base = rels.relation(e).where(F.pmod(F.xxhash64("a", "b"), F.lit(step)) == 0)
        for w in sorted((q.adjacent[a] | q.adjacent[b]) - {a, b}):
            ends = [x for x in (a, b) if w in q.adjacent[x]]
            out = base
            for i, x in enumerate(ends):
                side = rels.relation(q.eid(x, w), x).select(F.col("a").alias("a" if x == a else "b"), F.col("b").alias("w"))
                out = out.join(side, ["a" if x == a else "b", *(["w"] if i else [])])
            n, m = base.count(), out.count()
            rows.append((f"ext:{e}:{w}:{','.join(map(str, ends))}", m / n if n else 0.0, n))
    return g.spark.createDataFrame(rows, "pattern_key string, mu double, n_sample long")


class Estimates:
    """Cardinalities of vertex sets from a catalogue."""

    def __init__(self, q: QueryGraph, catalogue: DataFrame):
        self.q = q
        self.mu = {r["pattern_key"]: r["mu"] for r in catalogue.collect()}  # query-sized

    def extension(self, placed: frozenset[int], w: int) -> float:
        """The least mean over catalogue entries that the placed part offers."""
        q, near = self.q, sorted(self.q.adjacent[w] & placed)
        best = None
        for e, (a, b) in enumerate(q.edges):
            if a in placed and b in placed:
                ends = [x for x in (a, b) if x in near]
                m = self.mu.get(f"ext:{e}:{w}:{','.join(map(str, ends))}") if ends else None
                if m is not None and (best is None or m < best):
                    best = m
        if best is None:
            x = near[0]
            sizes = [self.mu[f"edge:{q.eid(x, y)}"] for y in q.adjacent[x] & placed]
            best = self.mu[f"edge:{q.eid(x, w)}"] / max(1.0, max(sizes, default=1.0) ** 0.5)
        return best


def plan_optimal(q: QueryGraph, catalogue: DataFrame) -> JoinPlan:
    """Dynamic programming over connected vertex sets; the least sum of estimated intermediates."""
    if q.n > OPTIMAL_LIMIT:
        return plan_greedy_sampled(q, catalogue)
    est = Estimates(q, catalogue)

    @lru_cache(maxsize=None)
    def best(placed: frozenset[int]) -> tuple[float, float, tuple[int, ...]]:
        """(cost, size, order) of a connected set."""
        if len(placed) == 2:
            a, b = sorted(placed)
            n = est.mu[f"edge:{q.eid(a, b)}"]
            return n, n, (a, b)
        options = []
        for w in placed:
            rest = placed - {w}
            if q.adjacent[w] & rest and _connected(q, rest):
                cost, size, order = best(rest)
                size *= est.extension(rest, w)
                options.append((cost + size, size, (*order, w)))
        return min(options)

    return make_plan(q, best(frozenset(range(q.n)))[2])


def _connected(q: QueryGraph, vertices: frozenset[int]) -> bool:
    todo, seen = [min(vertices)], {min(vertices)}
    while todo:
        for w in q.adjacent[todo.pop()] & vertices - seen:
            seen.add(w)
            todo.append(w)
    return seen == set(vertices)


def plan_greedy_sampled(q: QueryGraph, catalogue: DataFrame) -> JoinPlan:
    """The smallest edge first, then always the vertex with the smallest estimated extension."""
    est = Estimates(q, catalogue)
    order = list(min(q.edges, key=lambda e: (est.mu[f"edge:{q.eid(*e)}"], e)))
    while len(order) < q.n:
        near = {w for v in order for w in q.adjacent[v]} - set(order)
        order.append(min(near, key=lambda w: (est.extension(frozenset(order), w), w)))
    return make_plan(q, tuple(order))


def plan_sampled(q: QueryGraph, g: DataGraph, h: int = 3) -> JoinPlan:
    """What the sampled joiner does: exhaustive for small queries, greedy for large ones."""
    return plan_optimal(q, build_catalogue(q, g, h))


def tree_weights(q: QueryGraph, rels: RelationSet, root: int, edges: list[tuple[int, int]]) -> dict[int, DataFrame]:
    """For each vertex (v, w): how many embeddings the tree below it has, by a dynamic program from the leaves."""
    weights: dict[int, DataFrame] = {}
    for parent, child in reversed(edges):
        rel = rels.relation(q.eid(parent, child), parent)
        if child in weights:
            rel = rel.join(weights[child].select(F.col("v").alias("b"), "w"), "b")
        else:
            rel = rel.withColumn("w", F.lit(1.0))
        mine = rel.groupBy(F.col("a").alias("v")).agg(F.sum("w").alias("w"))
        if parent in weights:
            mine = mine.join(weights[parent].withColumnRenamed("w", "x"), "v").select("v", (F.col("w") * F.col("x")).alias("w"))
        weights[parent] = mine
    return weights


def order_paths_tree(q: QueryGraph, rels: RelationSet) -> JoinPlan:
    """Root-to-leaf paths of the spanning tree, core parts first, the path with fewest embeddings first."""
    tree = spanning_tree(q)
    parent = dict(tree)
    leaves = [v for v, _ in tree if v not in set(parent.values())]
    core = split(q).core_vertices or frozenset(range(q.n))
    paths = []
    for leaf in leaves:
        path, v = [], leaf
        while v is not None:
            path.append(v)
            v = parent[v]
        path = path[::-1]
        inside = [v for v in path if v in core]
        if len(inside) > 1:
            w = tree_weights(q, rels, inside[0], list(zip(inside, inside[1:], strict=False)))[inside[0]]
            paths.append((w.agg(F.coalesce(F.sum("w"), F.lit(0.0))).first()[0], inside))
    order: list[int] = []
    for _, path in sorted(paths):
        order += [v for v in path if v not in order]
    order = _complete(q, order, core)
    rest = [v for v, _ in tree if v not in order]
    return make_plan(q, tuple(_complete(q, order + [v for v in rest if v not in order], frozenset(range(q.n)))))


def _complete(q: QueryGraph, wish: list[int], pool: frozenset[int]) -> list[int]:
    """A connected order of pool that keeps the wished one where it can."""
    left = [*dict.fromkeys([*wish, *sorted(pool)])]
    out = [left.pop(0)]
    while left:
        v = next(v for v in left if q.adjacent[v] & set(out))
        left.remove(v)
        out.append(v)
    return out


def order_paths_list(q: QueryGraph, rels: RelationSet) -> JoinPlan:
    """Adaptive: among extendable vertices, the one whose tree-like paths below hold fewest embeddings; forest last."""
    core = split(q).core_vertices or frozenset(range(q.n))
    sizes = {u: rels.keys(u).count() for u in core}
    root = min(core, key=lambda v: (sizes[v] / max(1, q.degree(v)), v))
    below = rooted(q, root, set(q.edges))
    child: dict[int, list[int]] = {}
    for p, c in below.edges:
        child.setdefault(p, []).append(c)

    def weight(v: int) -> float:
        edges, todo = [], [v]
        while todo:
            x = todo.pop(0)
            edges += [(x, c) for c in child.get(x, []) if c in core]
            todo += [c for c in child.get(x, []) if c in core]
        if not edges:
            return float(sizes.get(v, 0))
        return tree_weights(q, rels, v, edges)[v].agg(F.coalesce(F.sum("w"), F.lit(0.0))).first()[0]

    weights = {v: weight(v) for v in core}
    order = [root]
    while len(order) < q.n:
        near = {w for v in order for w in q.adjacent[v]} - set(order)
        inner = near & core
        order.append(min(inner or near, key=lambda v: (weights.get(v, 0.0), v)))
    return make_plan(q, tuple(order))


def plan_pairwise(q: QueryGraph, cards: dict[int, int]) -> list[int]:
    """Edge order of a left-deep chain: connected, the smallest relation first."""
    left, out, seen = set(range(len(q.edges))), [], set()
    while left:
        options = [e for e in left if not seen or set(q.edges[e]) & seen]
        e = min(options, key=lambda x: (cards.get(x, 0), x))
        out.append(e)
        left.remove(e)
        seen |= set(q.edges[e])
    return out


def pairs_of(q: QueryGraph) -> list[tuple[int, int]]:
    """Edge pairs that share a vertex, for two-way join sizes."""
    return [(i, j) for i, j in combinations(range(len(q.edges)), 2) if set(q.edges[i]) & set(q.edges[j])]

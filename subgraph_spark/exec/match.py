"""The end-to-end call: filter, plan, choose a physical operator, enumerate; and the technique grid behind it."""

from __future__ import annotations

import warnings
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec import arrays, blocks, bushy, local, stepwise
from subgraph_spark.exec.common import columns, empty, name
from subgraph_spark.filter.filters import relation_filter
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.plan import density
from subgraph_spark.plan.density import JoinPlan
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph

#: Default kernels: compact blocks and caching for small queries, vector hybrid and failing sets for large ones.
PROFILES = {
    "small": {"intersect": "blocks", "cache": True, "failing_sets": False, "layout": "encoded"},
    "large": {"intersect": "hybrid_vec", "cache": True, "failing_sets": True, "layout": "encoded"},
}
PHYSICAL = ("stepwise", "arrays", "blocks", "cells", "seeds", "bushy")


@dataclass(frozen=True)
class Prepared:
    q: QueryGraph
    rels: RelationSet
    cards: dict[int, int]
    plan: JoinPlan


def prepare(q: QueryGraph, g: DataGraph, sweeps: int | str = 2, mode: str = "keyset") -> Prepared:
    """Filtered relations, their sizes, and the density plan that uses them."""
    rels = relation_filter(q, g, sweeps, mode=mode)
    cards = rels.cards()
    return Prepared(q, rels, cards, density.plan(q, cards))


#: Bytes of filtered relations below which every task builds the whole encoded layout: 16 per tuple.
SMALL_BYTES = 16 << 20


def choose(p: Prepared, limit: int | None = None) -> str:
    """A physical operator by the relations' size and the query's shape.

    Cyclic queries over small relations run the profile's kernel on the encoded layout in every task; so do long
    queries and those with a limit as far as relations may be broadcast at all. Others take DataFrame steps.
    """
    size = 16 * sum(p.cards.values())
    if split(p.q).core_vertices and size <= SMALL_BYTES:
        return "seeds"
    return "seeds" if size <= local.SEED_BYTES and (p.q.n > 8 or limit is not None) else "stepwise"


def enumerate_(p: Prepared, physical: str = "stepwise", semantics: str = "hom", limit: int | None = None, profile: str = "small", **options) -> DataFrame:
    if not all(p.cards.values()):
        return empty(p.rels)
    kernel = {k: v for k, v in (PROFILES[profile] | options).items() if k in ("intersect", "cache", "failing_sets", "layout")}
    if physical == "stepwise":
        out = stepwise.run(p.rels, p.plan, semantics, options.get("cache", False), options.get("proposer", "row"))
    elif physical == "arrays":
        by = arrays if arrays.longest(p.rels) <= arrays.LONGEST else stepwise
        out = by.run(p.rels, p.plan, semantics)
    elif physical == "bushy":
        out = bushy.run(p.rels, p.cards, semantics)
    elif physical == "blocks":
        out = blocks.run(p.rels, p.plan, semantics)
    elif physical == "cells":
        out = local.cells(p.rels, p.plan, semantics, cards=p.cards, **kernel)
    elif physical == "seeds":
        return local.seeds(p.rels, p.plan, semantics, limit=limit, cards=p.cards, **kernel)
    else:
        raise ValueError(f"no physical operator {physical!r}; there are {', '.join(PHYSICAL)}")
    return out if limit is None else out.limit(limit)


def match(q: QueryGraph, g: DataGraph, semantics: str = "hom", physical: str | None = None, profile: str = "small", limit: int | None = None, sweeps: int | str = 2, **options) -> DataFrame:
    """All matches of q in g, one row each with columns u0.. in the order of q's vertices."""
    if semantics not in ("hom", "iso"):
        raise ValueError("semantics is hom or iso")
    if q.n == 1:
        return g.vertices.where(F.col("label") == q.labels[0]).select(F.col("v").alias(name(0)))
    p = prepare(q, g, sweeps)
    return enumerate_(p, physical or choose(p, limit), semantics, limit, profile, **options)


def count(q: QueryGraph, g: DataGraph) -> DataFrame:
    """(n) homomorphisms without expanding the vertices outside the core.

    Every tuple of the core is weighted by the products of its trees' counts, computed from the leaves up.
    """
    p = prepare(q, g)
    cf = split(q)
    if not all(p.cards.values()):
        return g.spark.createDataFrame([(0,)], "n long")
    weights: dict[int, DataFrame] = {}
    for tree in cf.trees:
        for parent, child in reversed(tree.edges):
            rel = p.rels.relation(q.eid(parent, child), parent)
            if child in weights:
                rel = rel.join(weights[child].select(F.col("v").alias("b"), "w"), "b")
            else:
                rel = rel.withColumn("w", F.lit(1).cast("long"))
            w = rel.groupBy(F.col("a").alias("v")).agg(F.sum("w").alias("w"))
            if parent in weights:
                w = w.join(weights[parent].withColumnRenamed("w", "x"), "v").select("v", (F.col("w") * F.col("x")).alias("w"))
            weights[parent] = w
    if not cf.core_vertices:
        return weights[cf.trees[0].root].agg(F.coalesce(F.sum("w"), F.lit(0)).cast("long").alias("n"))
    core = sorted(cf.core_vertices)
    sub = QueryGraph(tuple(q.labels[v] for v in core), tuple(sorted((core.index(a), core.index(b)) for a, b in cf.core_edges)))
    base = p.rels.base.join(F.broadcast(g.spark.createDataFrame([(q.eid(core[a], core[b]), e) for e, (a, b) in enumerate(sub.edges)], "eid int, new int")), "eid").select(F.col("new").alias("eid"), "a", "b")
    rels = RelationSet(sub, base, {core.index(u): c for u, c in p.rels.candidates.items() if u in cf.core_vertices})
    rows = stepwise.run(rels, density.plan(sub, {e: p.cards[q.eid(core[a], core[b])] for e, (a, b) in enumerate(sub.edges)}))
    factor = F.lit(1).cast("long")
    for v in core:
        if v in weights:
            i = core.index(v)
            rows = rows.join(weights[v].select(F.col("v").alias(name(i)), F.col("w").alias(f"w{i}")), name(i))
            factor = factor * F.col(f"w{i}")
    return rows.agg(F.coalesce(F.sum(factor), F.lit(0)).cast("long").alias("n"))


def exists(q: QueryGraph, g: DataGraph) -> bool:
    return bool(match(q, g, "iso").limit(1).count())


def estimate(q: QueryGraph, g: DataGraph, fraction: float, seed: int = 1) -> float:
    """Homomorphisms estimated from a hash sample of the first vertex's values."""
    p = prepare(q, g)
    if not all(p.cards.values()):
        return 0.0
    u = p.plan.order[0]
    keep = p.rels.keys(u).where(F.pmod(F.xxhash64("v", F.lit(seed)), F.lit(10_000)) < int(fraction * 10_000))
    sampled = p.rels.restrict(u, keep if u not in p.rels.candidates else keep.join(p.rels.candidates[u], "v", "left_semi"))
    return stepwise.run(sampled, p.plan).count() / fraction


def tree_query(q: QueryGraph, g: DataGraph) -> DataFrame:
    """Acyclic queries: full reducer, then two-way joins that never make a tuple in vain."""
    if split(q).core_vertices:
        raise ValueError("the query has a cycle")
    return match(q, g, physical="stepwise")


def run(q: QueryGraph, g: DataGraph, filter: str = "semijoin", order: str = "density", layout: str = "encoded", intersect: str = "hybrid_vec", cache: bool = True, failing_sets: bool = False, semantics: str = "hom", limit: int | None = None) -> DataFrame:
    """One cell of the technique grid, through the local kernel."""
    from subgraph_spark.baselines import candidates, orders

    filters = {"semijoin": lambda: relation_filter(q, g), "label": lambda: by_label(q, g), "tree": lambda: candidates.pruned_relations(q, g, 2), "list": lambda: candidates.pruned_relations(q, g, 3)}
    rels = filters[filter]()
    cards = rels.cards()
    if intersect == "blocks" and layout == "hash":
        warnings.warn("compact blocks need positions; the hash layout uses hybrid_vec instead", stacklevel=2)
        intersect = "hybrid_vec"
    plans = {"density": lambda: density.plan(q, cards), "optimal": lambda: orders.plan_sampled(q, g), "tree": lambda: orders.order_paths_tree(q, rels), "list": lambda: orders.order_paths_list(q, rels)}
    p = Prepared(q, rels, cards, plans[order]())
    return enumerate_(p, "seeds", semantics, limit, "small", layout=layout, intersect=intersect, cache=cache, failing_sets=failing_sets)


def explain(q: QueryGraph, g: DataGraph) -> dict:
    """What the engine decides for a query: core, forest, nuclei, filtering order, sizes, order, utility, physical."""
    from subgraph_spark.filter.filters import filtering_order
    from subgraph_spark.query.nuclei import walk

    cf, p = split(q), prepare(q, g)
    nuclei = [{"r": x.r, "s": x.s, "k": x.k, "vertices": sorted(x.vertices)} for x in walk([density.build_tree(q)])]
    return {
        "core": sorted(cf.core_vertices),
        "trees": [{"root": t.root, "edges": list(t.edges)} for t in cf.trees],
        "nuclei": nuclei,
        "filtering_order": filtering_order(q),
        "cards": p.cards,
        "order": p.plan.order,
        "utility": p.plan.utility,
        "steps": density.steps(q, p.plan),
        "physical": choose(p),
        "columns": columns(q),
    }

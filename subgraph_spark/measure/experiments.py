"""The experiment matrix on the stand-in graphs: every experiment is a function that returns report rows."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.baselines import candidates, orders, systems
from subgraph_spark.exec.match import Prepared, enumerate_, match
from subgraph_spark.filter.filters import relation_filter
from subgraph_spark.filter.relations import by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.measure import measures
from subgraph_spark.plan import density
from subgraph_spark.query.catalogue import pattern
from subgraph_spark.query.pattern import QueryGraph

SCHEMA = "graph string, query string, technique string, stage string, ms double, rows long, status string"
#: Results and seconds at which a large query stops.
LARGE_LIMIT, LARGE_SECONDS = 100_000, 300.0

FILTERS = {
    "semijoin": lambda q, g: relation_filter(q, g),
    "label": by_label,
    "candidate_2": lambda q, g: candidates.pruned_relations(q, g, 2),
    "candidate_3": lambda q, g: candidates.pruned_relations(q, g, 3),
}


def plans(q: QueryGraph, g: DataGraph, rels) -> dict:
    """The four orders that are compared."""
    return {"density": density.plan(q, rels.cards()), "sampled": orders.plan_sampled(q, g), "paths_tree": orders.order_paths_tree(q, rels), "paths_list": orders.order_paths_list(q, rels)}


def _row(graph: str, query: str, technique: str, stage: str, began: float, n: int, status: str = "ok") -> tuple:
    return (graph, query, technique, stage, 1000 * (time.perf_counter() - began), n, status)


def report(spark: SparkSession, rows: Iterable[tuple]) -> DataFrame:
    return spark.createDataFrame(list(rows), SCHEMA)


def overall(g: DataGraph, graph: str, queries: dict[str, QueryGraph], semantics: str = "hom", limit: int | None = None, names: tuple[str, ...] = ("explore_tree", "explore_list", "join_sampled", "join_pairwise")) -> list[tuple]:
    """Query time of the holistic method and the compared systems: small queries whole, large ones up to a limit."""
    rows = []
    for label, q in queries.items():
        for system in ("holistic", *names):
            began = time.perf_counter()
            run = (lambda q=q: match(q, g, semantics, profile="large" if limit else "small", limit=limit)) if system == "holistic" else (lambda q=q, s=system: systems.SYSTEMS[s](q, g, semantics, limit))
            rows.append(_row(graph, label, system, "query", began, run().count()))
    return rows


def filters(g: DataGraph, graph: str, queries: dict[str, QueryGraph]) -> list[tuple]:
    """Relation sizes, summed over the query's edges, of each filter."""
    rows = []
    for label, q in queries.items():
        for technique, f in FILTERS.items():
            began = time.perf_counter()
            rows.append(_row(graph, label, technique, "filter", began, sum(f(q, g).cards().values())))
    return rows


def average_cardinalities(g: DataGraph, graph: str, queries: dict[str, QueryGraph]) -> list[tuple]:
    """(graph, query, technique, average): tuples per relation after each filter."""
    return [(graph, label, t, round(measures.average_cardinality(f(q, g)), 6)) for label, q in queries.items() for t, f in FILTERS.items()]


def plan_effects(g: DataGraph, graph: str, queries: dict[str, QueryGraph], semantics: str = "hom", limit: int | None = None, failing: bool = False) -> list[tuple]:
    """Four orders with caching (or failing sets) off and on: intermediates, results, intersections, failures."""
    rows = []
    for label, q in queries.items():
        rels = relation_filter(q, g)
        if not all(rels.cards().values()):
            continue
        for technique, p in plans(q, g, rels).items():
            for on in (False, True):
                began = time.perf_counter()
                c = measures.kernel_counters(rels, p.order, semantics=semantics, limit=limit, cache=on and not failing, failing_sets=on and failing)
                name = f"{technique}{'+' if on else '-'}{'failing_sets' if failing else 'cache'}"
                rows.append(_row(graph, label, name, "intermediates", began, sum(c.intermediates[:-1])))
                rows += [_row(graph, label, name, s, began, n) for s, n in (("results", c.results), ("intersections", c.intersections), ("empties", c.empties), ("conflicts", c.conflicts), ("skipped", c.skipped))]
    return rows


def layouts(g: DataGraph, graph: str, queries: dict[str, QueryGraph]) -> list[tuple]:
    """Three layouts by five intersections through the local kernel; the base of the speed-up is trie with merge."""
    rows = []
    for label, q in queries.items():
        rels = relation_filter(q, g)
        order = density.plan(q, rels.cards()).order
        for layout in ("trie", "encoded", "hash"):
            for method in ("merge", "merge_vec", "hybrid", "hybrid_vec", "blocks"):
                began = time.perf_counter()
                c = measures.kernel_counters(rels, order, layout=layout, intersect=method)
                rows.append(_row(graph, label, f"{layout}/{method}", "enumeration", began, c.results))
    return rows


def speedups(rows: list[tuple]) -> list[tuple]:
    """(graph, query, technique, speed-up) of layout rows over plain trie with merge."""
    base = {(r[0], r[1]): r[4] for r in rows if r[2] == "trie/merge"}
    return [(r[0], r[1], r[2], measures.speedup(base[r[0], r[1]], r[4])) for r in rows]


def large(g: DataGraph, graph: str, n: int, dense: bool, count: int = 2, limit: int = LARGE_LIMIT, seconds: float = LARGE_SECONDS, semantics: str = "iso") -> list[tuple]:
    """Sampled queries under both limits: (query, vertices, edges, results, status)."""
    from subgraph_spark.query.sampler import query_set

    rows = []
    for k, (q, _) in enumerate(query_set(g, n, dense, count)):
        found = measures.counted(lambda q=q: match(q, g, semantics, profile="large", limit=limit, physical="seeds"), seconds)
        rows.append((f"{graph}:{n}:{'dense' if dense else 'sparse'}:{k}", q.n, len(q.edges), found["rows"], found["status"]))
    return rows


def sweeps(g: DataGraph, graph: str, queries: dict[str, QueryGraph]) -> list[tuple]:
    """Relation sizes after 0, 1, 2 and all sweeps."""
    rows = []
    for label, q in queries.items():
        for n in (0, 1, 2, "steady"):
            began = time.perf_counter()
            rows.append(_row(graph, label, f"sweeps_{n}", "filter", began, sum(relation_filter(q, g, n).cards().values())))
    return rows


def equivalence(g: DataGraph, graph: str, queries: dict[str, QueryGraph]) -> list[tuple]:
    """Differences per step between exploration over steady candidates and joins over steady relations."""
    rows = []
    for label, q in queries.items():
        began = time.perf_counter()
        left = candidates.pruned_relations(q, g, "steady")
        right = relation_filter(q, g, "steady")
        order = density.plan(q, right.cards()).order
        rows.append(_row(graph, label, "exploration=join", "steps", began, sum(measures.compare_steps(q, g, left, right, order))))
    return rows


def size_sweep(g: DataGraph, graph: str, sizes: tuple[int, ...] = (4, 8, 16), count: int = 2, dense: bool = True, limit: int = LARGE_LIMIT) -> list[tuple]:
    """Sampled queries of growing size."""
    from subgraph_spark.query.sampler import query_set

    rows = []
    for n in sizes:
        for k, (q, _) in enumerate(query_set(g, n, dense, count)):
            p_rels = relation_filter(q, g)
            for technique, plan in {"holistic": density.plan(q, p_rels.cards()), "sampled": orders.plan_sampled(q, g, 2)}.items():
                began = time.perf_counter()
                p = Prepared(q, p_rels, p_rels.cards(), plan)
                rows.append(_row(graph, f"{n}:{k}", technique, "query", began, enumerate_(p, "seeds", "iso", limit, "large").count()))
    return rows


def small_queries(names: Iterable[str] = ("triangle", "square", "diamond", "clique4", "tailed_triangle", "path4")) -> dict[str, QueryGraph]:
    return {n: pattern(n) for n in names}


def summary(rows: DataFrame) -> DataFrame:
    """Rollup of a report: by graph, by graph and technique, and all."""
    return rows.rollup("graph", "technique").agg(F.count("*").alias("runs"), F.avg("ms").alias("ms"), F.sum("rows").alias("rows"))

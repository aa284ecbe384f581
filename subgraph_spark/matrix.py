"""The experiment matrix as queries: workloads of small and large patterns, what each technique gives, and measures of cost.

Values that do not depend on the machine have SQL; times are in the reports of ``measure.experiments``.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark import plan_queries
from subgraph_spark.baselines import candidates, orders
from subgraph_spark.exec.match import enumerate_, estimate, exists, match, prepare
from subgraph_spark.filter.filters import relation_filter
from subgraph_spark.filter.relations import by_label
from subgraph_spark.graph import helpers, sources
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.layout import encode as layout
from subgraph_spark.measure import experiments, measures
from subgraph_spark.plan import controls, density
from subgraph_spark.query.catalogue import pattern
from subgraph_spark.query.pattern import QueryGraph, parse
from subgraph_spark.session import checkpoint_root, stored
from subgraph_spark.workload_sql import average_sql, cards_sql, filter_sql, graph_sql, match_sql, prune_sql, staged_sql, with_graph

Query = Callable[[SparkSession, str], DataFrame]
TRIANGLE, TAILED, SQUARE, BOWTIE = (pattern(n) for n in ("triangle", "tailed_triangle", "square", "bowtie"))
#: Small queries by graph: those of the second graph whose results stay below a few hundred thousand at the test scale.
SMALL = {"social4": ("triangle", "square", "tailed_triangle"), "web_like": ("triangle", "clique4")}
#: Large queries: vertices by graph.
LARGE = {"bio44": 20, "lexical5": 20, "citation20": 32, "social25": 32, "coauthor15": 32}
SIZES = (4, 8, 16)
SYSTEMS = ("holistic", "explore_tree", "explore_list", "join_sampled", "join_pairwise")
ORDERS_TRIED = ("density", "sampled", "paths_tree", "paths_list")
INTERSECTIONS = ("merge", "merge_vec", "hybrid", "hybrid_vec", "blocks")
FILTERED = ("triangle", "square", "tailed_triangle")


def _on(name: str, f: Callable[[DataGraph], DataFrame]) -> Query:
    from subgraph_spark.workloads import graph

    return lambda spark, sf_dir: f(graph(spark, sf_dir, name))


def _rows(name: str, f: Callable[[DataGraph], list[tuple]], schema: str) -> Query:
    return _on(name, lambda g: g.spark.createDataFrame(f(g), schema))


def _small(names) -> dict[str, QueryGraph]:
    return {n: pattern(n) for n in names}


REPORT = "graph string, query string, technique string, stage string, rows long"


def _report(rows: list[tuple], stage: str | None = None) -> list[tuple]:
    return [(r[0], r[1], r[2], r[3], r[5]) for r in rows if stage in (None, r[3])]


def _by_system(graph: str) -> DataFrame:
    return lambda g: _report(experiments.overall(g, graph, _small(SMALL[graph])))


def _large(graph: str, n: int, dense: bool) -> Query:
    return _rows(graph, lambda g: experiments.large(g, graph, n, dense), "query string, vertices long, edges long, results long, status string")


def _mean(g: DataGraph) -> DataFrame:
    """(graph, technique, mean, queries): the mean over a set of queries, of the relation sizes after each filter."""
    rows = experiments.report(g.spark, experiments.filters(g, "social25", _small(FILTERED)))
    return measures.set_mean(rows, "rows").withColumn("mean", F.round("mean", 6))


def _cdf(g: DataGraph) -> DataFrame:
    """(technique, rows, share): the cumulative distribution over the same set."""
    rows = experiments.report(g.spark, experiments.filters(g, "social25", _small(FILTERED)))
    return measures.cdf(rows, "rows", "technique").select("technique", "rows", "share")


def _unsolved(g: DataGraph) -> DataFrame:
    rows = experiments.report(g.spark, experiments.filters(g, "social25", _small(FILTERED)))
    return measures.unsolved(rows)


def _stages(g: DataGraph) -> list[tuple]:
    """(stage, measured) of one query; each stage has a time, and the sums fit."""
    t = measures.stage_times(TAILED, g)
    fits = abs(t["preprocessing"] - t["filtering"] - t["ordering"] - t["encoding"]) < 1e-6 and abs(t["query"] - t["preprocessing"] - t["enumeration"]) < 1e-6
    return [(s, ms >= 0 and fits) for s, ms in t.items()]


def _speedup(g: DataGraph) -> list[tuple]:
    """(technique, speed-up over plain trie with merge)."""
    return [(t, float(x)) for _, _, t, x in experiments.speedups(experiments.layouts(g, "social4", _small(("diamond",))))]


def _catalogue_orders(g: DataGraph) -> DataFrame:
    """Matches along the greedy order of a sampled catalogue."""
    q = pattern("house")
    p = prepare(q, g)
    order = orders.plan_greedy_sampled(q, orders.build_catalogue(q, g, 2))
    return enumerate_(type(p)(q, p.rels, p.cards, order), "stepwise")


def _along(q: QueryGraph, make: Callable[[QueryGraph, dict], object]) -> Callable[[DataGraph], DataFrame]:
    def run(g: DataGraph) -> DataFrame:
        p = prepare(q, g)
        return enumerate_(type(p)(q, p.rels, p.cards, make(q, p.cards)), "stepwise")

    return run


def _forest_index(g: DataGraph) -> DataFrame:
    """Matches of the tailed triangle with the tail's relation as a hashed or broadcast build side."""
    core = match(TRIANGLE, g)
    tail = layout.forest_index(by_label(TAILED, g).relation(TAILED.eid(0, 3), 0))
    return core.join(tail.select(F.col("a").alias("u0"), F.col("b").alias("u3")), "u0").select("u0", "u1", "u2", "u3")


def queries() -> dict[str, Query]:
    out: dict[str, Query] = dict(plan_queries.queries())
    for graph in SMALL:
        out[f"experiment_overall_{graph}"] = _rows(graph, _by_system(graph), REPORT)
        for name in SMALL[graph]:
            if graph != "social4":
                out[f"match_hom_{graph}_{name}"] = _on(graph, lambda g, q=pattern(name): match(q, g))
        out[f"experiment_plans_{graph}"] = _rows(graph, lambda g, x=graph: _report(experiments.plan_effects(g, x, _small(("square", "diamond")))), REPORT)
        out[f"experiment_plans_results_{graph}"] = _rows(graph, lambda g, x=graph: _report(experiments.plan_effects(g, x, _small(("square", "diamond"))), "results"), REPORT)
        out[f"experiment_layouts_{graph}"] = _rows(graph, lambda g, x=graph: _report(experiments.layouts(g, x, _small(("triangle", "diamond")))), REPORT)
    for graph in ("social4", "web_like", "social25", "citation20", "bio44"):
        out[f"experiment_filters_{graph}"] = _rows(graph, lambda g, x=graph: experiments.average_cardinalities(g, x, _small(FILTERED)), "graph string, query string, technique string, average double")
        out[f"experiment_sweeps_{graph}"] = _rows(graph, lambda g, x=graph: _report(experiments.sweeps(g, x, _small(("triangle", "square")))), REPORT)
    for graph in ("social4", "social25"):
        out[f"experiment_equivalence_{graph}"] = _rows(graph, lambda g, x=graph: _report(experiments.equivalence(g, x, _small(FILTERED))), REPORT)
    out["experiment_failing_sets_coauthor15"] = _rows("coauthor15", lambda g: _report(experiments.plan_effects(g, "coauthor15", {"bowtie": _repeated()}, "iso", None, True), "results"), REPORT)
    for graph, n in LARGE.items():
        for dense in (True, False):
            out[f"large_{graph}_{n}_{'dense' if dense else 'sparse'}"] = _large(graph, n, dense)
    for n in SIZES:
        out[f"experiment_sizes_social25_{n}"] = _rows("social25", lambda g, n=n: _report(experiments.size_sweep(g, "social25", (n,))), REPORT)
    out["measure_mean_social25"] = _on("social25", _mean)
    out["measure_cdf_social25"] = _on("social25", _cdf)
    out["measure_unsolved_social25"] = _on("social25", _unsolved)
    out["measure_stage_times"] = _rows("social4", _stages, "stage string, measured boolean")
    out["measure_speedups"] = _rows("social4", _speedup, "technique string, speedup double")
    out["measure_average_cardinality_triangle"] = _rows("social4", lambda g: [(round(measures.average_cardinality(relation_filter(TRIANGLE, g)), 6),)], "average double")
    out["measure_pruning_ratio_triangle"] = _rows("social25", lambda g: [(round(measures.pruning_ratio(relation_filter(TRIANGLE, g), by_label(TRIANGLE, g)), 6),)], "ratio double")
    out["measure_layout_bytes_triangle"] = _rows("social4", lambda g: [(measures.layout_bytes((p := prepare(TRIANGLE, g, "steady")).rels, p.plan),)], "bytes long")
    out["measure_output_bound_triangle"] = _rows("social4", lambda g: [(round(measures.output_bound(TRIANGLE, by_label(TRIANGLE, g).cards()), 3),)], "bound double")
    out["measure_exists"] = _rows("social4", lambda g: [(n, exists(pattern(n), g)) for n in ("triangle", "clique4", "pentagon")], "pattern string, found boolean")
    out["measure_estimate_whole"] = _rows("social4", lambda g: [(estimate(TAILED, g, 1.0),)], "estimate double")
    out["candidates_steady_one_projection"] = _on("social4", lambda g: relation_filter(TRIANGLE, g, "steady").keys(0, intersect=True))
    out["forest_index_tailed_triangle"] = _on("social4", _forest_index)
    out["hash_table_triangle"] = _on("social4", lambda g: layout.hash_table(by_label(TRIANGLE, g).relation(0)).select("a", F.size("set").cast("long").alias("n")))
    for name in ("bowtie", "barbell", "house"):
        out[f"match_bushy_{name}"] = _on("social4", lambda g, q=pattern(name): match(q, g, physical="bushy"))
    out["match_iso_bushy_bowtie"] = _on("social4", lambda g: match(BOWTIE, g, "iso", physical="bushy"))
    out["match_order_greedy_house"] = _on("social4", _catalogue_orders)
    out["match_order_worst_house"] = _on("social4", _along(pattern("house"), lambda q, c: controls.worst_order(q)))
    out["match_order_random_house"] = _on("social4", _along(pattern("house"), lambda q, c: controls.random_order(q, 5)))
    out["match_order_core_first_house"] = _on("social4", _along(pattern("house"), controls.core_first))
    out["match_order_hybrid_house"] = _on("social4", _along(pattern("house"), lambda q, c: controls.hybrid(q, c, 1.0, 0.5, 0.5)))
    out["match_order_min_start_house"] = _on("social4", _along(pattern("house"), lambda q, c: density.plan(q, c, rule="min")))
    for layout_ in ("trie", "encoded", "hash"):
        out[f"kernel_{layout_}_iso_bowtie"] = _on("social4", lambda g, l=layout_: match(BOWTIE, g, "iso", physical="seeds", layout=l))
    out["match_iso_large_profile_bowtie"] = _on("social4", lambda g: match(BOWTIE, g, "iso", physical="seeds", profile="large"))
    out["match_distributed_filter_tailed_triangle"] = _on("social4", lambda g: measures.relation_cardinality(relation_filter(TAILED, g, 2, local_bytes=0)))
    out["induced_even_social4"] = _on("social4", lambda g: helpers.induced(g, g.vertices.where("v % 2 = 0").select("v")).edges.select("src", "dst"))
    out["match_parsed_text"] = _on("social4", lambda g: match(parse("(a:0)-(b:1)-(c:2), (a)-(c)"), g))
    out["store_round_trip_triangle"] = _on("social4", _stored)
    out["sink_round_trip_triangle"] = _on("social4", lambda g: stored(match(TRIANGLE, g)))
    out["aux_index_tree_square"] = _on("social4", lambda g: candidates.aux_index(by_label(SQUARE, g), "tree").groupBy("eid").agg(F.count("*").alias("keys")))
    out["bfs_levels_social25"] = _on("social25", lambda g: helpers.bfs_levels(g, _first(g), 2))
    return out


def _stored(g: DataGraph) -> DataFrame:
    """Matches on a graph written by label pair and read again."""
    path = f"{checkpoint_root(g.spark)}/graph-{uuid.uuid4().hex}"
    sources.save(g, path)
    return match(TRIANGLE, sources.load(g.spark, path))


def _first(g: DataGraph) -> int:
    return g.edges.agg(F.min("src")).first()[0]


def _repeated() -> QueryGraph:
    return QueryGraph.of((1, 2, 3, 2, 1), BOWTIE.edges)


def _union(parts: list[str]) -> str:
    return "\nUNION ALL\n".join(parts)


def _counts(graph: str, named: dict[str, QueryGraph], techniques: list[str], stage: str, semantics: str = "hom") -> str:
    values = ", ".join(f"('{t}')" for t in techniques)
    parts = [f"SELECT '{graph}' AS graph, '{n}' AS query, t.technique, '{stage}' AS stage, c.n AS rows FROM ({staged_sql(q, graph, semantics, 'count(*)::BIGINT AS n')}) c, (VALUES {values}) t(technique)" for n, q in named.items()]
    return _union(parts)


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = dict(plan_queries.oracle_sql())
    toggled = [f"{o}{s}cache" for o in ORDERS_TRIED for s in "-+"]
    for graph in SMALL:
        out[f"experiment_overall_{graph}"] = _counts(graph, _small(SMALL[graph]), list(SYSTEMS), "query")
        for name in SMALL[graph]:
            if graph != "social4":
                out[f"match_hom_{graph}_{name}"] = staged_sql(pattern(name), graph)
        out[f"experiment_plans_results_{graph}"] = _counts(graph, _small(("square", "diamond")), toggled, "results")
        out[f"experiment_layouts_{graph}"] = _counts(graph, _small(("triangle", "diamond")), [f"{x}/{i}" for x in ("trie", "encoded", "hash") for i in INTERSECTIONS], "enumeration")
    steady = 12  # sweeps that are enough for these patterns and tables
    for graph in ("social4", "web_like", "social25", "citation20", "bio44"):
        parts = []
        for n in FILTERED:
            q = pattern(n)
            tail = average_sql(q)
            made = {"semijoin": filter_sql(q, graph, 2, tail), "label": filter_sql(q, graph, 0, tail, trees=False), "candidate_2": prune_sql(q, graph, 2, tail), "candidate_3": prune_sql(q, graph, 3, tail)}
            parts += [f"SELECT '{graph}' AS graph, '{n}' AS query, '{t}' AS technique, average FROM ({s})" for t, s in made.items()]
        out[f"experiment_filters_{graph}"] = _union(parts)
        parts = []
        for n in ("triangle", "square"):
            for label, k in (("0", 0), ("1", 1), ("2", 2), ("steady", steady)):
                parts.append(f"SELECT '{graph}' AS graph, '{n}' AS query, 'sweeps_{label}' AS technique, 'filter' AS stage, rows FROM ({filter_sql(pattern(n), graph, k, 'SELECT count(*)::BIGINT AS rows FROM rels')})")
        out[f"experiment_sweeps_{graph}"] = _union(parts)
    for graph in ("social4", "social25"):
        out[f"experiment_equivalence_{graph}"] = f"SELECT '{graph}' AS graph, query, 'exploration=join' AS technique, 'steps' AS stage, 0::BIGINT AS rows FROM (VALUES {', '.join(f"('{n}')" for n in FILTERED)}) t(query)"
    out["experiment_failing_sets_coauthor15"] = _counts("coauthor15", {"bowtie": _repeated()}, [f"{o}{s}failing_sets" for o in ORDERS_TRIED for s in "-+"], "results", "iso")
    sums = []
    for n in FILTERED:
        q = pattern(n)
        tail = "SELECT count(*)::BIGINT AS rows FROM rels"
        made = {"semijoin": filter_sql(q, "social25", 2, tail), "label": filter_sql(q, "social25", 0, tail, trees=False), "candidate_2": prune_sql(q, "social25", 2, tail), "candidate_3": prune_sql(q, "social25", 3, tail)}
        sums += [f"SELECT '{t}' AS technique, rows FROM ({s})" for t, s in made.items()]
    out["measure_mean_social25"] = f"SELECT 'social25' AS graph, technique, round(avg(rows), 6) AS mean, count(*)::BIGINT AS queries FROM ({_union(sums)}) GROUP BY technique"
    out["measure_cdf_social25"] = f"SELECT technique, rows, round(cume_dist() OVER (PARTITION BY technique ORDER BY rows), 6) AS share FROM ({_union(sums)})"
    out["measure_unsolved_social25"] = "SELECT 'social25' AS graph, technique, 0::BIGINT AS unsolved FROM (VALUES ('semijoin'), ('label'), ('candidate_2'), ('candidate_3')) t(technique)"
    out["measure_stage_times"] = "SELECT stage, true AS measured FROM (VALUES ('filtering'), ('ordering'), ('encoding'), ('enumeration'), ('preprocessing'), ('query')) t(stage)"
    out["measure_average_cardinality_triangle"] = filter_sql(TRIANGLE, "social4", 2, average_sql(TRIANGLE))
    before = filter_sql(TRIANGLE, "social25", 0, "SELECT count(*) AS n FROM rels", trees=False)
    out["measure_pruning_ratio_triangle"] = f"SELECT CASE WHEN b.n = 0 THEN 0.0 ELSE round(1 - a.n / b.n, 6) END::DOUBLE AS ratio FROM ({filter_sql(TRIANGLE, 'social25', 2, 'SELECT count(*) AS n FROM rels')}) a, ({before}) b"
    out["measure_layout_bytes_triangle"] = filter_sql(TRIANGLE, "social4", steady, "SELECT (4 * (count(*) + count(DISTINCT (eid, a))))::BIGINT AS bytes FROM rels")
    cards = ", ".join(f"(SELECT count(*) FROM rels WHERE eid = {e})::DOUBLE AS c{e}" for e in range(3))
    out["measure_output_bound_triangle"] = f"SELECT round(least(sqrt(c0 * c1 * c2), c0 * c1, c0 * c2, c1 * c2), 3) AS bound FROM ({filter_sql(TRIANGLE, 'social4', 0, 'SELECT ' + cards, trees=False)})"
    out["measure_exists"] = _union([f"SELECT '{n}' AS pattern, n > 0 AS found FROM ({staged_sql(pattern(n), 'social4', 'iso', 'count(*) AS n')})" for n in ("triangle", "clique4", "pentagon")])
    out["measure_estimate_whole"] = staged_sql(TAILED, "social4", "hom", "count(*)::DOUBLE AS estimate")
    out["candidates_steady_one_projection"] = filter_sql(TRIANGLE, "social4", steady, "SELECT a AS v FROM rels WHERE eid = 0 INTERSECT SELECT a FROM rels WHERE eid = 1")
    out["forest_index_tailed_triangle"] = match_sql(TAILED, "social4")
    out["hash_table_triangle"] = with_graph("social4", "SELECT src AS a, count(*)::BIGINT AS n FROM edges WHERE la = 0 AND lb = 1 GROUP BY src")
    for name in ("bowtie", "barbell", "house"):
        out[f"match_bushy_{name}"] = staged_sql(pattern(name), "social4")
    house, bowtie = staged_sql(pattern("house"), "social4"), staged_sql(BOWTIE, "social4", "iso")
    out["match_iso_bushy_bowtie"] = out["match_iso_large_profile_bowtie"] = bowtie
    for kind in ("greedy", "worst", "random", "core_first", "hybrid", "min_start"):
        out[f"match_order_{kind}_house"] = house
    for layout_ in ("trie", "encoded", "hash"):
        out[f"kernel_{layout_}_iso_bowtie"] = bowtie
    out["match_distributed_filter_tailed_triangle"] = filter_sql(TAILED, "social4", 2, cards_sql(TAILED))
    out["encoded_relations_triangle"] = filter_sql(TRIANGLE, "social4", steady, "SELECT eid, count(DISTINCT a)::BIGINT AS keys, count(*)::BIGINT AS neighbours FROM rels GROUP BY eid")
    others = {0: "ext:0:2:0,1", 1: "ext:1:1:0,2", 2: "ext:2:0:1,2"}
    per = _union([f"SELECT 'edge:{e}' AS pattern_key, c{e}::DOUBLE AS mu, c{e} AS n_sample FROM n UNION ALL SELECT '{k}', CASE WHEN c{e} = 0 THEN 0 ELSE round(t / c{e}, 6) END, c{e} FROM n WHERE c{e} > 0" for e, k in others.items()])
    sizes = ", ".join(f"(SELECT count(*) FROM edges WHERE la = {TRIANGLE.labels[a]} AND lb = {TRIANGLE.labels[b]})::BIGINT AS c{e}" for e, (a, b) in enumerate(TRIANGLE.edges))
    out["catalogue_triangle"] = f"WITH {graph_sql('social4')}, n AS (SELECT {sizes}, (SELECT n FROM ({staged_sql(TRIANGLE, 'social4', 'hom', 'count(*) AS n')})) AS t)\n{per}"
    out["induced_even_social4"] = with_graph("social4", "SELECT src, dst FROM edges WHERE src % 2 = 0 AND dst % 2 = 0")
    out["match_parsed_text"] = out["store_round_trip_triangle"] = out["sink_round_trip_triangle"] = match_sql(TRIANGLE, "social4")
    tree = [SQUARE.eid(u, p) for u, p in candidates.spanning_tree(SQUARE) if p is not None]
    out["aux_index_tree_square"] = filter_sql(SQUARE, "social4", 0, f"SELECT eid, count(DISTINCT a)::BIGINT AS keys FROM rels WHERE eid IN ({', '.join(map(str, tree))}) GROUP BY eid", trees=False)
    out["bfs_levels_social25"] = f"WITH {graph_sql('social25')}, l0 AS (SELECT min(src) AS v FROM edges), l1 AS (SELECT DISTINCT dst AS v FROM edges WHERE src IN (SELECT v FROM l0)), l2 AS (SELECT DISTINCT dst AS v FROM edges WHERE src IN (SELECT v FROM l1) AND dst NOT IN (SELECT v FROM l1) AND dst NOT IN (SELECT v FROM l0))\nSELECT v, 0 AS level FROM l0 UNION ALL SELECT v, 1 FROM l1 UNION ALL SELECT v, 2 FROM l2"
    return out

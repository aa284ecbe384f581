"""Queries and SQL of the matching engine over the given tables, one entry per method, variant, baseline or measure."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.baselines import candidates, orders, systems
from subgraph_spark import matrix
from subgraph_spark.exec import arrays
from subgraph_spark.exec.match import count, match, prepare, run
from subgraph_spark.filter.filters import relation_filter, trees_only
from subgraph_spark.filter.relations import by_label
from subgraph_spark.graph import helpers
from subgraph_spark.graph.builders import GRAPHS, build
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.graph.sources import table
from subgraph_spark.layout import encode as layout
from subgraph_spark.measure import measures
from subgraph_spark.ops import relational
from subgraph_spark.plan import density
from subgraph_spark.query.catalogue import EDGES, pattern
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph, automorphisms, stats
from subgraph_spark.sql.compile import compile_pattern
from subgraph_spark.streaming import edges as streaming
from subgraph_spark.workload_sql import cards_sql as cards_tail
from subgraph_spark.workload_sql import count_sql, filter_sql, graph_sql, match_sql, prune_sql, staged_sql, with_graph

Query = Callable[[SparkSession, str], DataFrame]
TRIANGLE, TAILED, SQUARE = pattern("triangle"), pattern("tailed_triangle"), pattern("square")
HOM = ("triangle", "square", "diamond", "clique4", "path4", "tailed_triangle", "house", "bowtie", "clique5", "near_clique5", "pentagon", "star3", "two_clique4_shared_edge")
ISO = ("triangle", "bowtie", "tailed_triangle", "two_clique4_shared_edge")
COUNTED = ("path5", "binary_tree6", "barbell", "star3", "bowtie")
_graphs: dict[tuple, DataGraph] = {}


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataGraph:
    """A stand-in graph, materialised once per session and folder: later queries read it as a stored graph."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _graphs:
        _graphs[key] = build(spark, sf_dir, name).materialise()
        _graphs[key].pair_counts()
    return _graphs[key]


# ---- driver-made values as frames


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def core_rows(spark: SparkSession, _: str) -> DataFrame:
    rows = [(n, ",".join(map(str, sorted(split(pattern(n)).core_vertices))), len(split(pattern(n)).trees), automorphisms(QueryGraph.of((0,) * pattern(n).n, pattern(n).edges)), stats(pattern(n))["diameter"]) for n in EDGES]
    return _frame(spark, rows, "pattern string, core string, trees long, automorphisms long, diameter long")


CORE_SQL = """SELECT * FROM (VALUES ('triangle', '0,1,2', 0, 6, 1), ('square', '0,1,2,3', 0, 8, 2), ('diamond', '0,1,2,3', 0, 4, 2),
('clique4', '0,1,2,3', 0, 24, 1), ('path4', '', 1, 2, 3), ('path5', '', 1, 2, 4), ('tailed_triangle', '0,1,2', 1, 2, 2),
('house', '0,1,2,3,4', 0, 2, 2), ('bowtie', '0,1,2,3,4', 0, 8, 2), ('barbell', '0,1,2,3,4,5', 0, 8, 3), ('clique5', '0,1,2,3,4', 0, 120, 1),
('near_clique5', '0,1,2,3,4', 0, 12, 2), ('star3', '', 1, 6, 2), ('binary_tree6', '', 1, 2, 4), ('pentagon', '0,1,2,3,4', 0, 10, 2),
('two_clique4_shared_edge', '0,1,2,3,4,5', 1, 4, 3)) t(pattern, core, trees, automorphisms, diameter)"""


def complexity_rows(spark: SparkSession, _: str) -> DataFrame:
    """(pattern, trees, stars) semi-joins of the filter with two sweeps."""
    rows = [(n, (c := measures.semijoin_count(pattern(n)))["trees"], c["stars"]) for n in EDGES]
    return _frame(spark, rows, "pattern string, trees long, stars long")


COMPLEXITY_SQL = """SELECT * FROM (VALUES ('triangle', 0, 12), ('square', 0, 16), ('diamond', 0, 24), ('clique4', 0, 32), ('path4', 4, 0), ('path5', 6, 0),
('tailed_triangle', 0, 16), ('house', 0, 28), ('bowtie', 0, 28), ('barbell', 0, 32), ('clique5', 0, 60), ('near_clique5', 0, 52), ('star3', 4, 0),
('binary_tree6', 8, 0), ('pentagon', 0, 20), ('two_clique4_shared_edge', 0, 68)) t(pattern, trees, stars)"""


# ---- query functions


def _on(name: str, f: Callable[[DataGraph], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(graph(spark, sf_dir, name))


def _encoded(g: DataGraph) -> DataFrame:
    """(u, v, pos): shared positions of the steady triangle."""
    return layout.dictionary(relation_filter(TRIANGLE, g, "steady"))


def _encoded_relations(g: DataGraph) -> DataFrame:
    """(eid, keys, neighbours): entries of the encoded layout per query edge."""
    p = prepare(TRIANGLE, g, "steady")
    return layout.encode(p.rels, p.plan).groupBy("eid").agg(F.count("*").alias("keys"), F.sum(F.size("nbrs").cast("long")).alias("neighbours"))


def _blocks(g: DataGraph) -> DataFrame:
    """(eid, neighbours): bits set in the compact blocks per query edge."""
    p = prepare(TRIANGLE, g, "steady")
    return layout.blocks(layout.encode(p.rels, p.plan)).groupBy("eid").agg(F.sum(F.bit_count("bits").cast("long")).alias("neighbours"))


def _fixed(q: QueryGraph, order: tuple[int, ...]):
    return density.make_plan(q, order)


def _labels_of(pattern_name: str) -> Callable[[DataGraph], DataFrame]:
    return lambda g: measures.relation_cardinality(by_label(pattern(pattern_name), g))


def _delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches that the last tenth of events completes, by delta joins: edge 0-1-0 paths of two users and a key."""
    q = QueryGraph.of((0, 1, 0), [(0, 1), (1, 2)])
    g = graph(spark, sf_dir, "activity")
    old = DataGraph(g.vertices, g.edges.where("(src + dst) % 10 <> 1"))
    return streaming.match_delta(q, old, g.edges.where("(src + dst) % 10 = 1"))


def _windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = streaming.edges_of(table(spark, sf_dir, "events"))
    return streaming.windowed_counts(e).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def _two_hop(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = streaming.edges_of(table(spark, sf_dir, "events"))
    return streaming.two_hop(e, e, 600)


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, previous): the user's last purchase event at or before each click."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    left = e.where("event_type = 'click'").select("user_id", "ts", "event_id")
    right = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("previous"))
    # ties in time: the largest id wins on both engines
    best = right.groupBy("user_id", "ts").agg(F.max("previous").alias("previous"))
    return relational.asof_join(left, best, "user_id", "ts", "previous").select("event_id", "previous")


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for name in GRAPHS:
        out[f"graph_{name}_edges"] = _on(name, lambda g: g.edges.where("src < dst"))
        out[f"graph_{name}_degree"] = _on(name, helpers.degree)
    for name in ("triangle", "tailed_triangle", "two_clique4_shared_edge"):
        q = pattern(name)
        out[f"label_relations_card_{name}"] = _on("social4", _labels_of(name))
        out[f"relation_filter_{name}_sweeps1"] = _on("social4", lambda g, q=q: measures.relation_cardinality(relation_filter(q, g, 1)))
        out[f"relation_filter_{name}_sweeps2"] = _on("social4", lambda g, q=q: measures.relation_cardinality(relation_filter(q, g, 2)))
        out[f"prune_candidates_2_{name}"] = _on("social4", lambda g, q=q: measures.relation_cardinality(candidates.pruned_relations(q, g, 2)))
        out[f"prune_candidates_3_{name}"] = _on("social4", lambda g, q=q: measures.relation_cardinality(candidates.pruned_relations(q, g, 3)))
    out["relation_filter_triangle_chain"] = _on("social4", lambda g: measures.relation_cardinality(relation_filter(TRIANGLE, g, 2, mode="chain")))
    out["relation_filter_triangle_steady"] = _on("social4", lambda g: measures.relation_cardinality(relation_filter(TRIANGLE, g, "steady")))
    out["relation_filter_triangle_social25"] = _on("social25", lambda g: measures.relation_cardinality(relation_filter(TRIANGLE, g, 2)))
    out["tree_reduce_path4"] = _on("social4", lambda g: measures.relation_cardinality(trees_only(pattern("path4"), g)))
    out["tree_reduce_binary_tree6"] = _on("social4", lambda g: measures.relation_cardinality(trees_only(pattern("binary_tree6"), g)))
    out["candidates_triangle"] = _on("social4", lambda g: relation_filter(TRIANGLE, g, 2).keys(0, intersect=True))
    out["candidates_steady_prune_triangle"] = _on("social4", lambda g: measures.relation_cardinality(candidates.pruned_relations(TRIANGLE, g, "steady")))
    for name in HOM:
        out[f"match_hom_{name}"] = _on("social4", lambda g, q=pattern(name): match(q, g))
    for name in ISO:
        out[f"match_iso_{name}"] = _on("social4", lambda g, q=pattern(name): match(q, g, "iso"))
    out["match_iso_square_repeated_labels"] = _on("social4", lambda g: match(pattern("square", labels=(0, 1, 0, 1)), g, "iso"))
    out["match_hom_trade_customer_part_supplier"] = _on("trade", lambda g: match(QueryGraph.of((0, 1, 2), TRIANGLE.edges), g))
    out["match_hom_trade_own_nation"] = _on("trade", lambda g: match(QueryGraph.of((0, 2, 3), TRIANGLE.edges), g))
    out["match_hom_activity_triangle_empty"] = _on("activity", lambda g: match(TRIANGLE, g))
    out["match_hom_dialogue_path"] = _on("dialogue", lambda g: match(QueryGraph.of((0, 1, 0), [(0, 1), (1, 2)]), g))
    out["match_hom_site_star"] = _on("site", lambda g: match(QueryGraph.of((1, 0, 0), [(0, 1), (0, 2)]), g, "iso"))
    out["match_hom_relabel10_triangle"] = _on("social25", lambda g: match(TRIANGLE, g.relabel(10)))
    for physical in ("arrays", "blocks", "cells", "seeds"):
        out[f"match_tailed_triangle_{physical}"] = _on("social4", lambda g, p=physical: match(TAILED, g, physical=p))
        out[f"match_iso_bowtie_{physical}"] = _on("social4", lambda g, p=physical: match(pattern("bowtie"), g, "iso", physical=p))
    out["match_square_stepwise_cached"] = _on("social4", lambda g: match(SQUARE, g, physical="stepwise", cache=True))
    out["match_square_stepwise_static"] = _on("social4", lambda g: match(SQUARE, g, physical="stepwise", proposer="static"))
    for layout_ in ("trie", "encoded", "hash"):
        for method in ("merge", "merge_vec", "gallop", "hybrid", "hybrid_vec", "blocks"):
            out[f"kernel_{layout_}_{method}_diamond"] = _on("social4", lambda g, l=layout_, m=method: match(pattern("diamond"), g, physical="seeds", layout=l, intersect=m))
    out["kernel_failing_sets_bowtie"] = _on("social4", lambda g: match(pattern("bowtie"), g, "iso", physical="seeds", failing_sets=True))
    for filter_ in ("semijoin", "label", "tree", "list"):
        for order in ("density", "optimal", "tree", "list"):
            out[f"grid_{filter_}_{order}_house"] = _on("social4", lambda g, f=filter_, o=order: run(pattern("house"), g, f, o))
    for name, system in systems.SYSTEMS.items():
        out[f"baseline_{name}_tailed_triangle"] = _on("social4", lambda g, s=system: s(TAILED, g))
        out[f"baseline_{name}_iso_bowtie"] = _on("social4", lambda g, s=system: s(pattern("bowtie"), g, "iso"))
    for name in COUNTED:
        out[f"match_count_{name}"] = _on("social4", lambda g, q=pattern(name): count(q, g))
    out["match_count_arrays_house"] = _on("social4", lambda g: arrays.count((p := prepare(pattern("house"), g)).rels, p.plan))
    out["match_count_web_like_path5"] = _on("web_like", lambda g: count(pattern("path5"), g))
    out["intermediates_tailed_triangle"] = _on("social4", lambda g: measures.intermediates(by_label(TAILED, g), _fixed(TAILED, (0, 1, 2, 3))))
    out["invalid_share_tailed_triangle"] = _on("social4", lambda g: measures.invalid_share(by_label(TAILED, g), _fixed(TAILED, (0, 1, 2, 3))))
    out["intersections_square_cache_off"] = _on("social4", lambda g: measures.intersections(by_label(SQUARE, g), _fixed(SQUARE, (0, 1, 2, 3)), False))
    out["intersections_square_cache_on"] = _on("social4", lambda g: measures.intersections(by_label(SQUARE, g), _fixed(SQUARE, (0, 1, 2, 3)), True))
    out["failures_bowtie"] = _on("social4", lambda g: measures.failures(by_label(pattern("bowtie"), g), _fixed(pattern("bowtie"), (0, 1, 2, 3, 4))))
    out["dangling_triangle"] = _on("social4", lambda g: measures.dangling(by_label(TRIANGLE, g), match(TRIANGLE, g)))
    out["encoded_positions_triangle"] = _on("social4", _encoded)
    out["encoded_relations_triangle"] = _on("social4", _encoded_relations)
    out["blocks_triangle"] = _on("social4", _blocks)
    out["trie_triangle"] = _on("social4", lambda g: layout.trie(by_label(TRIANGLE, g).relation(0)).select("a", F.size("nbrs").cast("long").alias("n")))
    out["catalogue_triangle"] = _on("social4", lambda g: orders.build_catalogue(TRIANGLE, g, sample=1 << 40).select("pattern_key", F.round("mu", 6).alias("mu"), "n_sample"))
    out["aux_index_all_square"] = _on("social4", lambda g: candidates.aux_index(by_label(SQUARE, g)).groupBy("eid").agg(F.count("*").alias("keys")))
    out["kcore_social4_15"] = _on("social4", lambda g: helpers.kcore(g, 15))
    out["ktruss_social25_1"] = _on("social25", lambda g: helpers.ktruss(g, 1))
    out["triangles_per_vertex_social4"] = _on("social4", helpers.triangles_per_vertex)
    out["components_coauthor15"] = _on("coauthor15", helpers.connected_components)
    out["neighbour_labels_social4"] = _on("social4", helpers.neighbour_labels)
    out["degree_histogram_trade"] = _on("trade", helpers.degree_histogram)
    out["interval_edges"] = lambda spark, sf_dir: relational.interval_edges(table(spark, sf_dir, "events"), 3600)
    out["asof_event"] = _asof
    out["cdf_degree"] = _on("social4", lambda g: relational.degree_cdf(helpers.degree(g)))
    out["cube_labels"] = _on("social4", lambda g: relational.label_cube(g.edges))
    out["rollup_labels"] = _on("social4", lambda g: relational.label_rollup(g.edges))
    out["topk_hubs"] = _on("trade", lambda g: relational.topk(helpers.degree(g), "degree", 10, "v"))
    out["except_edges"] = lambda spark, sf_dir: graph(spark, sf_dir, "social4").edges.select("src", "dst").exceptAll(graph(spark, sf_dir, "citation20").edges.select("src", "dst"))
    out["participation_triangle"] = _on("social4", lambda g: relational.participation(match(TRIANGLE, g), TRIANGLE))
    out["distinct_subgraphs_unlabelled_triangle"] = _on("social4", lambda g: relational.distinct_subgraphs(match(QueryGraph.of((0, 0, 0), TRIANGLE.edges), DataGraph(g.vertices.withColumn("label", F.lit(0)), g.edges.withColumn("la", F.lit(0)).withColumn("lb", F.lit(0))), "iso"), QueryGraph.of((0, 0, 0), TRIANGLE.edges)))
    out["match_where_size"] = lambda spark, sf_dir: relational.where_vertex(match(TRIANGLE, graph(spark, sf_dir, "social4")), table(spark, sf_dir, "part"), "p_partkey", 0, "p_size > 10")
    out["stream_windows_batch"] = _windows
    out["stream_two_hop_batch"] = _two_hop
    out["stream_match_delta"] = _delta
    out["plan_core_forest"] = core_rows
    out["plan_semijoin_counts"] = complexity_rows
    out |= matrix.queries()
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for name in GRAPHS:
        out[f"graph_{name}_edges"] = with_graph(name, "SELECT * FROM edges WHERE src < dst")
        out[f"graph_{name}_degree"] = with_graph(name, "SELECT src AS v, count(*)::BIGINT AS degree FROM edges GROUP BY src")
    for name in ("triangle", "tailed_triangle", "two_clique4_shared_edge"):
        q = pattern(name)
        out[f"label_relations_card_{name}"] = filter_sql(q, "social4", 0, cards_tail(q), trees=False)
        out[f"relation_filter_{name}_sweeps1"] = filter_sql(q, "social4", 1, cards_tail(q))
        out[f"relation_filter_{name}_sweeps2"] = filter_sql(q, "social4", 2, cards_tail(q))
        out[f"prune_candidates_2_{name}"] = prune_sql(q, "social4", 2, cards_tail(q))
        out[f"prune_candidates_3_{name}"] = prune_sql(q, "social4", 3, cards_tail(q))
    out["relation_filter_triangle_chain"] = filter_sql(TRIANGLE, "social4", 2, cards_tail(TRIANGLE))
    out["relation_filter_triangle_steady"] = filter_sql(TRIANGLE, "social4", 8, cards_tail(TRIANGLE))
    out["candidates_steady_prune_triangle"] = out["relation_filter_triangle_steady"]
    out["relation_filter_triangle_social25"] = filter_sql(TRIANGLE, "social25", 2, cards_tail(TRIANGLE))
    out["tree_reduce_path4"] = filter_sql(pattern("path4"), "social4", 0, cards_tail(pattern("path4")))
    out["tree_reduce_binary_tree6"] = filter_sql(pattern("binary_tree6"), "social4", 0, cards_tail(pattern("binary_tree6")))
    out["candidates_triangle"] = filter_sql(TRIANGLE, "social4", 2, "SELECT a AS v FROM rels WHERE eid = 0 INTERSECT SELECT a FROM rels WHERE eid = 1")
    for name in HOM:
        out[f"match_hom_{name}"] = match_sql(pattern(name), "social4")
    for name in ISO:
        out[f"match_iso_{name}"] = match_sql(pattern(name), "social4", "iso")
    repeated = pattern("square", labels=(0, 1, 0, 1))
    out["match_iso_square_repeated_labels"] = match_sql(repeated, "social4", "iso")
    out["match_hom_trade_customer_part_supplier"] = staged_sql(QueryGraph.of((0, 1, 2), TRIANGLE.edges), "trade")
    out["match_hom_trade_own_nation"] = staged_sql(QueryGraph.of((0, 2, 3), TRIANGLE.edges), "trade")
    out["match_hom_activity_triangle_empty"] = match_sql(TRIANGLE, "activity")
    out["match_hom_dialogue_path"] = match_sql(QueryGraph.of((0, 1, 0), [(0, 1), (1, 2)]), "dialogue")
    out["match_hom_site_star"] = match_sql(QueryGraph.of((1, 0, 0), [(0, 1), (0, 2)]), "site", "iso")
    new = "edges10 AS (SELECT src, dst, CAST(((src * 48271 + 1) % 2147483647) % 10 AS INT) AS la, CAST(((dst * 48271 + 1) % 2147483647) % 10 AS INT) AS lb FROM edges)"
    out["match_hom_relabel10_triangle"] = f"WITH {graph_sql('social25')}, {new}\n" + compile_pattern(TRIANGLE, "edges10")
    tailed, bowtie = match_sql(TAILED, "social4"), match_sql(pattern("bowtie"), "social4", "iso")
    for physical in ("arrays", "blocks", "cells", "seeds"):
        out[f"match_tailed_triangle_{physical}"] = tailed
        out[f"match_iso_bowtie_{physical}"] = bowtie
    out["match_square_stepwise_cached"] = out["match_square_stepwise_static"] = match_sql(SQUARE, "social4")
    for layout_ in ("trie", "encoded", "hash"):
        for method in ("merge", "merge_vec", "gallop", "hybrid", "hybrid_vec", "blocks"):
            out[f"kernel_{layout_}_{method}_diamond"] = match_sql(pattern("diamond"), "social4")
    out["kernel_failing_sets_bowtie"] = bowtie
    for filter_ in ("semijoin", "label", "tree", "list"):
        for order in ("density", "optimal", "tree", "list"):
            out[f"grid_{filter_}_{order}_house"] = match_sql(pattern("house"), "social4")
    for name in systems.SYSTEMS:
        out[f"baseline_{name}_tailed_triangle"] = tailed
        out[f"baseline_{name}_iso_bowtie"] = bowtie
    for name in COUNTED:
        out[f"match_count_{name}"] = count_sql(pattern(name), "social4")
    out["match_count_arrays_house"] = count_sql(pattern("house"), "social4")
    out["match_count_web_like_path5"] = count_sql(pattern("path5"), "web_like")
    steps = {}
    for q, n in ((TAILED, 4), (SQUARE, 4), (pattern("bowtie"), 5)):
        for k in range(2, n + 1):
            sub = [(a, b) for a, b in q.edges if a < k and b < k]
            steps[q, k] = compile_pattern(QueryGraph(q.labels[:k], tuple(sub)), "edges")
    first = filter_sql(TAILED, "social4", 0, "SELECT a AS v FROM rels WHERE eid = 0 INTERSECT SELECT a FROM rels WHERE eid = 1 INTERSECT SELECT a FROM rels WHERE eid = 2", trees=False)
    ctes = ", ".join(f"s{k} AS ({steps[TAILED, k]})" for k in (2, 3, 4))
    head, tail = first.rsplit("\n", 1)
    out["intermediates_tailed_triangle"] = f"{head}, s1 AS ({tail}), {ctes}\n" + " UNION ALL ".join(f"SELECT {k} AS step, count(*)::BIGINT AS tuples FROM s{k}" for k in (1, 2, 3, 4))
    bad = lambda k: " AND ".join(f"s4.u{i} = s{k}.u{i}" for i in range(k))
    out["invalid_share_tailed_triangle"] = f"WITH {graph_sql('social4')}, {ctes}\n" + " UNION ALL ".join(f"SELECT {k} AS step, count(*)::BIGINT AS tuples, (SELECT count(*) FROM s{k} WHERE NOT EXISTS (SELECT 1 FROM s4 WHERE {bad(k)}))::BIGINT AS invalid FROM s{k}" for k in (2, 3, 4))
    square = ", ".join(f"s{k} AS ({steps[SQUARE, k]})" for k in (2, 3))
    out["intersections_square_cache_off"] = f"WITH {graph_sql('social4')}, {square}\nSELECT 3 AS step, 0::BIGINT AS intersections UNION ALL SELECT 4, count(*)::BIGINT FROM s3"
    out["intersections_square_cache_on"] = f"WITH {graph_sql('social4')}, {square}\nSELECT 3 AS step, 0::BIGINT AS intersections UNION ALL SELECT 4, count(*)::BIGINT FROM (SELECT DISTINCT u0, u2 FROM s3)"
    iso = {k: compile_pattern(QueryGraph(pattern("bowtie").labels[:k], tuple(e for e in pattern("bowtie").edges if max(e) < k)), "edges", "iso") for k in (2, 3, 4, 5)}
    hom = steps[pattern("bowtie"), 5]
    out["failures_bowtie"] = f"WITH {graph_sql('social4')}, " + ", ".join(f"s{k} AS ({s})" for k, s in iso.items()) + f", h5 AS ({hom})\n" + """
SELECT 3 AS step, (SELECT count(*) FROM s2 WHERE NOT EXISTS (SELECT 1 FROM s3 WHERE s3.u0 = s2.u0 AND s3.u1 = s2.u1))::BIGINT AS empties, 0::BIGINT AS conflicts
UNION ALL SELECT 4, (SELECT count(*) FROM s3 WHERE NOT EXISTS (SELECT 1 FROM s4 WHERE s4.u0 = s3.u0 AND s4.u1 = s3.u1 AND s4.u2 = s3.u2))::BIGINT, 0
UNION ALL SELECT 5, (SELECT count(*) FROM s4 WHERE NOT EXISTS (SELECT 1 FROM h5 WHERE h5.u0 = s4.u0 AND h5.u1 = s4.u1 AND h5.u2 = s4.u2 AND h5.u3 = s4.u3))::BIGINT,
       (SELECT count(*) FROM h5 WHERE u4 = u0)::BIGINT"""
    tri = compile_pattern(TRIANGLE, "edges")
    out["dangling_triangle"] = f"WITH {graph_sql('social4')}, m AS ({tri})\n" + " UNION ALL ".join(f"SELECT {e} AS eid, count(*)::BIGINT AS dangling FROM edges WHERE la = {TRIANGLE.labels[a]} AND lb = {TRIANGLE.labels[b]} AND NOT EXISTS (SELECT 1 FROM m WHERE m.u{a} = src AND m.u{b} = dst)" for e, (a, b) in enumerate(TRIANGLE.edges))
    steady = lambda tail: filter_sql(TRIANGLE, "social4", 8, tail)
    out["encoded_positions_triangle"] = steady("SELECT u, v, (rank() OVER (PARTITION BY u ORDER BY v) - 1)::INT AS pos FROM (SELECT DISTINCT 0 AS u, a AS v FROM rels WHERE eid = 0 UNION SELECT DISTINCT 1, b FROM rels WHERE eid = 0 UNION SELECT DISTINCT 2, b FROM rels WHERE eid = 1)")
    out["blocks_triangle"] = steady("SELECT eid, count(*)::BIGINT AS neighbours FROM rels GROUP BY eid")
    out["trie_triangle"] = with_graph("social4", "SELECT src AS a, count(*)::BIGINT AS n FROM edges WHERE la = 0 AND lb = 1 GROUP BY src")
    out["aux_index_all_square"] = filter_sql(SQUARE, "social4", 0, "SELECT eid, count(DISTINCT a)::BIGINT AS keys FROM rels GROUP BY eid", trees=False)
    rounds = ["k0 AS MATERIALIZED (SELECT src, dst FROM edges)"]
    for i in range(30):
        keep = f"(SELECT src FROM k{i} GROUP BY src HAVING count(*) >= 15)"
        rounds.append(f"k{i + 1} AS MATERIALIZED (SELECT src, dst FROM k{i} WHERE src IN {keep} AND dst IN {keep})")
    out["kcore_social4_15"] = f"WITH {graph_sql('social4')}, {', '.join(rounds)}\nSELECT DISTINCT src AS v FROM k30"
    out["ktruss_social25_1"] = with_graph("social25", "SELECT DISTINCT a.src, a.dst FROM edges a JOIN edges b ON a.src = b.src JOIN edges c ON c.src = a.dst AND c.dst = b.dst WHERE a.src < a.dst")
    out["triangles_per_vertex_social4"] = with_graph("social4", "SELECT a.src AS v, (count(*) // 2)::BIGINT AS triangles FROM edges a JOIN edges b ON a.dst = b.src JOIN edges c ON c.src = b.dst AND c.dst = a.src GROUP BY a.src")
    out["components_coauthor15"] = "WITH RECURSIVE " + graph_sql("coauthor15") + """, reach AS (SELECT v, v AS r FROM vertices UNION SELECT reach.v, edges.dst FROM reach JOIN edges ON edges.src = reach.r)
SELECT v, min(r) AS component FROM reach GROUP BY v"""
    out["neighbour_labels_social4"] = with_graph("social4", "SELECT src AS v, lb AS label, count(*)::BIGINT AS n FROM edges GROUP BY src, lb")
    out["degree_histogram_trade"] = with_graph("trade", "SELECT degree, count(*)::BIGINT AS vertices FROM (SELECT src, count(*)::BIGINT AS degree FROM edges GROUP BY src) GROUP BY degree")
    out["interval_edges"] = "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_id <> y.event_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 3600 SECONDS"
    out["asof_event"] = """WITH r AS (SELECT user_id, ts, max(event_id) AS previous FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts)
SELECT l.event_id, r.previous FROM (SELECT * FROM events WHERE event_type = 'click') l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts"""
    out["cdf_degree"] = with_graph("social4", "SELECT DISTINCT degree, round(cume_dist() OVER (ORDER BY degree), 6) AS share FROM (SELECT count(*)::BIGINT AS degree FROM edges GROUP BY src)")
    out["cube_labels"] = with_graph("social4", "SELECT coalesce(la, -1) AS la, coalesce(lb, -1) AS lb, count(*)::BIGINT AS n FROM edges GROUP BY CUBE (la, lb)")
    out["rollup_labels"] = with_graph("social4", "SELECT coalesce(la, -1) AS la, coalesce(lb, -1) AS lb, count(*)::BIGINT AS n FROM edges GROUP BY ROLLUP (la, lb)")
    out["topk_hubs"] = with_graph("trade", "SELECT src AS v, count(*)::BIGINT AS degree FROM edges GROUP BY src ORDER BY degree DESC, v LIMIT 10")
    cite = graph_sql("citation20")
    out["except_edges"] = f"WITH x AS (WITH {graph_sql('social4')} SELECT src, dst FROM edges), y AS (WITH {cite} SELECT src, dst FROM edges)\nSELECT * FROM x EXCEPT ALL SELECT * FROM y"
    out["participation_triangle"] = f"WITH {graph_sql('social4')}, m AS ({tri})\nSELECT v, count(*)::BIGINT AS n FROM (SELECT u0 AS v FROM m UNION ALL SELECT u1 FROM m UNION ALL SELECT u2 FROM m) GROUP BY v"
    out["distinct_subgraphs_unlabelled_triangle"] = with_graph("social4", "SELECT count(*)::BIGINT AS subgraphs FROM edges a JOIN edges b ON a.dst = b.src JOIN edges c ON c.src = a.src AND c.dst = b.dst WHERE a.src < a.dst AND b.src < b.dst")
    out["match_where_size"] = f"WITH {graph_sql('social4')}, m AS ({tri})\nSELECT * FROM m WHERE u0 IN (SELECT p_partkey FROM part WHERE p_size > 10)"
    edges_of = "e AS (SELECT event_id, ts, user_id * 2 AS src, CAST(json_extract(props, '$.k') AS BIGINT) * 2 + 1 AS dst FROM events WHERE json_extract(props, '$.k') IS NOT NULL)"
    out["stream_windows_batch"] = f"WITH {edges_of}\nSELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*)::BIGINT AS n FROM e GROUP BY 1"
    out["stream_two_hop_batch"] = f"WITH {edges_of}\nSELECT x.src AS a, x.dst AS via, y.src AS b FROM e x JOIN e y ON x.dst = y.dst AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 600 SECONDS AND x.src <> y.src"
    out["stream_match_delta"] = with_graph("activity", "SELECT a.src AS u0, a.dst AS u1, b.dst AS u2 FROM edges a JOIN edges b ON a.dst = b.src WHERE a.la = 0 AND a.lb = 1 AND b.lb = 0 AND ((a.src + a.dst) % 10 = 1 OR (b.src + b.dst) % 10 = 1)")
    out["plan_core_forest"] = CORE_SQL
    out["plan_semijoin_counts"] = COMPLEXITY_SQL
    out |= matrix.oracle_sql()
    return out


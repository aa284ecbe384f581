"""The engine on Spark: tiny graphs against brute force, given tables against DuckDB."""

import pytest
from conftest import SMALL, rows

from subgraph_spark import workloads
from subgraph_spark.baselines import candidates, systems
from subgraph_spark.exec.match import PHYSICAL, count, explain, match, prepare
from subgraph_spark.filter.filters import relation_filter
from subgraph_spark.filter.relations import by_label
from subgraph_spark.graph.model import DataGraph, normalise
from subgraph_spark.measure import measures
from subgraph_spark.query.catalogue import pattern
from subgraph_spark.query.pattern import QueryGraph
from test_kernels import tiny_graph


def make(spark, vertices, edges) -> DataGraph:
    e = spark.createDataFrame([(a, b) for a, b in edges] or [], "src long, dst long")
    return normalise(e, spark.createDataFrame(vertices, "v long, label int")).materialise()


@pytest.fixture(scope="module")
def tiny(spark):
    vertices, edges = tiny_graph(11)
    return vertices, edges, make(spark, vertices, edges)


def tuples(df):
    return sorted(tuple(r) for r in df.collect())


def test_intro_example(spark):
    # labels A=0 B=1 C=2 D=3: u1..u4 with edges 1-2 1-3 2-3 1-4; the match is u1->2 u2->3 u3->4 u4->1
    g = make(spark, [(1, 3), (2, 0), (3, 1), (4, 2), (5, 1)], [(2, 3), (2, 4), (3, 4), (1, 2), (5, 4)])
    q = QueryGraph.of((0, 1, 2, 3), [(0, 1), (0, 2), (1, 2), (0, 3)])
    assert tuples(match(q, g)) == [(2, 3, 4, 1)]
    assert [s["op"] for s in explain(q, g)["steps"]] == ["seed", "intersect", "intersect", "hash_tail"]


@pytest.mark.parametrize("physical", PHYSICAL)
def test_physicals_equal_brute_force(tiny, physical):
    vertices, edges, g = tiny
    for name, semantics in (("tailed_triangle", "hom"), ("bowtie", "iso")):
        q = pattern(name, 3 if semantics == "iso" else 4)
        v3 = [(v, x % 3) for v, x in vertices] if semantics == "iso" else vertices
        graph = g if semantics == "hom" else make(g.spark, v3, edges)
        assert tuples(match(q, graph, semantics, physical=physical)) == systems.brute_force(q, v3, edges, semantics)


@pytest.mark.parametrize("system", list(systems.SYSTEMS))
def test_baselines_equal_brute_force(tiny, system):
    vertices, edges, g = tiny
    q = pattern("house")
    assert tuples(systems.SYSTEMS[system](q, g)) == systems.brute_force(q, vertices, edges)


def test_filter_is_sound_and_modes_agree(tiny):
    vertices, edges, g = tiny
    q = pattern("tailed_triangle")
    found = systems.brute_force(q, vertices, edges)
    for mode in ("keyset", "chain"):
        rels = relation_filter(q, g, 2, mode=mode)
        for e, (a, b) in enumerate(q.edges):
            assert {(m[a], m[b]) for m in found} <= {tuple(r) for r in rels.relation(e).collect()}
    assert relation_filter(q, g, 2).cards() == relation_filter(q, g, 2, mode="chain").cards()


def test_steady_projections_coincide(tiny):
    _, _, g = tiny
    q = pattern("triangle")
    rels = relation_filter(q, g, "steady")
    for u in range(q.n):
        sides = [tuples(rels.relation(e, u).select("a").distinct()) for e in q.incident(u)]
        assert all(s == sides[0] for s in sides)


def test_exploration_and_join_agree_step_by_step(tiny):
    _, _, g = tiny
    q = pattern("square")
    left, right = candidates.pruned_relations(q, g, "steady"), relation_filter(q, g, "steady")
    assert sum(measures.compare_steps(q, g, left, right, (0, 1, 2, 3))) == 0


def test_counts_without_expansion(tiny):
    vertices, edges, g = tiny
    for name in ("tailed_triangle", "path5", "binary_tree6", "barbell"):
        assert count(pattern(name), g).first()[0] == match(pattern(name), g).count()


def test_tree_reducer_leaves_no_dangling_tuple(tiny):
    _, _, g = tiny
    q = pattern("path4")
    rels = relation_filter(q, g)
    assert measures.dangling(rels, match(q, g)).agg({"dangling": "sum"}).first()[0] == 0


def test_tail_never_shrinks(tiny):
    _, _, g = tiny
    p = prepare(pattern("tailed_triangle"), g)
    n = {r["step"]: r["tuples"] for r in measures.intermediates(p.rels, p.plan).collect()}
    assert n[4] >= n[3]


def test_edge_cases(spark):
    empty = DataGraph(spark.createDataFrame([], "v long, label int"), spark.createDataFrame([], "src long, dst long, la int, lb int"))
    assert match(pattern("triangle"), empty).count() == 0
    assert count(pattern("path4"), empty).first()[0] == 0
    g = make(spark, [(1, 0), (2, 1), (3, 1), (9, 0)], [(1, 2), (2, 1), (1, 2), (3, 3), (1, 3)])
    assert g.edges.count() == 4  # loops and repeats are gone
    assert tuples(match(QueryGraph.of((0, 1), [(0, 1)]), g)) == [(1, 2), (1, 3)]
    assert match(QueryGraph.of((0, 7), [(0, 1)]), g).count() == 0
    assert match(QueryGraph.of((0,), []), g).count() == 2
    assert match(QueryGraph.of((1, 0, 1), [(0, 1), (1, 2)]), g, "iso").count() == 2
    assert match(QueryGraph.of((1, 0, 1), [(0, 1), (1, 2)]), g, "hom", limit=3).count() == 3


def test_output_bound_holds(tiny):
    _, _, g = tiny
    q = pattern("triangle")
    assert match(q, g).count() <= measures.output_bound(q, by_label(q, g).cards()) + 1e-9


CHECKED = ["graph_social4_edges", "graph_coauthor15_edges", "graph_lexical5_edges", "label_relations_card_triangle", "relation_filter_tailed_triangle_sweeps2", "prune_candidates_3_triangle", "match_hom_house", "match_iso_bowtie_cells", "kernel_encoded_blocks_diamond", "intermediates_tailed_triangle", "invalid_share_tailed_triangle", "failures_bowtie", "encoded_positions_triangle", "kcore_social4_15", "ktruss_social25_1", "components_coauthor15", "interval_edges", "asof_event", "cdf_degree", "stream_match_delta", "plan_core_forest", "plan_semijoin_counts"]


@pytest.mark.parametrize("name", CHECKED)
def test_queries_equal_sql(spark, same, name):
    same(workloads.queries()[name](spark, SMALL), workloads.oracle_sql()[name])


def test_small_pattern_counts_are_the_known_ones(spark):
    g = workloads.graph(spark, SMALL, "social4")
    known = {"triangle": (454, 454), "tailed_triangle": (2997, 2997), "bowtie": (5440, 4609), "two_clique4_shared_edge": (13997, 4172)}
    for name, (hom, iso) in known.items():
        assert match(pattern(name), g, physical="seeds").count() == hom
        assert match(pattern(name), g, "iso", physical="seeds", profile="large").count() == iso


def test_sampled_queries_have_their_own_match(spark):
    from subgraph_spark.query.sampler import query_set

    g = workloads.graph(spark, SMALL, "social25")
    for q, held in query_set(g, 6, False, 2):
        assert tuple(held) in tuples(match(q, g, "iso", physical="seeds", profile="large"))


def test_sql_surface(spark):
    from subgraph_spark.sql import compile as sql

    g = workloads.graph(spark, SMALL, "social4")
    g.edges.createOrReplaceTempView("edges")
    text = "(a:0)-(b:1)-(c:2), (a)-(c)"
    assert rows(spark.sql(sql.compile_text(text))) == rows(match(pattern("triangle"), g))
    sql.register(spark)
    assert spark.sql(f"SELECT * FROM subgraph_match_pattern('{text}')").count() == 3
    small = spark.sql(f"SELECT * FROM subgraph_match_small(TABLE(SELECT * FROM edges) WITH SINGLE PARTITION, '{text}')")
    assert small.count() == match(pattern("triangle"), g).count()


def test_store_round_trip(spark, tmp_path):
    from subgraph_spark.graph import sources

    g = workloads.graph(spark, SMALL, "social25")
    sources.save(g, str(tmp_path / "g"))
    assert rows(sources.load(spark, str(tmp_path / "g")).edges) == rows(g.edges)
    (tmp_path / "e.txt").write_text("# note\n1 2\n2 3\nbroken\n")
    assert sources.edge_list(spark, str(tmp_path / "e.txt"), "text").count() == 2
    (tmp_path / "g.txt").write_text("v 1 0\nv 2 1\ne 1 2\n")
    assert sources.graph_text(spark, str(tmp_path / "g.txt")).edges.count() == 2


def test_streaming_counts_equal_batch(spark, tmp_path):
    from subgraph_spark.graph.sources import table
    from subgraph_spark.streaming import edges as streaming

    table(spark, SMALL, "events").repartitionByRange(3, "ts").write.parquet(str(tmp_path / "events"))
    stream = streaming.running_degree(streaming.edge_stream(spark, str(tmp_path / "events"), 10))
    run = stream.writeStream.format("memory").queryName("deg").outputMode("update").trigger(availableNow=True).start()
    run.awaitTermination(120)
    batch = streaming.edges_of(table(spark, SMALL, "events")).select("src", "dst").distinct().groupBy("src").count()
    assert {r["src"]: r["degree"] for r in spark.sql("SELECT src, max(degree) AS degree FROM deg GROUP BY src").collect()} == {r["src"]: r["count"] for r in batch.collect()}

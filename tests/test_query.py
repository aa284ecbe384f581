"""Driver-side query analysis and plans; no Spark."""

import random

import pytest

from subgraph_spark.filter.filters import filtering_order
from subgraph_spark.plan import controls, density
from subgraph_spark.query import nuclei
from subgraph_spark.query.catalogue import EDGES, clique, pattern
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph, automorphisms, parse, stats


def random_query(rng, n):
    edges = {(rng.randrange(i), i) for i in range(1, n)}
    for _ in range(rng.randrange(2 * n)):
        a, b = sorted(rng.sample(range(n), 2))
        edges.add((a, b))
    return QueryGraph.of([rng.randrange(3) for _ in range(n)], edges)


def test_parse_and_validate():
    q = parse("(a:0)-(b:1)-(c:2), (a)-(c)")
    assert q == pattern("triangle")
    for bad in ("(a:0)-(a)", "(a:0)-(b)", "(a:0)-(b:1), (c:2)-(d:3)", "a-b", "(a:0)-(b:1), (a:3)-(b)"):
        with pytest.raises(ValueError):
            parse(bad)


def test_core_and_forest():
    cf = split(pattern("tailed_triangle"))
    assert cf.core_vertices == {0, 1, 2} and cf.trees[0].root == 0 and cf.trees[0].edges == ((0, 3),)
    assert not split(pattern("binary_tree6")).core_vertices


def test_filtering_order_places_forest_first():
    assert filtering_order(pattern("tailed_triangle")) == (3, 0, 1, 2)


def test_nuclei_of_two_cliques_that_share_an_edge():
    q = pattern("two_clique4_shared_edge")
    tree = density.build_tree(q)
    assert tree.vertices == set(range(7)) and tree.k == 1
    inner = [x for x in nuclei.walk([tree]) if not x.children]
    assert sorted(sorted(x.vertices) for x in inner) == [[0, 1, 2, 3], [2, 3, 4, 5]]
    assert density.plan(q).order[-1] == 6


def test_density_example_climbs_from_a_clique():
    # cliques {3..6} and {5..8}, pendant 11 on 7; numbered from 0 as 3,4,5,6,7,8,11
    names = [3, 4, 5, 6, 7, 8, 11]
    at = {v: i for i, v in enumerate(names)}
    pairs = [(a, b) for c in ((3, 4, 5, 6), (5, 6, 7, 8)) for i, a in enumerate(c) for b in c[i + 1 :]] + [(7, 11)]
    q = QueryGraph.of((0,) * 7, [(at[a], at[b]) for a, b in pairs])
    root = density.build_tree(q)
    leaf = next(x for x in nuclei.walk([root]) if not x.children and x.vertices == {at[v] for v in (3, 4, 5, 6)})
    climb = density._Climb(q, root, {})
    for v in density.start_edge(q, leaf):
        climb.add(v)
    climb.visit(leaf)
    assert [names[v] for v in climb.order] == [5, 6, 3, 4, 7, 8, 11]


def test_connection_counts_common_vertices_and_distance():
    q = pattern("two_clique4_shared_edge")
    root = density.build_tree(q)
    child = next(x for x in nuclei.walk([root]) if x.vertices == {2, 3, 4, 5})
    assert density.connection(q, [0, 1, 2, 3], child, root) == 3.0


@pytest.mark.parametrize("n", range(3, 7))
def test_utility_of_cliques(n):
    # every order of a clique has the same utility, n + 1 over 3
    assert density.plan(clique(n)).utility == (n + 1) * n * (n - 1) // 6


def test_random_queries_give_valid_plans():
    rng = random.Random(3)
    for _ in range(300):
        q = random_query(rng, rng.randrange(2, 13))
        for cards in ({}, {e: rng.randrange(1, 100) for e in range(len(q.edges))}):
            density.validate(q, density.plan(q, cards))
        density.validate(q, controls.core_first(q))
        density.validate(q, controls.random_order(q, 5))


def test_density_reaches_the_best_utility_on_small_queries():
    rng = random.Random(5)
    gaps = []
    for _ in range(60):
        q = random_query(rng, rng.randrange(3, 7))
        if split(q).core_vertices:
            gaps.append(density.plan(q).utility / controls.exhaustive_utility(q).utility)
    assert min(gaps) > 0.9 and sum(gaps) / len(gaps) > 0.99


def test_stats_and_automorphisms():
    assert stats(pattern("clique5"))["dense"] and not stats(pattern("square"))["dense"]
    assert [automorphisms(clique(n)) for n in (2, 3, 4)] == [2, 6, 24]
    assert automorphisms(pattern("triangle")) == 1  # its labels differ


def test_every_pattern_has_a_program():
    for name in EDGES:
        steps = density.steps(pattern(name), density.plan(pattern(name)))
        assert len(steps) == pattern(name).n and steps[0]["op"] == "seed"


def test_bushy_groups_cover_the_query():
    groups = controls.bushy(pattern("barbell"))
    assert {v for g in groups for v in g} == set(range(6)) and [0, 1, 2] in groups

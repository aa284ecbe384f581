"""Set intersections and the local enumeration against brute force; no Spark."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from subgraph_spark.baselines.systems import brute_force
from subgraph_spark.exec.kernels import INTERSECT
from subgraph_spark.exec.local import enumerate_local, shares
from subgraph_spark.plan import density
from subgraph_spark.query.catalogue import EDGES, pattern

sets = st.sets(st.integers(0, 500), max_size=80)


@settings(max_examples=60, deadline=None)
@given(sets, sets)
def test_all_intersections_agree(a, b):
    x, y = (np.array(sorted(s), np.int64) for s in (a, b))
    for name, f in INTERSECT.items():
        assert f(x, y).tolist() == sorted(a & b), name


def tiny_graph(seed, n=14, p=0.45, sigma=4):
    rng = random.Random(seed)
    vertices = [(v, rng.randrange(sigma)) for v in range(n)]
    one = {(a, b) for a in range(n) for b in range(a) if rng.random() < p}
    return vertices, one | {(b, a) for a, b in one}


def relations(q, vertices, edges):
    label = dict(vertices)
    out = {}
    for e, (u, w) in enumerate(q.edges):
        mine = [(a, b) for a, b in edges if label[a] == q.labels[u] and label[b] == q.labels[w]]
        out[e] = tuple(np.array(c, np.int64) for c in zip(*mine)) if mine else (np.zeros(0, np.int64),) * 2
    return out


@pytest.mark.parametrize("name", [n for n in EDGES if pattern(n).n <= 5])
def test_local_enumeration_equals_brute_force(name):
    for sigma in (2, 4):
        q = pattern(name, sigma)
        vertices, edges = tiny_graph(7, sigma=sigma)
        for semantics in ("hom", "iso"):
            want = brute_force(q, vertices, edges, semantics)
            for layout in ("trie", "encoded", "hash"):
                for failing in (False, True):
                    _, found = enumerate_local(q, density.plan(q).order, relations(q, vertices, edges), layout, semantics=semantics, failing_sets=failing, cache=failing)
                    assert sorted(found) == want


def test_limit_stops_early():
    q = pattern("path4", 2)
    vertices, edges = tiny_graph(1, sigma=2)
    full = brute_force(q, vertices, edges)
    _, found = enumerate_local(q, density.plan(q).order, relations(q, vertices, edges), limit=5)
    got = list(found)
    assert len(got) == 5 and set(got) <= set(full)


def test_caching_lowers_intersections_and_failing_sets_lower_nodes():
    q = pattern("house", 2)
    vertices, edges = tiny_graph(3, n=24, p=0.3, sigma=2)
    rel = relations(q, vertices, edges)
    n = {}
    for cache in (False, True):
        run, found = enumerate_local(q, (0, 1, 2, 3, 4), rel, cache=cache)
        n[cache] = (len(list(found)), run.count.intersections)
    assert n[True][0] == n[False][0] and n[True][1] <= n[False][1]
    nodes = {}
    for failing in (False, True):
        run, found = enumerate_local(q, (0, 1, 2, 3, 4), rel, semantics="iso", failing_sets=failing)
        nodes[failing] = (sorted(found), sum(run.count.intermediates))
    assert nodes[True][0] == nodes[False][0] and nodes[True][1] <= nodes[False][1]


def test_cell_shares_stay_within_the_cells():
    q = pattern("triangle")
    parts = shares(q, {0: 100, 1: 100, 2: 100}, 16, (0, 1, 2))
    assert np.prod(parts) <= 16 and np.prod(parts) > 8

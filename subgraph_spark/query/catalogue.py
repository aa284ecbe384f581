"""The small patterns of the workload; vertex i carries label i % sigma."""

from __future__ import annotations

from subgraph_spark.query.pattern import QueryGraph

EDGES: dict[str, str] = {
    "triangle": "01 12 02",
    "square": "01 12 23 03",
    "diamond": "01 12 02 13 23",
    "clique4": "01 02 03 12 13 23",
    "path4": "01 12 23",
    "path5": "01 12 23 34",
    "tailed_triangle": "01 12 02 03",
    "house": "01 12 23 03 04 14",
    "bowtie": "01 12 02 23 34 24",
    "barbell": "01 12 02 34 45 35 23",
    "clique5": "01 02 03 04 12 13 14 23 24 34",
    "near_clique5": "01 02 03 04 12 13 14 23 24",
    "star3": "01 02 03",
    "binary_tree6": "01 02 13 14 25",
    "pentagon": "01 12 23 34 04",
    "two_clique4_shared_edge": "01 02 03 12 13 23 24 25 34 35 45 46",
}


def pattern(name: str, sigma: int = 4, labels: tuple[int, ...] | None = None) -> QueryGraph:
    edges = [(int(e[0]), int(e[1])) for e in EDGES[name].split()]
    n = 1 + max(max(e) for e in edges)
    return QueryGraph.of(labels or [v % sigma for v in range(n)], edges)


def clique(n: int, labels: tuple[int, ...] | None = None) -> QueryGraph:
    return QueryGraph.of(labels or (0,) * n, [(i, j) for j in range(n) for i in range(j)])

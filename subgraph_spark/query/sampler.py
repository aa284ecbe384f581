"""Large queries: connected subgraphs of the data graph, found by random walks over a bounded neighbourhood."""

from __future__ import annotations

import random

from pyspark.sql import functions as F

from subgraph_spark.graph.model import DataGraph
from subgraph_spark.query.pattern import QueryGraph, stats

#: Vertices and edges of a ball that the driver may hold.
BALL_VERTICES, BALL_EDGES = 2_000, 200_000


def ball(g: DataGraph, start: int, size: int) -> tuple[dict[int, int], set[tuple[int, int]]]:
    """Labels and edges around a vertex: frontiers are fetched by Spark until enough vertices are held, at most BALL_VERTICES."""
    spark, held, front = g.spark, {start}, {start}
    while front and len(held) < size:
        keys = spark.createDataFrame([(v,) for v in sorted(front)], "src long")
        rows = g.edges.join(F.broadcast(keys), "src", "left_semi").select("dst").distinct().orderBy("dst").limit(BALL_VERTICES).collect()
        front = {r["dst"] for r in rows} - held
        held |= set(sorted(front)[: max(0, BALL_VERTICES - len(held))])
        front &= held
    keys = spark.createDataFrame([(v,) for v in sorted(held)], "v long")
    e = g.edges.join(F.broadcast(keys.withColumnRenamed("v", "src")), "src", "left_semi").join(F.broadcast(keys.withColumnRenamed("v", "dst")), "dst", "left_semi")
    rows = e.where("src < dst").orderBy("src", "dst").limit(BALL_EDGES).collect()
    labels = {r["src"]: r["la"] for r in rows} | {r["dst"]: r["lb"] for r in rows}
    return labels, {(r["src"], r["dst"]) for r in rows}


def walk(labels: dict[int, int], edges: set[tuple[int, int]], n: int, rng: random.Random, dense: bool, start: int | None = None) -> tuple[QueryGraph, list[int]] | None:
    """A connected query of n vertices and the data vertices it was cut from; None where the walk is stuck.

    Dense walks prefer vertices with many links into what is held; sparse ones drop edges off a spanning tree.
    """
    near: dict[int, set[int]] = {v: set() for v in labels}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    v = start if start in near else rng.choice(sorted(near))
    held, at = [v], v
    for _ in range(50 * n):
        if len(held) == n:
            break
        options = sorted(near[at] - set(held))
        if not options:
            at = rng.choice(held)
            continue
        if dense:
            at = max(options, key=lambda x: (len(near[x] & set(held)), rng.random()))
        else:
            at = rng.choice(options)
        held.append(at)
        if rng.random() < 0.3:
            at = rng.choice(held)
    if len(held) < n:
        return None
    place = {x: i for i, x in enumerate(held)}
    inner = [(place[a], place[b]) for a, b in edges if a in place and b in place]
    if not dense and 2 * len(inner) >= 3 * n:
        root = {i: i for i in range(n)}

        def find(i: int) -> int:
            while root[i] != i:
                i = root[i]
            return i

        rng.shuffle(inner)
        tree, rest = [], []
        for a, b in inner:
            if find(a) != find(b):
                root[find(a)] = find(b)
                tree.append((a, b))
            else:
                rest.append((a, b))
        inner = tree + rest[: max(0, (3 * n - 1) // 2 - len(tree))]
    return QueryGraph.of([labels[x] for x in held], inner), held


def extract(g: DataGraph, n: int, dense: bool, seed: int, tries: int = 60) -> tuple[QueryGraph, list[int]] | None:
    """A query of n vertices of the wanted density and the match it comes from, or None after all tries."""
    rng = random.Random(seed)
    start = g.edges.where(F.pmod(F.xxhash64("src", F.lit(seed)), F.lit(97)) == 0).agg(F.min("src")).first()[0]
    if start is None:
        start = g.edges.agg(F.min("src")).first()[0]
    if start is None:
        return None
    labels, edges = ball(g, start, 10 * n)
    for k in range(tries):
        if (found := walk(labels, edges, n, rng, dense, start if k == 0 else None)) and stats(found[0])["dense"] == dense:
            return found
    return None


def query_set(g: DataGraph, n: int, dense: bool, count: int, seed: int = 1) -> list[tuple[QueryGraph, list[int]]]:
    """Up to ``count`` queries; seeds without a query of that density are passed over."""
    return [x for k in range(count) if (x := extract(g, n, dense, seed + k))]

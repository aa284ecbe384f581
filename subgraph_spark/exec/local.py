"""Physical operators around the local kernel: hypercube cells, and broadcast relations with spread seeds."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import islice, product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec.common import columns
from subgraph_spark.exec.kernels import LAYOUTS, Enumerator
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.plan.density import JoinPlan
from subgraph_spark.query.pattern import QueryGraph

ROWS = 8192


def _batches(rows: Iterator[tuple[int, ...]], names: list[str]) -> Iterator[pa.RecordBatch]:
    while part := list(islice(rows, ROWS)):
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*part, strict=True)], names)


def build_index(q: QueryGraph, order: tuple[int, ...], edges: dict[int, tuple[np.ndarray, np.ndarray]], layout: str) -> tuple[dict, list[np.ndarray]]:
    """Indexes (placed, new) -> neighbours, and each query vertex's values; the encoded layout uses positions."""
    values = []
    for u in range(q.n):
        sides = [edges[e][0] if q.edges[e][0] == u else edges[e][1] for e in q.incident(u)]
        keep = np.unique(sides[0])
        for s in sides[1:]:
            keep = keep[np.isin(keep, s)]
        values.append(keep)
    rank = {u: i for i, u in enumerate(order)}
    index = {}
    for e, (x, y) in enumerate(q.edges):
        a, b = edges[e]
        ok = np.isin(a, values[x]) & np.isin(b, values[y])
        a, b = a[ok], b[ok]
        if layout == "encoded":
            a, b = np.searchsorted(values[x], a), np.searchsorted(values[y], b)
        if rank[x] < rank[y]:
            index[x, y] = LAYOUTS[layout](a, b)
        else:
            index[y, x] = LAYOUTS[layout](b, a)
    return index, values


def enumerate_local(q: QueryGraph, order: tuple[int, ...], edges: dict, layout: str = "encoded", seeds: np.ndarray | None = None, **options) -> tuple[Enumerator, Iterator[tuple[int, ...]]]:
    """An enumerator over relations held in memory and its matches as vertex ids."""
    index, values = build_index(q, order, edges, layout)
    encoded = layout == "encoded"
    first = values[order[0]]
    if seeds is not None:
        first = np.intersect1d(first, seeds)
    if not encoded:
        run = Enumerator(q, order, index, first, **options)
        return run, run.run()
    run = Enumerator(q, order, index, np.searchsorted(values[order[0]], first), ids=values, **options)
    return run, (tuple(int(values[u][p]) for u, p in enumerate(m)) for m in run.run())


def shares(q: QueryGraph, cards: dict[int, int], cells: int, order: tuple[int, ...]) -> tuple[int, ...]:
    """Parts per query vertex with a product of at most ``cells`` that replicate the relations least."""
    best, choice = None, (1,) * q.n
    spread = order[: min(4, q.n)]
    options = [d for d in (1, 2, 3, 4, 6, 8, 12, 16, 24, 32, 48, 64) if d <= cells]
    for parts in product(options, repeat=len(spread)):
        total = int(np.prod(parts))
        if not cells // 2 < total <= cells:
            continue
        p = dict.fromkeys(range(q.n), 1) | dict(zip(spread, parts, strict=True))
        load = sum(cards[e] * total / (p[a] * p[b]) for e, (a, b) in enumerate(q.edges))
        if best is None or load < best:
            best, choice = load, tuple(p[u] for u in range(q.n))
    return choice


#: Bytes of relations that one cell may hold: 16 per tuple.
CELL_BYTES, MOST_CELLS = 32 << 20, 64


def cells_for(q: QueryGraph, cards: dict[int, int], order: tuple[int, ...]) -> int:
    """The least number of cells whose average load is within CELL_BYTES; beyond MOST_CELLS take DataFrame steps."""
    n = 16
    while n < MOST_CELLS:
        parts = shares(q, cards, n, order)
        if 16 * sum(cards[e] / (parts[a] * parts[b]) for e, (a, b) in enumerate(q.edges)) <= CELL_BYTES:
            break
        n *= 2
    return n


def cells(rels: RelationSet, plan: JoinPlan, semantics: str = "hom", n: int | None = None, cards: dict[int, int] | None = None, **options) -> DataFrame:
    """Every tuple goes to the cells that agree with its hashes; a match lies in exactly one cell."""
    q, cards = rels.q, cards or rels.cards()
    n = n or cells_for(q, cards, plan.order)
    parts = shares(q, cards, n, plan.order)
    stride = np.concatenate([[1], np.cumprod(parts)[:-1]]).tolist()
    rows = None
    for e, (a, b) in enumerate(q.edges):
        fixed = F.pmod(F.xxhash64("a"), F.lit(parts[a])) * stride[a] + F.pmod(F.xxhash64("b"), F.lit(parts[b])) * stride[b]
        free = [sum(i * stride[u] for u, i in zip(others, combo, strict=True)) for others in [[u for u in range(q.n) if u not in (a, b)]] for combo in product(*(range(parts[u]) for u in others))]
        part = rels.relation(e).select(F.explode(F.array(*(fixed + x for x in free))).alias("cell"), F.lit(e).alias("eid"), "a", "b")
        rows = part if rows is None else rows.union(part)
    order, names = plan.order, columns(q)

    def work(table: pa.Table) -> pa.Table:
        eid, a, b = (table.column(c).to_numpy() for c in ("eid", "a", "b"))
        edges = {e: (a[eid == e], b[eid == e]) for e in range(len(q.edges))}
        if any(not len(x[0]) for x in edges.values()):
            return pa.table({c: pa.array([], pa.int64()) for c in names})
        # a cell's vertices are those whose hashes put them there, so no match is found twice
        _, found = enumerate_local(q, order, edges, semantics=semantics, **options)
        return pa.Table.from_batches(_batches(found, names), pa.schema([(c, pa.int64()) for c in names]))

    return rows.groupBy("cell").applyInArrow(work, ", ".join(f"{c} long" for c in names))


#: Bytes of relations that may be broadcast: 16 per tuple.
SEED_BYTES = 256 << 20


def collect_relations(rels: RelationSet, max_bytes: int = SEED_BYTES, cards: dict[int, int] | None = None) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Relations in driver memory after a check of their size; raises MemoryError beyond it."""
    size = 16 * sum((cards or rels.cards()).values())
    if size > max_bytes:
        raise MemoryError(f"relations of {size} bytes; at most {max_bytes} are broadcast")
    t = rels.long().toArrow()
    eid, a, b = (t.column(c).to_numpy() for c in ("eid", "a", "b"))
    return {e: (a[eid == e].astype(np.int64), b[eid == e].astype(np.int64)) for e in range(len(rels.q.edges))}


def seeds(rels: RelationSet, plan: JoinPlan, semantics: str = "hom", max_bytes: int = SEED_BYTES, limit: int | None = None, cards: dict[int, int] | None = None, **options) -> DataFrame:
    """Broadcast relations; the values of the first vertex are spread over tasks, each enumerates depth first."""
    q, order, names = rels.q, plan.order, columns(rels.q)
    spark = rels.base.sparkSession
    edges = spark.sparkContext.broadcast(collect_relations(rels, max_bytes, cards))
    first = min(q.incident(order[0]), key=lambda e: len(edges.value[e][0]))
    values = spark.createDataFrame(pa.table({"v": np.unique(edges.value[first][0 if q.edges[first][0] == order[0] else 1])}))

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mine = [b.column("v").to_numpy() for b in batches if b.num_rows]
        if mine:
            _, found = enumerate_local(q, order, edges.value, semantics=semantics, seeds=np.concatenate(mine), limit=limit, **options)
            yield from _batches(found, names)

    out = values.repartition(spark.sparkContext.defaultParallelism, F.xxhash64("v")).mapInArrow(work, ", ".join(f"{c} long" for c in names))
    return out.limit(limit) if limit is not None else out



"""SQL surface: pattern text to SQL over an edge view, relation views, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.exec.common import name
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.plan import density
from subgraph_spark.query.pattern import QueryGraph, parse


def compile_pattern(q: QueryGraph, edge_view: str = "edges", semantics: str = "hom", select: str | None = None) -> str:
    """A query of self-joins: one alias per query edge, equalities on shared vertices, inequalities for iso."""
    where_is: dict[int, str] = {}
    conditions = []
    for e, (a, b) in enumerate(q.edges):
        for u, side, label in ((a, "src", "la"), (b, "dst", "lb")):
            column = f"e{e}.{side}"
            if u in where_is:
                conditions.append(f"{column} = {where_is[u]}")
            where_is.setdefault(u, column)
            conditions.append(f"e{e}.{label} = {q.labels[u]}")
    if semantics == "iso":
        conditions += [f"{where_is[u]} <> {where_is[v]}" for v in range(q.n) for u in range(v) if q.labels[u] == q.labels[v]]
    columns = select or ", ".join(f"{where_is[u]} AS {name(u)}" for u in range(q.n))
    tables = ", ".join(f"{edge_view} e{e}" for e in range(len(q.edges)))
    return f"SELECT {columns} FROM {tables} WHERE {' AND '.join(conditions)}"


def compile_text(text: str, edge_view: str = "edges", semantics: str = "hom") -> str:
    return compile_pattern(parse(text), edge_view, semantics)


def register_relations(rels: RelationSet, prefix: str = "rel_") -> list[str]:
    """Temporary views rel_<eid> of the filtered relations."""
    names = []
    for e in range(len(rels.q.edges)):
        rels.relation(e).createOrReplaceTempView(f"{prefix}{e}")
        names.append(f"{prefix}{e}")
    return names


def register(spark: SparkSession) -> None:
    """Table functions: subgraph_match_pattern(text) lists edges and plan, subgraph_match_small(TABLE(edges), text) matches."""
    spark.udtf.register("subgraph_match_pattern", pattern_udtf())
    spark.udtf.register("subgraph_match_small", small_udtf())


def pattern_udtf():
    @F.udtf(returnType="eid int, u int, v int, label_u int, label_v int, step_u int, step_v int")
    class Pattern:
        def eval(self, text: str) -> Iterator[tuple]:
            q = parse(text)
            rank = {u: i for i, u in enumerate(density.plan(q).order)}
            for e, (a, b) in enumerate(q.edges):
                yield e, a, b, q.labels[a], q.labels[b], rank[a], rank[b]

    return Pattern


def small_udtf():
    @F.udtf(returnType="assignment array<bigint>")
    class Small:
        """One task gets all edges (src, dst, la, lb): for small graphs only."""

        def __init__(self):
            self.rows, self.text = [], None

        def eval(self, row, text: str):
            self.rows.append((row["src"], row["dst"], row["la"], row["lb"]))
            self.text = text

        def terminate(self) -> Iterator[tuple]:
            import numpy as np

            from subgraph_spark.exec.local import enumerate_local

            if not self.text:
                return
            q, edges = parse(self.text), {}
            for e, (a, b) in enumerate(q.edges):
                mine = [(s, d) for s, d, x, y in self.rows if x == q.labels[a] and y == q.labels[b]]
                edges[e] = tuple(np.array(c, np.int64) for c in zip(*mine, strict=True)) if mine else (np.zeros(0, np.int64),) * 2
            if all(len(x[0]) for x in edges.values()):
                for m in enumerate_local(q, density.plan(q).order, edges)[1]:
                    yield ([int(x) for x in m],)

    return Small


def sorted_intersect():
    """A vectorised scalar function that checks array_intersect on sorted arrays."""
    import pandas as pd

    @F.pandas_udf("array<bigint>")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        import numpy as np

        return pd.Series([np.intersect1d(x, y).tolist() for x, y in zip(a, b, strict=True)])

    return run


def explain_relations(q: QueryGraph, g: DataGraph) -> DataFrame:
    """Sizes of the label relations, as a query over their views would see them."""
    return by_label(q, g).long().groupBy("eid").agg(F.count("*").alias("tuples"))

"""What all physical operators share: column names, distinctness, and the choice of relation direction."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.query.pattern import QueryGraph


def name(u: int) -> str:
    return f"u{u}"


def columns(q: QueryGraph) -> list[str]:
    return [name(u) for u in range(q.n)]


def distinct_from(q: QueryGraph, u: int, placed: list[int]) -> Column | None:
    """The new vertex differs from placed ones of the same label; others differ by their labels."""
    same = [w for w in placed if q.labels[w] == q.labels[u] and w not in q.adjacent[u]]
    return reduce(lambda x, y: x & y, (F.col(name(u)) != F.col(name(w)) for w in same)) if same else None


def keep_distinct(df: DataFrame, q: QueryGraph, u: int, placed: list[int], semantics: str) -> DataFrame:
    rule = distinct_from(q, u, placed) if semantics == "iso" else None
    return df if rule is None else df.where(rule)


def step_relation(rels: RelationSet, b: int, w: int) -> DataFrame:
    """The relation between placed b and new w with columns named after both."""
    return rels.relation(rels.q.eid(b, w), b).select(F.col("a").alias(name(b)), F.col("b").alias(name(w)))


def empty(rels: RelationSet) -> DataFrame:
    return rels.base.sparkSession.createDataFrame([], ", ".join(f"{c} long" for c in columns(rels.q)))

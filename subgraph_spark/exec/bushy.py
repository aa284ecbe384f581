"""Bushy plans: dense groups of the query are matched by themselves and their results joined two by two."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec import stepwise
from subgraph_spark.exec.common import columns, keep_distinct, name, step_relation
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.plan import controls, density
from subgraph_spark.query.pattern import QueryGraph


def part(rels: RelationSet, cards: dict[int, int], group: list[int], semantics: str) -> DataFrame:
    """Matches of the query's part within a group, with the query's column names."""
    q = rels.q
    if len(group) == 1:
        return rels.keys(group[0], intersect=True).withColumnRenamed("v", name(group[0]))
    inner = [(a, b) for a, b in q.edges if a in group and b in group]
    sub = QueryGraph(tuple(q.labels[v] for v in group), tuple((group.index(a), group.index(b)) for a, b in inner))
    numbers = rels.base.sparkSession.createDataFrame([(q.eid(a, b), e) for e, (a, b) in enumerate(inner)], "eid int, new int")
    base = rels.long([q.eid(a, b) for a, b in inner]).join(F.broadcast(numbers), "eid").select(F.col("new").alias("eid"), "a", "b")
    found = stepwise.run(RelationSet(sub, base), density.plan(sub, {e: cards[q.eid(a, b)] for e, (a, b) in enumerate(inner)}), semantics)
    return found.select(*(F.col(name(i)).alias(name(v)) for i, v in enumerate(group)))


def run(rels: RelationSet, cards: dict[int, int], semantics: str = "hom", groups: list[list[int]] | None = None) -> DataFrame:
    """All matches: groups that share vertices or an edge with what is placed are joined to it, then other edges checked."""
    q = rels.q
    waiting = [sorted(x) for x in groups or controls.bushy(q)]
    first = waiting.pop(0)
    out, placed = part(rels, cards, first, semantics), list(first)
    done = {q.eid(a, b) for a, b in q.edges if a in first and b in first}
    while waiting:
        near = lambda x: (len(set(x) & set(placed)), sum(w in placed for v in x for w in q.adjacent[v]))
        group = max(waiting, key=near)
        waiting.remove(group)
        common = sorted(set(group) & set(placed))
        right = part(rels, cards, group, semantics)
        if not common:
            b, w = next((b, w) for w in group for b in sorted(q.adjacent[w]) if b in placed)
            out = out.join(step_relation(rels, b, w), name(b))
            done.add(q.eid(b, w))
            common = [w]
        out = out.join(right, [name(v) for v in common])
        done |= {q.eid(a, b) for a, b in q.edges if a in group and b in group}
        for w in (v for v in group if v not in placed):
            out = keep_distinct(out, q, w, placed, semantics)
            placed.append(w)
        for a, b in q.edges:
            if a in placed and b in placed and q.eid(a, b) not in done:
                out = out.join(step_relation(rels, a, b), [name(a), name(b)], "left_semi")
                done.add(q.eid(a, b))
    return out.select(*columns(q))

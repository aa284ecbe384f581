"""Relations of query edges, held as one label relation and candidate sets.

A relation after any program of tree and star reducers is its label relation with both ends restricted to key
sets, so only the key sets, which are of vertex size, are ever written; the edges stay where they are stored.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.graph.model import DataGraph
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph


@dataclass(frozen=True)
class RelationSet:
    """base (eid, a, b), a matching the lower query vertex; candidates (v) by query vertex, absent while unrestricted."""

    q: QueryGraph
    base: DataFrame
    candidates: dict[int, DataFrame] = field(default_factory=dict)
    steady: bool = False
    semijoins: int = 0
    sizes: dict[int, int] = field(default_factory=dict, compare=False, repr=False)

    def restrict(self, u: int, keys: DataFrame, cost: int = 0) -> RelationSet:
        return replace(self, candidates={**self.candidates, u: keys}, semijoins=self.semijoins + cost, sizes={})

    def _ends(self, eids: list[int], rows: DataFrame) -> DataFrame:
        """Semi-joins of the rows of the given edges with the candidate sets of both ends."""
        for side, end in (("a", 0), ("b", 1)):
            known = [(e, self.q.edges[e][end]) for e in eids if self.q.edges[e][end] in self.candidates]
            if not known:
                continue
            keys = None
            for u in sorted({u for _, u in known}):
                of_u = [e for e, w in known if w == u]
                part = self.candidates[u].select(F.explode(F.array(*map(F.lit, of_u))).alias("eid"), F.col("v").alias(side))
                keys = part if keys is None else keys.union(part)
            if len(known) < len(eids):
                free = [e for e in eids if e not in {x for x, _ in known}]
                rows = rows.where(F.col("eid").isin([e for e, _ in known])).join(keys, ["eid", side], "left_semi").select("eid", "a", "b").union(rows.where(F.col("eid").isin(free)).select("eid", "a", "b"))
            else:
                rows = rows.join(keys, ["eid", side], "left_semi").select("eid", "a", "b")
        return rows

    def long(self, eids: list[int] | None = None) -> DataFrame:
        """(eid, a, b) of the filtered relations."""
        eids = list(range(len(self.q.edges))) if eids is None else eids
        rows = self.base if len(eids) == len(self.q.edges) else self.base.where(F.col("eid").isin(eids))
        return self._ends(eids, rows)

    def relation(self, e: int, first: int | None = None) -> DataFrame:
        """(a, b) of one edge; ``first`` is the query vertex that column a shall match."""
        rows = self.base.where(F.col("eid") == e).select("a", "b")
        for side, u in zip(("a", "b"), self.q.edges[e], strict=True):
            if u in self.candidates:
                rows = rows.join(self.candidates[u].select(F.col("v").alias(side)), side, "left_semi").select("a", "b")
        return rows if first in (None, self.q.edges[e][0]) else rows.select(F.col("b").alias("a"), F.col("a").alias("b"))

    def cards(self) -> dict[int, int]:
        """Relation sizes by edge: one small aggregate to the driver, once."""
        if not self.sizes:
            found = {r["eid"]: r["n"] for r in self.long().groupBy("eid").agg(F.count("*").alias("n")).collect()}
            self.sizes.update({e: found.get(e, 0) for e in range(len(self.q.edges))})
        return dict(self.sizes)

    def keys(self, u: int, intersect: bool = False) -> DataFrame:
        """Candidates (v) of a vertex: projections of its relations, one of them or all of them.

        At the steady state a core vertex has the same projection in all its relations, and one is enough.
        """
        out = None
        if self.steady and u in split(self.q).core_vertices:
            intersect = False
        for e in self.q.incident(u)[: None if intersect else 1]:
            part = self.relation(e, u).select(F.col("a").alias("v")).distinct()
            out = part if out is None else out.join(part, "v", "left_semi")
        return out


def by_label(q: QueryGraph, g: DataGraph) -> RelationSet:
    """Label relations of all query edges in a single scan of the edges: a broadcast map from label pair to edges."""
    pairs = sorted({(q.labels[a], q.labels[b]) for a, b in q.edges})
    rows = [(q.labels[a], q.labels[b], e) for e, (a, b) in enumerate(q.edges)]
    wanted = g.spark.createDataFrame(rows, "la int, lb int, eid int")  # query-sized
    scan = g.edges.where(F.col("la").isin([x for x, _ in pairs]) & F.col("lb").isin([y for _, y in pairs]))
    return RelationSet(q, scan.join(F.broadcast(wanted), ["la", "lb"]).select("eid", F.col("src").alias("a"), F.col("dst").alias("b")))

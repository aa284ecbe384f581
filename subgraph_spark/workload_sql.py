"""DuckDB SQL of filters and matches over the stand-in graphs."""

from __future__ import annotations

from subgraph_spark.baselines import candidates
from subgraph_spark.exec.common import name as column
from subgraph_spark.graph.builders import graph_sql
from subgraph_spark.plan import density
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph
from subgraph_spark.sql.compile import compile_pattern

__all__ = ["average_sql", "cards_sql", "count_sql", "filter_sql", "graph_sql", "match_sql", "prune_sql", "staged_sql", "with_graph"]


def with_graph(name: str, sql: str) -> str:
    return f"WITH {graph_sql(name)}\n{sql}"


# ---- SQL of the filters: candidate sets as a chain of CTEs


class _Sets:
    """Candidate sets by vertex as CTE names; None while a vertex is restricted by its label alone."""

    def __init__(self, q: QueryGraph):
        self.q, self.at, self.ctes = q, {}, []

    def meet(self, u: int, others: list[int], keep: bool = False) -> None:
        q = self.q
        parts = []
        for w in others:
            sub = f"SELECT src AS v FROM edges WHERE la = {q.labels[u]} AND lb = {q.labels[w]}"
            if w in self.at:
                sub += f" AND dst IN (SELECT v FROM {self.at[w]})"
            if u in self.at:
                sub += f" AND src IN (SELECT v FROM {self.at[u]})"
            parts.append(sub)
        if keep:
            parts.append(f"SELECT v FROM {self.at[u]}")
        name = f"c{u}_{len(self.ctes)}"
        self.ctes.append(f"{name} AS MATERIALIZED ({' INTERSECT '.join(parts)})")
        self.at[u] = name

    def relations(self) -> str:
        rows = []
        for e, (a, b) in enumerate(self.q.edges):
            s = f"SELECT {e} AS eid, src AS a, dst AS b FROM edges WHERE la = {self.q.labels[a]} AND lb = {self.q.labels[b]}"
            s += f" AND src IN (SELECT v FROM {self.at[a]})" if a in self.at else ""
            s += f" AND dst IN (SELECT v FROM {self.at[b]})" if b in self.at else ""
            rows.append(s)
        return "rels AS (" + " UNION ALL ".join(rows) + ")"

    def sql(self, name: str, tail: str) -> str:
        ctes = ",\n".join([graph_sql(name), *self.ctes, self.relations()])
        return f"WITH {ctes}\n{tail}"


def filter_sql(q: QueryGraph, graph_name: str, sweeps: int, tail: str, trees: bool = True) -> str:
    """The relation filter unrolled: tree reducers, then stars along the order and back."""
    from subgraph_spark.filter.filters import filtering_order

    s, cf = _Sets(q), split(q)
    for t in cf.trees if trees else ():
        children: dict[int, list[int]] = {}
        for p, c in t.edges:
            children.setdefault(p, []).append(c)
        if len(t.edges) == 1:
            continue
        for p in [t.root, *(c for _, c in t.edges)][::-1]:
            if p in children:
                s.meet(p, children[p])
        for p, c in t.edges:
            s.meet(c, [p, *children.get(c, [])])
    along = [u for u in filtering_order(q, cf) if u in cf.core_vertices]
    for k in range(sweeps):
        for u in along if k % 2 == 0 else along[::-1]:
            s.meet(u, sorted(q.adjacent[u]))
    return s.sql(graph_name, tail)


def prune_sql(q: QueryGraph, graph_name: str, rounds: int, tail: str) -> str:
    s = _Sets(q)
    for u in range(q.n):
        s.ctes.append(f"l{u} AS (SELECT v FROM vertices WHERE label = {q.labels[u]})")
        s.at[u] = f"l{u}"
    order = [v for v, _ in candidates.spanning_tree(q)]
    for k in range(rounds):
        seq = order if k % 2 == 0 else order[::-1]
        for i, u in enumerate(seq):
            if earlier := [w for w in sorted(q.adjacent[u]) if w in seq[:i]]:
                s.meet(u, earlier, keep=True)
    return s.sql(graph_name, tail)


_CARDS = "SELECT n.eid, count(rels.eid)::BIGINT AS tuples FROM (SELECT unnest(range({m}))::INT AS eid) n LEFT JOIN rels ON rels.eid = n.eid GROUP BY n.eid"


def cards_sql(q: QueryGraph) -> str:
    return _CARDS.format(m=len(q.edges))


def match_sql(q: QueryGraph, graph_name: str, semantics: str = "hom") -> str:
    return with_graph(graph_name, compile_pattern(q, "edges", semantics))


def count_sql(q: QueryGraph, graph_name: str, semantics: str = "hom") -> str:
    return with_graph(graph_name, compile_pattern(q, "edges", semantics, "count(*)::BIGINT AS n"))


def average_sql(q: QueryGraph) -> str:
    return f"SELECT round(count(*) / {len(q.edges)}.0, 6) AS average FROM rels"


def staged_sql(q: QueryGraph, graph_name: str, semantics: str = "hom", select: str | None = None) -> str:
    """A match as a chain of materialised joins, one a vertex, for engines whose planner is lost in many self-joins."""
    order = density.plan(q).order
    ctes = [graph_sql(graph_name)]
    rel: dict[tuple[int, int], str] = {}
    for a, b in q.edges:
        for x, y in ((a, b), (b, a)):
            rel[x, y] = f"r{x}_{y}"
            ctes.append(f"r{x}_{y} AS MATERIALIZED (SELECT src, dst FROM edges WHERE la = {q.labels[x]} AND lb = {q.labels[y]})")
    first, second = order[:2]
    ctes.append(f"s1 AS MATERIALIZED (SELECT src AS u{first}, dst AS u{second} FROM {rel[first, second]}{_differ(q, second, [first], 'dst', 'src', semantics)})")
    for i in range(2, q.n):
        w, placed = order[i], list(order[:i])
        back = [b for b in placed if b in q.adjacent[w]]
        joins = [f"JOIN {rel[b, w]} e{b} ON e{b}.src = s.u{b}" + (f" AND e{b}.dst = e{back[0]}.dst" if b != back[0] else "") for b in back]
        new = f"e{back[0]}.dst"
        unlike = [f"{new} <> s.u{p}" for p in placed if semantics == "iso" and q.labels[p] == q.labels[w]]
        ctes.append(f"s{i} AS MATERIALIZED (SELECT s.*, {new} AS u{w} FROM s{i - 1} s {' '.join(joins)}{' WHERE ' + ' AND '.join(unlike) if unlike else ''})")
    columns = select or ", ".join(column(u) for u in range(q.n))
    return "WITH " + ",\n".join(ctes) + f"\nSELECT {columns} FROM s{q.n - 1}"


def _differ(q: QueryGraph, w: int, placed: list[int], new: str, old: str, semantics: str) -> str:
    return f" WHERE {new} <> {old}" if semantics == "iso" and q.labels[w] == q.labels[placed[0]] else ""

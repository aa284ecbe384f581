"""The same join with neighbour lists as sorted arrays: intersect, then explode. For short and medium lists."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec.common import columns, keep_distinct, name, step_relation
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.plan.density import JoinPlan


def lists(rels: RelationSet, b: int, w: int) -> DataFrame:
    """(b, list of w): a trie of two levels."""
    return step_relation(rels, b, w).groupBy(name(b)).agg(F.sort_array(F.collect_list(name(w))).alias(f"_l{b}"))


#: Neighbours that one array may hold; with longer lists take the stepwise join.
LONGEST = 1 << 18


def longest(rels: RelationSet) -> int:
    """The longest neighbour list of any relation in either direction."""
    rows = rels.long()
    both = rows.select("eid", F.col("a").alias("v"), F.lit(0).alias("side")).union(rows.select("eid", "b", F.lit(1)))
    return both.groupBy("eid", "v", "side").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0


def candidates(prefix: DataFrame, w: int, back: tuple[int, ...], rels: RelationSet) -> DataFrame:
    """prefix with _c, the intersection of all lists."""
    for b in back:
        prefix = prefix.join(lists(rels, b, w), name(b))
    both = reduce(F.array_intersect, (F.col(f"_l{b}") for b in back))
    return prefix.withColumn("_c", both).drop(*(f"_l{b}" for b in back))


def run(rels: RelationSet, plan: JoinPlan, semantics: str = "hom") -> DataFrame:
    q, order = rels.q, plan.order
    prefix = keep_distinct(step_relation(rels, order[0], order[1]), q, order[1], [order[0]], semantics)
    for i in range(2, q.n):
        w = order[i]
        prefix = candidates(prefix, w, plan.backward[i], rels).withColumn(name(w), F.explode("_c")).drop("_c")
        prefix = keep_distinct(prefix, q, w, list(order[:i]), semantics)
    return prefix.select(*columns(q))


def count(rels: RelationSet, plan: JoinPlan) -> DataFrame:
    """(n) homomorphisms: the last vertex is counted, not expanded."""
    q, order = rels.q, plan.order
    prefix = step_relation(rels, order[0], order[1])
    for i in range(2, q.n - 1):
        prefix = candidates(prefix, order[i], plan.backward[i], rels).withColumn(name(order[i]), F.explode("_c")).drop("_c")
    if q.n == 2:
        return prefix.agg(F.count("*").alias("n"))
    last = candidates(prefix, order[-1], plan.backward[-1], rels)
    return last.agg(F.coalesce(F.sum(F.size("_c").cast("long")), F.lit(0)).cast("long").alias("n"))

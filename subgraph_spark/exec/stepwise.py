"""Vertex-at-a-time multiway join on DataFrames: propose from the shortest list, verify with the others."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec.common import columns, keep_distinct, name, step_relation
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.plan.density import JoinPlan
from subgraph_spark.session import cut


def propose_verify(keys: DataFrame, w: int, back: tuple[int, ...], rels: RelationSet) -> DataFrame:
    """keys with a column for w in the intersection of the lists of all of ``back``.

    Every row attaches the lengths of its lists, takes the shortest one as proposer and semi-joins the others,
    so a row costs no more than its shortest list.
    """
    sides = {b: step_relation(rels, b, w) for b in back}
    for b in back:
        size = sides[b].groupBy(name(b)).agg(F.count("*").alias(f"_n{b}"))
        keys = keys.join(size, name(b))
    least = F.least(*(F.col(f"_n{b}") for b in back))
    pick = F.coalesce(*(F.when(F.col(f"_n{b}") == least, F.lit(b)) for b in back))
    value = F.coalesce(*(F.when(F.col("_by") == b, F.col(name(b))) for b in back))
    keys = keys.withColumn("_by", pick).withColumn("_key", value).drop(*(f"_n{b}" for b in back))
    lists = None
    for b in back:
        part = sides[b].select(F.lit(b).alias("_by"), F.col(name(b)).alias("_key"), name(w))
        lists = part if lists is None else lists.union(part)
    out = keys.join(lists, ["_by", "_key"]).drop("_by", "_key")
    for b in back:  # the proposer's own check passes by construction
        out = out.join(sides[b], [name(b), name(w)], "left_semi")
    return out


def extend(prefix: DataFrame, w: int, back: tuple[int, ...], rels: RelationSet, cache: bool = False, proposer: str = "row") -> DataFrame:
    """prefix with vertex w. ``cache`` computes each distinct combination of placed neighbours once."""
    if len(back) == 1:
        return prefix.join(step_relation(rels, back[0], w), name(back[0]))
    if proposer == "static":
        out = prefix.join(step_relation(rels, back[0], w), name(back[0]))
        for b in back[1:]:
            out = out.join(step_relation(rels, b, w), [name(b), name(w)], "left_semi")
        return out
    if not cache:
        return propose_verify(prefix, w, back, rels)
    on = [name(b) for b in back]
    prefix = cut(prefix)
    return prefix.join(propose_verify(prefix.select(*on).distinct(), w, back, rels), on)


def run(rels: RelationSet, plan: JoinPlan, semantics: str = "hom", cache: bool = False, proposer: str = "row", watch: Callable[[int, DataFrame], DataFrame] | None = None) -> DataFrame:
    """All matches u0..; ``watch`` sees (step, prefix) after every vertex and returns what goes on."""
    q, order = rels.q, plan.order
    watch = watch or (lambda _, df: df)
    if q.n == 1:
        raise ValueError("a query without edges has no relation; select vertices by label instead")
    prefix = watch(1, step_relation(rels, order[0], order[1]))
    prefix = keep_distinct(prefix, q, order[1], [order[0]], semantics)
    for i in range(2, q.n):
        w = order[i]
        prefix = extend(prefix, w, plan.backward[i], rels, cache, proposer)
        prefix = watch(i, keep_distinct(prefix, q, w, list(order[:i]), semantics))
    return prefix.select(*columns(q))

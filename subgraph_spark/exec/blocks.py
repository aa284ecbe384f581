"""The multiway join on compact blocks: a join on the block number, one AND per word, then bits to positions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec.common import columns, keep_distinct, name
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.layout import encode as layout
from subgraph_spark.plan.density import JoinPlan
from subgraph_spark.session import cut


def run(rels: RelationSet, plan: JoinPlan, semantics: str = "hom") -> DataFrame:
    """Matches over encoded positions, decoded at the end. Distinctness is on vertices, so iso decodes first."""
    q, order = rels.q, plan.order
    dict_ = cut(layout.dictionary(rels))
    table = cut(layout.blocks(layout.encode(rels, plan, dict_)))

    def side(b: int, w: int, i: int) -> DataFrame:
        rows = table.where(F.col("eid") == q.eid(b, w))
        return rows.select(F.col("pos").alias(name(b)), F.col("block"), F.col("bits").alias(f"_b{i}"))

    prefix = dict_.where(F.col("u") == order[0]).select(F.col("pos").alias(name(order[0])))
    for i in range(1, q.n):
        w, back = order[i], plan.backward[i]
        out = prefix.join(side(back[0], w, 0), name(back[0])).withColumn("bits", F.col("_b0")).drop("_b0")
        for j, b in enumerate(back[1:], 1):
            out = out.join(side(b, w, j), [name(b), "block"]).withColumn("bits", F.col("bits").bitwiseAND(F.col(f"_b{j}"))).drop(f"_b{j}").where("bits <> 0")
        prefix = out.withColumn(name(w), F.explode(layout.expand_bits())).drop("bits", "block")
    out = layout.decode(prefix, dict_, q)
    for i in range(1, q.n):
        out = keep_distinct(out, q, order[i], list(order[:i]), semantics)
    return out.select(*columns(q))

"""Layouts as DataFrames: trie, encoded trie with shared positions, hash table, forest index, compact blocks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.exec.common import name
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.plan.density import JoinPlan
from subgraph_spark.query.pattern import QueryGraph
from subgraph_spark.session import cut, shuffle_width


def trie(rel: DataFrame) -> DataFrame:
    """(a, nbrs) with sorted neighbours."""
    return rel.groupBy("a").agg(F.sort_array(F.collect_list("b")).alias("nbrs"))


def hash_table(rel: DataFrame) -> DataFrame:
    """(a, set): neighbours as a map for membership, for kernels and small sides."""
    return rel.groupBy("a").agg(F.map_from_entries(F.collect_list(F.struct("b", F.lit(True)))).alias("set"))


def forest_index(rel: DataFrame, max_broadcast_rows: int = 200_000) -> DataFrame:
    """The build side of a tail join: broadcast below a checked number of rows, else a shuffled hash table."""
    small = rel.limit(max_broadcast_rows + 1).count() <= max_broadcast_rows
    return rel.hint("broadcast") if small else rel.hint("shuffle_hash")


def dictionary(rels: RelationSet, vertices: list[int] | None = None) -> DataFrame:
    """(u, v, pos): dense positions from 0 by value for each query vertex, shared by all its relations.

    Ranks come from a range-partitioned sort and offsets of partitions, so no task ranks all rows.
    """
    q = rels.q
    keys = None
    for u in vertices if vertices is not None else range(q.n):
        part = rels.keys(u, intersect=True).select(F.lit(u).alias("u"), "v")
        keys = part if keys is None else keys.union(part)
    width = shuffle_width(rels.base.sparkSession)
    ordered = cut(keys.repartitionByRange(width, "u", "v").sortWithinPartitions("u", "v").withColumn("_p", F.spark_partition_id()).withColumn("_i", F.monotonically_increasing_id() % F.lit(1 << 33)))
    # one row per (partition, u): the smallest local index and the rows, then running offsets within u
    local = ordered.groupBy("u", "_p").agg(F.min("_i").alias("_first"), F.count("*").alias("_n"))
    from pyspark.sql import Window

    before = Window.partitionBy("u").orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    local = local.withColumn("_off", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    out = ordered.join(F.broadcast(local.select("u", "_p", "_first", "_off")), ["u", "_p"])  # at most width x |V(Q)| rows
    return out.select("u", "v", (F.col("_i") - F.col("_first") + F.col("_off")).cast("int").alias("pos"))


def encode(rels: RelationSet, plan: JoinPlan, dict_: DataFrame | None = None) -> DataFrame:
    """(eid, pos, nbrs) from the placed to the new vertex of each edge; keys without neighbours keep an empty list."""
    q = rels.q
    dict_ = cut(dictionary(rels)) if dict_ is None else dict_
    rank = {u: i for i, u in enumerate(plan.order)}
    out = None
    for e, (a, b) in enumerate(q.edges):
        first, second = (a, b) if rank[a] < rank[b] else (b, a)
        keys = dict_.where(F.col("u") == first).select(F.col("v").alias("a"), "pos")
        ends = dict_.where(F.col("u") == second).select(F.col("v").alias("b"), F.col("pos").alias("to"))
        pairs = rels.relation(e, first).join(ends, "b")
        # tuples whose ends left the dictionaries drop out by the joins
        rows = keys.join(pairs, "a", "left").groupBy("pos").agg(F.sort_array(F.collect_list("to")).alias("nbrs"))
        rows = rows.select(F.lit(e).alias("eid"), "pos", "nbrs")
        out = rows if out is None else out.union(rows)
    return out


def blocks(encoded: DataFrame) -> DataFrame:
    """(eid, pos, block, bits): neighbours as 64-bit words; a hub becomes many short rows, never one long array."""
    flat = encoded.select("eid", "pos", F.explode("nbrs").alias("to"))
    return flat.groupBy("eid", "pos", F.expr("CAST(to DIV 64 AS INT)").alias("block")).agg(F.bit_or(F.expr("shiftleft(1L, CAST(to % 64 AS INT))")).alias("bits"))


def expand_bits(bits: str = "bits", block: str = "block"):
    """Positions held by a block's word."""
    return F.expr(f"transform(filter(sequence(0, 63), i -> (shiftright({bits}, i) & 1L) = 1), i -> CAST({block} * 64 + i AS INT))")


def decode(matches: DataFrame, dict_: DataFrame, q: QueryGraph) -> DataFrame:
    """Vertex ids for positions in columns u0..."""
    for u in range(q.n):
        values = dict_.where(F.col("u") == u).select(F.col("pos").alias(name(u)), F.col("v").alias("_v"))
        matches = matches.join(values, name(u)).withColumn(name(u), F.col("_v")).drop("_v")
    return matches.select(*(name(u) for u in range(q.n)))


def relation_bytes(encoded: DataFrame) -> DataFrame:
    """(bytes): 4 per key and neighbour of the encoded layout."""
    return encoded.agg((F.coalesce(F.sum(F.size("nbrs").cast("long") + 1), F.lit(0)) * 4).cast("long").alias("bytes"))

"""Graph operations a user of matching needs, as DataFrame programs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.graph.model import DataGraph
from subgraph_spark.session import cut


def degree(g: DataGraph) -> DataFrame:
    return g.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree"))


def degree_histogram(g: DataGraph) -> DataFrame:
    return degree(g).groupBy("degree").agg(F.count("*").alias("vertices"))


def neighbour_labels(g: DataGraph) -> DataFrame:
    """(v, label, n): how often each label stands around a vertex."""
    return g.edges.groupBy(F.col("src").alias("v"), F.col("lb").alias("label")).agg(F.count("*").alias("n"))


def induced(g: DataGraph, keep: DataFrame) -> DataGraph:
    """The subgraph on the vertices (v) of keep."""
    e = g.edges.join(keep.select(F.col("v").alias("src")), "src", "left_semi").join(keep.select(F.col("v").alias("dst")), "dst", "left_semi")
    return DataGraph(g.vertices.join(keep.select("v"), "v", "left_semi"), e.select("src", "dst", "la", "lb"))


def kcore(g: DataGraph, k: int) -> DataFrame:
    """(v) of the k-core: rounds of dropping vertices of lower degree, lineage cut each round."""
    e = g.edges.select("src", "dst")
    before = -1
    while True:
        keep = e.groupBy("src").agg(F.count("*").alias("d")).where(F.col("d") >= k).select("src")
        e = cut(e.join(keep, "src", "left_semi").join(keep.select(F.col("src").alias("dst")), "dst", "left_semi").select("src", "dst"))
        now = e.count()
        if now == before:
            return e.select(F.col("src").alias("v")).distinct()
        before = now


def oriented(edges: DataFrame) -> DataFrame:
    """Each edge once, from the end of lower degree (ties: lower id), so no list is longer than sqrt(2E)."""
    d = edges.groupBy("src").agg(F.count("*").alias("d"))
    e = edges.select("src", "dst").join(d.withColumnRenamed("d", "ds"), "src").join(d.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst")
    return e.where("ds < dd OR (ds = dd AND src < dst)").select("src", "dst")


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c), each triangle once."""
    o = cut(oriented(edges))
    wedge = o.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(o.select(F.col("src").alias("a"), F.col("dst").alias("c")), "a")
    return wedge.join(o.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"]).select("a", "b", "c")


def triangles_per_vertex(g: DataGraph) -> DataFrame:
    t = triangles(g.edges)
    return t.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("triangles"))


def ktruss(g: DataGraph, k: int) -> DataFrame:
    """(src, dst), src < dst: edges each in at least k triangles of the result."""
    e = g.edges.select("src", "dst")
    before = -1
    while True:
        t = triangles(e)
        pair = lambda x, y: F.struct(F.least(x, y).alias("src"), F.greatest(x, y).alias("dst"))
        held = t.select(F.explode(F.array(pair("a", "b"), pair("a", "c"), pair("b", "c"))).alias("e")).groupBy("e.src", "e.dst").agg(F.count("*").alias("n"))
        keep = held.where(F.col("n") >= k).select("src", "dst")
        e = cut(keep.union(keep.select("dst", "src")))
        now = e.count()
        if now == before:
            return e.where("src < dst")
        before = now


def connected_components(g: DataGraph) -> DataFrame:
    """(v, component): the smallest vertex reachable, by minimum labels with lineage cut each round."""
    label = cut(g.vertices.select("v", F.col("v").alias("component")))
    while True:
        near = g.edges.select(F.col("src").alias("v"), "dst").join(label.select(F.col("v").alias("dst"), F.col("component").alias("c")), "dst")
        best = near.groupBy("v").agg(F.min("c").alias("c"))
        new = label.join(best, "v", "left").select("v", F.least("component", F.coalesce("c", "component")).alias("component"), F.col("component").alias("old"))
        # a label may point at another vertex's better label
        jump = label.select(F.col("v").alias("component"), F.col("component").alias("far"))
        new = cut(new.join(jump, "component", "left").select("v", F.least("component", F.coalesce("far", "component")).alias("component"), "old"))
        if new.where("component <> old").limit(1).count() == 0:
            return new.select("v", "component")
        label = new.select("v", "component")


def bfs_levels(g: DataGraph, source: int, depth: int) -> DataFrame:
    """(v, level) of vertices within depth of the source."""
    seen = g.vertices.where(F.col("v") == source).select("v", F.lit(0).alias("level"))
    for level in range(1, depth + 1):
        front = seen.where(F.col("level") == level - 1).select(F.col("v").alias("src"))
        new = g.edges.join(front, "src", "left_semi").select(F.col("dst").alias("v")).distinct().join(seen, "v", "left_anti")
        seen = cut(seen.union(new.withColumn("level", F.lit(level))))
    return seen

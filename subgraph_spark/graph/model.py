"""The data graph: labelled vertices and symmetric edges that carry both end labels."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.session import cut


@dataclass(frozen=True)
class DataGraph:
    """vertices (v, label) and edges (src, dst, la, lb), each edge in both directions, no loops, no repeats."""

    vertices: DataFrame
    edges: DataFrame
    #: Statistics of the stored graph, filled on first use.
    memo: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def spark(self):
        return self.edges.sparkSession

    def materialise(self) -> DataGraph:
        """The same graph in the shared folder, so that no later step builds it again."""
        return DataGraph(cut(self.vertices), cut(self.edges))

    def pair_counts(self) -> dict[tuple[int, int], int]:
        """Edges by label pair, the statistics of the store: one row for each pair, counted once per graph."""
        if "pairs" not in self.memo:
            self.memo["pairs"] = {(r["la"], r["lb"]): r["n"] for r in self.edges.groupBy("la", "lb").agg(F.count("*").alias("n")).collect()}
        return self.memo["pairs"]

    def relabel(self, sigma: int, seed: int = 1) -> DataGraph:
        """Labels from integer arithmetic that SQL engines agree on."""
        new = lambda v: F.expr(f"CAST((({v} * 48271 + {seed}) % 2147483647) % {sigma} AS INT)")
        return DataGraph(self.vertices.select("v", new("v").alias("label")), self.edges.select("src", "dst", new("src").alias("la"), new("dst").alias("lb")))


def normalise(edges: DataFrame, vertices: DataFrame) -> DataGraph:
    """edges (src, dst) in any state and vertices (v, label): symmetric, loop-free, distinct, labels attached.

    Edges whose end has no label are dropped with it; isolated vertices stay in ``vertices``.
    """
    both = edges.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src <> dst")
    both = both.union(both.select("dst", "src")).distinct()
    labels = vertices.select(F.col("v").cast("long").alias("v"), F.col("label").cast("int").alias("label")).dropDuplicates(["v"])
    out = both.join(labels.select(F.col("v").alias("src"), F.col("label").alias("la")), "src")
    out = out.join(labels.select(F.col("v").alias("dst"), F.col("label").alias("lb")), "dst")
    return DataGraph(labels, out.select("src", "dst", "la", "lb"))


def code_labels(vertices: DataFrame, raw: str) -> DataFrame:
    """(v, label): dense integer codes of a raw label column, whose domain is small and is ranked by itself."""
    from pyspark.sql import Window

    codes = vertices.select(raw).distinct().withColumn("label", (F.dense_rank().over(Window.orderBy(raw)) - 1).cast("int"))
    return vertices.join(F.broadcast(codes), raw).select("v", "label")

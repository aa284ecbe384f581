"""Scans and sinks: tables, edge lists, labelled-graph text, and a store partitioned by label pair."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.graph.model import DataGraph, normalise

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """(src, dst) from csv, tsv, json or white-space text; rows that do not parse are dropped."""
    schema = "src LONG, dst LONG"
    if fmt in ("csv", "tsv"):
        out = spark.read.schema(schema).option("mode", "PERMISSIVE").csv(path, sep="," if fmt == "csv" else "\t", comment="#")
    elif fmt == "json":
        out = spark.read.schema(schema).option("mode", "PERMISSIVE").json(path)
    else:
        parts = F.split(F.trim("value"), r"\s+")
        out = spark.read.text(path).where(~F.col("value").startswith("#")).select(F.try_to_number(F.get(parts, 0), F.lit("99999999999999")).cast("long").alias("src"), F.try_to_number(F.get(parts, 1), F.lit("99999999999999")).cast("long").alias("dst"))
    return out.where("src IS NOT NULL AND dst IS NOT NULL")


def graph_text(spark: SparkSession, path: str) -> DataGraph:
    """Text with lines ``v id label`` and ``e src dst``."""
    parts = spark.read.text(path).select(F.split(F.trim("value"), r"\s+").alias("p"))
    number = lambda i: F.get("p", i).cast("long")
    v = parts.where(F.get("p", F.lit(0)) == "v").select(number(F.lit(1)).alias("v"), number(F.lit(2)).alias("label"))
    e = parts.where(F.get("p", F.lit(0)) == "e").select(number(F.lit(1)).alias("src"), number(F.lit(2)).alias("dst"))
    return normalise(e, v)


def save(g: DataGraph, path: str) -> None:
    """Partitioned by label pair, rows of a source together: one query edge reads one partition."""
    g.edges.repartition("la", "lb", "src").sortWithinPartitions("src").write.mode("overwrite").partitionBy("la", "lb").parquet(f"{path}/edges")
    g.vertices.write.mode("overwrite").parquet(f"{path}/vertices")


def load(spark: SparkSession, path: str) -> DataGraph:
    edges = spark.read.parquet(f"{path}/edges").select("src", "dst", F.col("la").cast("int").alias("la"), F.col("lb").cast("int").alias("lb"))
    return DataGraph(spark.read.parquet(f"{path}/vertices"), edges)

"""Relational operators around the methods: interval and as-of joins, distributions, cubes, top-k, match clean-up."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subgraph_spark.exec.common import name
from subgraph_spark.query.pattern import QueryGraph, automorphisms


def interval_edges(events: DataFrame, seconds: int) -> DataFrame:
    """(a, b): event pairs of one user, the second at most ``seconds`` after the first.

    Events are put into bins of the interval's length; only a bin and its successor are joined, never all pairs.
    """
    t = events.select("user_id", "event_id", F.col("ts").cast("timestamp_ntz").alias("ts"))
    t = t.withColumn("bin", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (seconds * 1_000_000)))
    x = t.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.explode(F.array(F.col("bin"), F.col("bin") + 1)).alias("bin"))
    y = t.select("user_id", "bin", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    near = (F.col("a") != F.col("b")) & (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return x.join(y, ["user_id", "bin"]).where(near).select("a", "b")


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before it, by union and a running last value; no pair join."""
    l = left.select(F.lit(1).alias("_side"), by, on, *(c for c in left.columns if c not in (by, on)), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    r = right.select(F.lit(0).alias("_side"), by, on, F.col(value).alias("_v"))
    w = Window.partitionBy(by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r, allowMissingColumns=True).withColumn("_last", F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 1").select(*left.columns, F.col("_last").alias(value))


def degree_cdf(degrees: DataFrame) -> DataFrame:
    """(degree, share): share of vertices of at most that degree; the window runs over distinct degrees only."""
    h = degrees.groupBy("degree").agg(F.count("*").alias("n"))
    total = h.agg(F.sum("n").alias("total"))
    w = Window.orderBy("degree")
    return h.crossJoin(F.broadcast(total)).select("degree", F.round(F.sum("n").over(w) / F.col("total"), 6).alias("share"))


def label_cube(edges: DataFrame) -> DataFrame:
    """Edge counts by both end labels with all subtotals; -1 stands for all labels."""
    return edges.cube("la", "lb").agg(F.count("*").alias("n")).select(F.coalesce("la", F.lit(-1)).alias("la"), F.coalesce("lb", F.lit(-1)).alias("lb"), "n")


def label_rollup(edges: DataFrame) -> DataFrame:
    return edges.rollup("la", "lb").agg(F.count("*").alias("n")).select(F.coalesce("la", F.lit(-1)).alias("la"), F.coalesce("lb", F.lit(-1)).alias("lb"), "n")


def topk(df: DataFrame, by: str, k: int, tie: str) -> DataFrame:
    return df.orderBy(F.desc(by), F.asc(tie)).limit(k)


def top_per_vertex(matches: DataFrame, u: int, k: int, score: str) -> DataFrame:
    """The k best matches of each value of a query vertex."""
    w = Window.partitionBy(name(u)).orderBy(F.desc(score))
    return matches.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k).drop("_r")


def participation(matches: DataFrame, q: QueryGraph) -> DataFrame:
    """(v, n): matches that hold each vertex."""
    all_ = F.array_distinct(F.array(*(F.col(name(u)) for u in range(q.n))))
    return matches.select(F.explode(all_).alias("v")).groupBy("v").agg(F.count("*").alias("n"))


def distinct_subgraphs(matches: DataFrame, q: QueryGraph) -> DataFrame:
    """(subgraphs): isomorphic matches divided by the query's automorphisms."""
    return matches.agg(F.expr(f"count(*) DIV {automorphisms(q)}").alias("subgraphs"))


def where_vertex(matches: DataFrame, entity: DataFrame, key: str, u: int, predicate: str) -> DataFrame:
    """Matches whose vertex u belongs to an entity row that satisfies a predicate."""
    return matches.join(entity.where(predicate).select(F.col(key).alias(name(u))), name(u), "left_semi").select(*matches.columns)

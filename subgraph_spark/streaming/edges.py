"""Streaming extension: edges as they arrive, windows with late data, and matches that new edges complete."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from subgraph_spark.exec.common import columns
from subgraph_spark.filter.relations import RelationSet, by_label
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.plan.density import plan
from subgraph_spark.query.pattern import QueryGraph

EVENTS = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def edge_stream(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    """(event_id, ts, src, dst) of user-key links from a folder of event files; ts becomes a zoned timestamp for watermarks."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", max_files).parquet(path)
    return edges_of(raw)


def edges_of(events: DataFrame) -> DataFrame:
    """The same columns from a batch or a stream of events."""
    key = F.get_json_object("props", "$.k").cast("long")
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), (F.col("user_id") * 2).alias("src"), (key * 2 + 1).alias("dst")).where("src IS NOT NULL AND dst IS NOT NULL")


def windowed_counts(edges: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, n) of tumbling or sliding windows; rows later than ``late`` are dropped from a stream."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    kept = edges.withWatermark("ts", late) if edges.isStreaming else edges
    return kept.groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def session_counts(edges: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(src, start, end, n): bursts of a user's edges."""
    kept = edges.withWatermark("ts", late) if edges.isStreaming else edges
    out = kept.groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("n"))
    return out.select("src", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def new_edges(edges: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each edge once: within the watermark of a stream, or in all of a batch."""
    if not edges.isStreaming:
        return edges.dropDuplicates(["src", "dst"])
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def two_hop(left: DataFrame, right: DataFrame, seconds: int) -> DataFrame:
    """(a, via, b): two users on one key within an interval; an interval join of two streams or of two batches."""
    x = left.select(F.col("src").alias("a"), F.col("dst").alias("via"), F.col("ts").alias("tx"))
    y = right.select(F.col("src").alias("b"), F.col("dst").alias("via2"), F.col("ts").alias("ty"))
    if left.isStreaming:
        x, y = x.withWatermark("tx", "1 hour"), y.withWatermark("ty", "1 hour")
    near = (F.col("via") == F.col("via2")) & (F.col("ty") >= F.col("tx")) & (F.col("ty") <= F.col("tx") + F.expr(f"INTERVAL {seconds} SECONDS")) & (F.col("a") != F.col("b"))
    return x.join(y, near).select("a", "via", "b")


def running_degree(edges: DataFrame) -> DataFrame:
    """(src, degree): distinct neighbours so far per source, in keyed state, one row per source and batch."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0]) if state.exists else set()
        for b in batches:
            seen |= set(b["dst"].tolist())
        state.update((sorted(seen),))
        yield pd.DataFrame({"src": [key[0]], "degree": [len(seen)]})

    return edges.groupBy("src").applyInPandasWithState(update, "src LONG, degree LONG", "seen ARRAY<LONG>", "update", GroupStateTimeout.NoTimeout)


def match_delta(q: QueryGraph, old: DataGraph, new_edges_: DataFrame) -> DataFrame:
    """Homomorphisms that use a new edge, each once: for each query edge in turn, it takes new tuples, earlier
    edges take old and new, later ones old only. new_edges_ (src, dst, la, lb) is symmetric and not in old."""
    fresh = by_label(q, DataGraph(old.vertices, new_edges_)).base
    was = by_label(q, old).base
    both = was.union(fresh)
    out = None
    for e in range(len(q.edges)):
        base = fresh.where(F.col("eid") == e).union(both.where(F.col("eid") < e)).union(was.where(F.col("eid") > e))
        from subgraph_spark.exec import stepwise

        part = stepwise.run(RelationSet(q, base), plan(q), proposer="static")
        out = part if out is None else out.union(part)
    return out.select(*columns(q))


def maintain(stream: DataFrame, q: QueryGraph, start: DataGraph, label: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]):
    """A streaming query that hands each micro-batch's new matches to the sink and adds its edges to the graph."""
    from subgraph_spark.session import cut

    state = {"edges": start.edges}

    def step(batch: DataFrame, number: int) -> None:
        e = batch.select("src", "dst").distinct()
        sym = label(e.union(e.select("dst", "src")).distinct())
        fresh = cut(sym.join(state["edges"].select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "la", "lb"))
        sink(match_delta(q, DataGraph(start.vertices, state["edges"]), fresh), number)
        state["edges"] = cut(state["edges"].union(fresh))

    return stream.writeStream.foreachBatch(step)

"""Cost and accuracy measures: what is counted, over what, as DataFrames or driver numbers of query size."""

from __future__ import annotations

import time
from collections.abc import Callable
from itertools import product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from subgraph_spark.exec import stepwise
from subgraph_spark.exec.common import keep_distinct, name
from subgraph_spark.exec.kernels import Counters
from subgraph_spark.exec.local import collect_relations, enumerate_local
from subgraph_spark.filter.relations import RelationSet
from subgraph_spark.graph.model import DataGraph
from subgraph_spark.layout.encode import encode, relation_bytes
from subgraph_spark.plan.density import JoinPlan, make_plan
from subgraph_spark.query.core import split
from subgraph_spark.query.pattern import QueryGraph
from subgraph_spark.session import cut


def timed(run: Callable[[], DataFrame], limit_s: float | None = None) -> dict:
    """Wall time of a frame written to nowhere; a time limit cancels its jobs and marks the run."""
    import threading

    began = time.perf_counter()
    df = run()
    sc, status = df.sparkSession.sparkContext, "ok"
    group = f"timed-{time.time_ns()}"
    sc.setJobGroup(group, "timed run", True)
    timer = threading.Timer(limit_s, lambda: sc.cancelJobGroup(group)) if limit_s else None
    try:
        if timer:
            timer.start()
        df.write.format("noop").mode("overwrite").save()
    except Exception as e:
        if limit_s and time.perf_counter() - began >= limit_s:
            status = "time limit"
        else:
            raise e
    finally:
        if timer:
            timer.cancel()
        sc.setLocalProperty("spark.jobGroup.id", None)
    return {"ms": 1000 * (time.perf_counter() - began), "status": status}


def counted(run: Callable[[], DataFrame], limit_s: float) -> dict:
    """Rows of a frame and its status; beyond the time limit its jobs are cancelled and the run counts as unsolved."""
    import threading

    began, status, rows = time.perf_counter(), "ok", -1
    sc = SparkSession.getActiveSession().sparkContext
    sc.setJobGroup(f"counted-{time.time_ns()}", "counted run", True)
    group = sc.getLocalProperty("spark.jobGroup.id")
    timer = threading.Timer(limit_s, lambda: sc.cancelJobGroup(group))
    timer.start()
    try:
        rows = run().count()
    except Exception:
        if time.perf_counter() - began < limit_s:
            raise
        status = "time limit"
    finally:
        timer.cancel()
        sc.setLocalProperty("spark.jobGroup.id", None)
    return {"rows": rows, "ms": 1000 * (time.perf_counter() - began), "status": status}


def stage_times(q: QueryGraph, g, semantics: str = "hom", physical: str = "stepwise") -> dict[str, float]:
    """Milliseconds of filtering, ordering, encoding and enumeration; preprocessing is the first three."""
    from subgraph_spark.exec.match import Prepared, enumerate_
    from subgraph_spark.filter.filters import relation_filter
    from subgraph_spark.plan import density

    out, mark = {}, time.perf_counter()

    def lap(stage: str) -> None:
        nonlocal mark
        out[stage] = 1000 * (time.perf_counter() - mark)
        mark = time.perf_counter()

    rels = relation_filter(q, g)
    cards = rels.cards()
    lap("filtering")
    plan = density.plan(q, cards)
    lap("ordering")
    encode(rels, plan).write.format("noop").mode("overwrite").save()
    lap("encoding")
    enumerate_(Prepared(q, rels, cards, plan), physical, semantics).write.format("noop").mode("overwrite").save()
    lap("enumeration")
    out["preprocessing"] = out["filtering"] + out["ordering"] + out["encoding"]
    out["query"] = out["preprocessing"] + out["enumeration"]
    return out


def set_mean(report: DataFrame, value: str = "ms") -> DataFrame:
    """Mean over the queries of a set, by graph and technique."""
    return report.groupBy("graph", "technique").agg(F.avg(value).alias("mean"), F.count("*").alias("queries"))


def cdf(report: DataFrame, value: str, *by: str) -> DataFrame:
    """Share of rows with at most a value, within the given groups of a report."""
    return report.withColumn("share", F.round(F.cume_dist().over(Window.partitionBy(*by).orderBy(value)), 6))


def relation_cardinality(rels: RelationSet) -> DataFrame:
    """(eid, tuples) with zero rows for empty relations."""
    spark = rels.base.sparkSession
    all_edges = spark.createDataFrame([(e,) for e in range(len(rels.q.edges))], "eid int")
    found = rels.long().groupBy("eid").agg(F.count("*").alias("n"))
    return F.broadcast(all_edges).join(found, "eid", "left").select("eid", F.coalesce("n", F.lit(0)).cast("long").alias("tuples"))


def average_cardinality(rels: RelationSet) -> float:
    return sum(rels.cards().values()) / len(rels.q.edges)


def pruning_ratio(rels: RelationSet, label_only: RelationSet) -> float:
    base = average_cardinality(label_only)
    return 1 - average_cardinality(rels) / base if base else 0.0


def layout_bytes(rels: RelationSet, plan: JoinPlan) -> int:
    return relation_bytes(encode(rels, plan)).first()[0]


def step_frames(rels: RelationSet, plan: JoinPlan, semantics: str = "hom") -> list[DataFrame]:
    """Prefixes of 2.. vertices, each in the shared folder."""
    frames: list[DataFrame] = []

    def watch(_: int, df: DataFrame) -> DataFrame:
        frames.append(cut(df))
        return frames[-1]

    stepwise.run(rels, plan, semantics, watch=watch)
    return frames


def intermediates(rels: RelationSet, plan: JoinPlan, semantics: str = "hom") -> DataFrame:
    """(step, tuples): how many prefixes each step makes, the first vertex included."""
    frames = step_frames(rels, plan, semantics)
    rows = rels.keys(plan.order[0], intersect=True).select(F.lit(1).alias("step"))
    for i, f in enumerate(frames):
        rows = rows.union(f.select(F.lit(i + 2).alias("step")))
    return rows.groupBy("step").agg(F.count("*").alias("tuples"))


def intermediate_cost(rels: RelationSet, plan: JoinPlan) -> int:
    """All prefixes of an order, the cost model of cardinality-based systems, exactly."""
    return intermediates(rels, plan).agg(F.sum("tuples")).first()[0] or 0


def invalid_share(rels: RelationSet, plan: JoinPlan, semantics: str = "hom") -> DataFrame:
    """(step, tuples, invalid): prefixes that no final match contains."""
    frames = step_frames(rels, plan, semantics)
    final, out = frames[-1], None
    for i, f in enumerate(frames):
        cols = [name(u) for u in plan.order[: i + 2]]
        bad = f.join(final.select(*cols).distinct(), cols, "left_anti")
        row = f.agg(F.count("*").alias("tuples")).join(bad.agg(F.count("*").alias("invalid"))).select(F.lit(i + 2).alias("step"), "tuples", "invalid")
        out = row if out is None else out.union(row)
    return out


def intersections(rels: RelationSet, plan: JoinPlan, cache: bool) -> DataFrame:
    """(step, intersections): prefixes, or with caching distinct placed neighbours, times lists less one."""
    frames = step_frames(rels, plan)
    out = None
    for i in range(2, len(plan.order)):
        back = plan.backward[i]
        rows = frames[i - 2].select(*(name(b) for b in back))
        n = (rows.distinct() if cache else rows).agg((F.count("*") * (len(back) - 1)).cast("long").alias("intersections"))
        row = n.select(F.lit(i + 1).alias("step"), "intersections")
        out = row if out is None else out.union(row)
    return out


def failures(rels: RelationSet, plan: JoinPlan) -> DataFrame:
    """(step, empties, conflicts) under distinctness: prefixes without any extension, and extensions that repeat a vertex."""
    from subgraph_spark.exec.common import distinct_from

    frames, q, out = step_frames(rels, plan, "iso"), rels.q, None
    for i in range(2, len(plan.order)):
        w, done = plan.order[i], list(plan.order[:i])
        prefix, cols = frames[i - 2], [name(u) for u in plan.order[:i]]
        grown = stepwise.extend(prefix, w, plan.backward[i], rels)
        dead = prefix.join(grown.select(*cols).distinct(), cols, "left_anti").agg(F.count("*").alias("empties"))
        rule = distinct_from(q, w, done)
        clash = grown.where(~rule) if rule is not None else grown.limit(0)
        row = dead.join(clash.agg(F.count("*").alias("conflicts"))).select(F.lit(i + 1).alias("step"), "empties", "conflicts")
        out = row if out is None else out.union(row)
    return out


def dangling(rels: RelationSet, matches: DataFrame) -> DataFrame:
    """(eid, dangling): tuples of each relation in no match."""
    q, out = rels.q, None
    for e, (a, b) in enumerate(q.edges):
        used = matches.select(F.col(name(a)).alias("a"), F.col(name(b)).alias("b")).distinct()
        row = rels.relation(e).join(used, ["a", "b"], "left_anti").agg(F.count("*").alias("dangling")).select(F.lit(e).alias("eid"), "dangling")
        out = row if out is None else out.union(row)
    return out


def kernel_counters(rels: RelationSet, order: tuple[int, ...], **options) -> Counters:
    """Counters of one local enumeration, for relations within the broadcast budget."""
    run, found = enumerate_local(rels.q, order, collect_relations(rels), **options)
    for _ in found:
        pass
    return run.count


def semijoin_count(q: QueryGraph, sweeps: int = 2) -> dict[str, int]:
    """Semi-joins of the filter: 2(E-1) per tree, 2(d-1) per star and sweep; and their stated bounds."""
    cf = split(q)
    trees = sum(2 * (len(t.edges) - 1) for t in cf.trees)
    stars = sweeps * sum(2 * (q.degree(u) - 1) for u in cf.core_vertices)
    return {"trees": trees, "stars": stars, "tree_bound": 2 * sum(len(t.edges) for t in cf.trees), "star_bound": 4 * sweeps * len(q.edges)}


def plan_space(q: QueryGraph) -> dict[str, float]:
    """Connected core-first orders, and the utility of the density plan against the best one (small queries)."""
    from subgraph_spark.plan.controls import core_first_orders, exhaustive_utility
    from subgraph_spark.plan.density import plan

    return {"orders": sum(1 for _ in core_first_orders(q)), "utility": plan(q).utility, "best": exhaustive_utility(q).utility}


def output_bound(q: QueryGraph, cards: dict[int, int]) -> float:
    """Largest possible output: the least product of sizes over fractional edge covers.

    Optimal covers of graphs take weights 0, 1/2 and 1 only, so those are tried; for queries of up to 10 edges.
    """
    if len(q.edges) > 10:
        raise ValueError("more than 10 edges")
    best = None
    for weights in product((0.0, 0.5, 1.0), repeat=len(q.edges)):
        if all(sum(weights[e] for e in q.incident(v)) >= 1 for v in range(q.n)):
            size = 1.0
            for e, w in enumerate(weights):
                size *= max(cards[e], 0) ** w if w else 1.0
            best = size if best is None or size < best else best
    return best if best is not None else 0.0


def speedup(base_ms: float, ms: float) -> float:
    return base_ms / ms if ms else float("inf")


def unsolved(report: DataFrame) -> DataFrame:
    return report.groupBy("graph", "technique").agg(F.count_if(F.col("status") != "ok").alias("unsolved"))


def explore_frames(q: QueryGraph, g: DataGraph, candidates: RelationSet, plan: JoinPlan, semantics: str = "hom") -> list[DataFrame]:
    """Prefixes of 2.. vertices by exploration: each placed vertex is extended along the graph's own edges to
    neighbours that are candidates, and edges back to other placed vertices are looked up in the graph."""
    order, allowed, frames = plan.order, {u: candidates.keys(u, intersect=True) for u in range(q.n)}, []

    def links(b: int, w: int) -> DataFrame:
        of = g.edges.where((F.col("la") == q.labels[b]) & (F.col("lb") == q.labels[w]))
        return of.select(F.col("src").alias(name(b)), F.col("dst").alias(name(w)))

    prefix = allowed[order[0]].withColumnRenamed("v", name(order[0]))
    for i in range(1, q.n):
        w, (first, *rest) = order[i], plan.backward[i]
        prefix = prefix.join(links(first, w), name(first)).join(allowed[w].withColumnRenamed("v", name(w)), name(w), "left_semi")
        for b in rest:
            prefix = prefix.join(links(b, w), [name(b), name(w)], "left_semi")
        prefix = cut(keep_distinct(prefix, q, w, list(order[:i]), semantics))
        frames.append(prefix)
    return frames


def compare_steps(q: QueryGraph, g: DataGraph, exploration: RelationSet, join: RelationSet, order: tuple[int, ...]) -> list[int]:
    """Rows that differ at each step between exploring candidate sets and joining relations; all 0 where the input agrees.

    Exploration extends by neighbours in the graph that are candidates; the join by its relations.
    """
    plan, out = make_plan(q, order), []
    left, right = explore_frames(q, g, exploration, plan), step_frames(join, plan)
    for x, y in zip(left, right, strict=True):
        cols = sorted(x.columns)
        x, y = x.select(*cols), y.select(*cols)
        out.append(x.exceptAll(y).count() + y.exceptAll(x).count())
    return out


def spark_metrics(df: DataFrame) -> dict[str, int]:
    """Operators of the physical plan that decide cost at scale."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: text.count(k) for k in ("Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "ShuffledHashJoin", "BroadcastHashJoin", "CartesianProduct", "FlatMapGroupsInArrow", "MapInArrow", "Scan parquet")}



"""Plans, measures and experiments against SQL on the smallest tables, and what the matrix relies on."""

import numpy as np
import pytest
from conftest import SMALL, rows
from pyspark.sql import functions as F

from subgraph_spark import matrix, plan_queries
from subgraph_spark.exec import local
from subgraph_spark.exec.kernels import EncodedIndex
from subgraph_spark.exec.match import match, prepare
from subgraph_spark.filter.filters import relation_filter
from subgraph_spark.measure import experiments, measures
from subgraph_spark.query.catalogue import pattern
from subgraph_spark.streaming import edges as streaming
from subgraph_spark.workloads import graph

CHECKED = [
    "experiment_sweeps_social4", "experiment_layouts_social4", "experiment_filters_social25", "measure_average_cardinality_triangle", "measure_pruning_ratio_triangle",
    "measure_layout_bytes_triangle", "measure_output_bound_triangle", "candidates_steady_one_projection", "forest_index_tailed_triangle",
    "match_bushy_barbell", "match_iso_bushy_bowtie", "match_order_worst_house", "kernel_encoded_iso_bowtie", "bfs_levels_social25",
]


@pytest.mark.parametrize("name", sorted(plan_queries.queries()))
def test_plans_equal_sql(spark, same, name):
    same(plan_queries.queries()[name](spark, SMALL), plan_queries.oracle_sql()[name])


@pytest.mark.parametrize("name", CHECKED)
def test_matrix_equals_sql(spark, same, name):
    same(matrix.queries()[name](spark, SMALL), matrix.oracle_sql()[name])


def test_every_derived_value_has_sql():
    free = {n for n in matrix.queries() if n not in matrix.oracle_sql()}
    assert all(n.startswith(("large_", "experiment_sizes_", "experiment_plans_")) or n == "measure_speedups" for n in free)


@pytest.mark.parametrize("sweeps", [0, 1, 2, "steady"])
def test_filters_in_memory_and_distributed_agree(spark, sweeps):
    g = graph(spark, SMALL, "social4")
    for name in ("tailed_triangle", "path4", "bowtie"):
        here, there = (relation_filter(pattern(name), g, sweeps, local_bytes=b) for b in (1 << 30, 0))
        assert rows(here.long()) == rows(there.long()) and here.cards() == there.cards() and here.semijoins == there.semijoins


def test_isomorphism_runs_on_the_encoded_layout(spark):
    q = pattern("bowtie")
    p = prepare(q, graph(spark, SMALL, "social4"))
    for layout in ("encoded", "trie"):
        run, found = local.enumerate_local(q, p.plan.order, local.collect_relations(p.rels), layout=layout, semantics="iso")
        assert sorted(found) == sorted(tuple(r) for r in match(q, graph(spark, SMALL, "social4"), "iso").collect())
        assert all(isinstance(x, EncodedIndex) for x in run.index.values()) == (layout == "encoded")
        assert run.count.conflicts > 0


def test_large_queries_have_results_and_a_status(spark):
    found = experiments.large(graph(spark, SMALL, "social4").relabel(6), "social4", 12, True, count=1, limit=50)
    assert found and all(0 < r[3] <= 50 and r[4] == "ok" for r in found)


def test_a_run_beyond_its_time_is_unsolved(spark):
    slow = lambda: spark.range(0, 1 << 40, 1, 4).where(F.xxhash64("id") == 1)
    assert measures.counted(slow, 1.5)["status"] == "time limit"
    assert measures.counted(lambda: spark.range(10), 60)["rows"] == 10


def test_cells_grow_with_the_relations():
    q = pattern("triangle")
    few, many = ({e: n for e in range(3)} for n in (1000, 30_000_000))
    assert local.cells_for(q, few, (0, 1, 2)) < local.cells_for(q, many, (0, 1, 2))


def test_sessions_and_repeated_edges(spark, tmp_path):
    made = [(1, "2024-01-01 00:00:00", 7, 9), (2, "2024-01-01 00:10:00", 7, 9), (3, "2024-01-01 02:00:00", 7, 9), (4, "2024-01-01 00:05:00", 8, 9)]
    e = spark.createDataFrame(made, "event_id long, ts string, src long, dst long").withColumn("ts", F.to_timestamp("ts"))
    got = streaming.session_counts(e, "30 minutes")
    assert sorted(r["n"] for r in got.collect()) == [1, 1, 2]
    assert streaming.new_edges(e).count() == 2
    assert np.isclose(match(pattern("triangle"), graph(spark, SMALL, "social4")).count(), 454)


def test_late_rows_and_repeated_edges_of_a_stream(spark, tmp_path):
    """A row behind the watermark is in no window, and a repeated edge comes once."""
    schema = streaming.EVENTS.replace("TIMESTAMP_NTZ", "STRING")
    batches = [["10:00:00", "12:30:00"], ["12:40:00"], ["10:05:00", "12:45:00"], ["18:00:00"], ["18:01:00"]]
    for k, times in enumerate(batches):
        made = [(10 * k + i, f"2024-01-01 {t}", 1, "click", 0.0, '{"k": 3}') for i, t in enumerate(times)]
        spark.createDataFrame(made, schema).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    stream = streaming.edge_stream(spark, str(tmp_path / "events"))
    for name, frame in (("late_windows", streaming.windowed_counts(stream, "1 hour", None, "1 hour")), ("late_edges", streaming.new_edges(stream, "1 hour"))):
        run = frame.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        run.awaitTermination(120)
    counts = {r["start"].strftime("%H"): r["n"] for r in spark.table("late_windows").collect()}
    assert counts["12"] == 3 and counts["10"] == 1
    assert spark.table("late_edges").select("src", "dst").distinct().count() == 1
    assert spark.table("late_edges").count() < 7

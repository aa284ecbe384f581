"""Stand-in graphs on the given tables, each with its DuckDB SQL for checks."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.graph.model import DataGraph, normalise
from subgraph_spark.graph.sources import table

COSINE = 0.3
BLOCK = 2048


def _sharing(rows: DataFrame, group: str, member: str) -> DataFrame:
    """(src, dst) of members that share a group; groups are small by the nature of the table."""
    x = rows.select(F.col(group).alias("g"), F.col(member).alias("src")).distinct()
    return x.join(x.select("g", F.col("src").alias("dst")), "g").where("src < dst").select("src", "dst").distinct()


def _parts(spark: SparkSession, sf_dir: str, orders: Column | None, label: Column) -> DataGraph:
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    if orders is not None:
        chosen = table(spark, sf_dir, "orders").where(orders).select(F.col("o_orderkey").alias("l_orderkey"))
        items = items.join(chosen, "l_orderkey", "left_semi")
    vertices = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), label.cast("int").alias("label"))
    return normalise(_sharing(items, "l_orderkey", "l_partkey"), vertices)


_URGENT = "o_orderpriority = '1-URGENT'"
#: Order predicate and label of the graphs of parts that share an order; one text for Spark and DuckDB.
PART_GRAPHS: dict[str, tuple[str, str]] = {
    "web_like": ("o_orderpriority IN ('1-URGENT', '2-HIGH')", "p_size % 4"),
    "social4": (_URGENT, "p_size % 4"),
    "social25": (f"{_URGENT} AND o_orderstatus = 'F' AND o_orderdate >= DATE '1998-01-01'", "CAST(substr(p_brand, 7) AS INT)"),
    "citation20": (f"{_URGENT} AND o_orderstatus = 'F'", "CAST(substr(p_brand, 7) AS INT) % 20"),
    "bio44": ("1 = 1", "CASE WHEN p_size <= 40 THEN 0 ELSE 1 + p_partkey % 43 END"),
}


def part_graph(name: str) -> Callable[[SparkSession, str], DataGraph]:
    where, label = PART_GRAPHS[name]
    return lambda spark, sf_dir: _parts(spark, sf_dir, None if name == "bio44" else F.expr(where), F.expr(label))


def _part_sql(name: str) -> str:
    where, label = PART_GRAPHS[name]
    return f"""
vertices AS (SELECT p_partkey AS v, CAST({label} AS INT) AS label FROM part),
items AS (SELECT DISTINCT l_orderkey AS g, l_partkey AS p FROM lineitem
          WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE {where})),
pairs AS (SELECT DISTINCT x.p AS src, y.p AS dst FROM items x JOIN items y ON x.g = y.g AND x.p <> y.p)"""


def coauthor15(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Documents that share a trimmed line of 20 characters or more which 2 to 50 documents hold."""
    docs = table(spark, sf_dir, "documents")
    lines = docs.select(F.col("doc_id").alias("v"), F.explode(F.split("text", "\n", -1)).alias("x")).select("v", F.trim("x").alias("x"))
    lines = lines.where(F.length("x") >= 20).select("v", F.md5(F.col("x").cast("binary")).alias("x")).distinct()
    held = lines.groupBy("x").agg(F.count("*").alias("c")).where("c BETWEEN 2 AND 50").select("x")
    label = (F.substring("source", F.lit(4), F.length("source")).cast("int") % 15).alias("label")
    return normalise(_sharing(lines.join(held, "x", "left_semi"), "x", "v"), docs.select(F.col("doc_id").alias("v"), label))


_COAUTHOR_SQL = """
vertices AS (SELECT doc_id AS v, CAST(substr(source, 4) AS INT) % 15 AS label FROM documents),
lines AS (SELECT DISTINCT doc_id AS v, md5(x) AS x FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10)))) AS x FROM documents)
          WHERE length(x) >= 20),
held AS (SELECT x FROM lines GROUP BY x HAVING count(*) BETWEEN 2 AND 50),
pairs AS (SELECT DISTINCT a.v AS src, b.v AS dst FROM lines a JOIN lines b ON a.x = b.x AND a.v <> b.v WHERE a.x IN (SELECT x FROM held))"""


def lexical5(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Embedding pairs of cosine 0.3 or more, block against block; a stand-in for small vector tables only."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("v"), F.col("embedding").cast("array<double>").alias("x"), "label")
    number = rows.agg(F.max("v")).first()[0] or 0
    blocks = number // BLOCK + 1
    mine = rows.withColumn("b", F.expr(f"CAST(v DIV {BLOCK} AS INT)"))
    # block i meets each block j >= i once: rows go to the pairs their block is in
    paired = mine.select("v", "x", "b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("o"))
    paired = paired.select("v", "x", "b", F.least("b", "o").alias("p"), F.greatest("b", "o").alias("q"))

    def near(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        v, b = t.column("v").to_numpy(), t.column("b").to_numpy()
        x = np.stack([np.asarray(r, float) for r in t.column("x").to_pylist()])
        size = np.sqrt((x * x).sum(1))
        left, right = np.flatnonzero(b == key[0].as_py()), np.flatnonzero(b == key[1].as_py())
        cos = np.round((x[left] @ x[right].T) / np.outer(size[left], size[right]), 6)
        i, j = np.nonzero(cos >= COSINE)
        keep = v[left[i]] < v[right[j]] if key[0] == key[1] else np.ones(len(i), bool)
        return pa.table({"src": v[left[i]][keep], "dst": v[right[j]][keep]})

    edges = paired.groupBy("p", "q").applyInArrow(near, "src long, dst long")
    return normalise(edges, rows.select("v", F.when(F.col("label") <= 5, 0).otherwise(F.col("label") - 5).alias("label")))


_LEXICAL_SQL = f"""
vertices AS (SELECT vec_id AS v, CASE WHEN label <= 5 THEN 0 ELSE label - 5 END AS label FROM embeddings),
vecs AS (SELECT vec_id AS v, list_transform(embedding, lambda e: CAST(e AS DOUBLE)) AS x FROM embeddings),
sized AS (SELECT v, x, sqrt(list_inner_product(x, x)) AS n FROM vecs),
pairs AS (SELECT a.v AS src, b.v AS dst FROM sized a JOIN sized b ON a.v <> b.v AND round(list_inner_product(a.x, b.x) / (a.n * b.n), 6) >= {COSINE})"""

#: Entity kinds of the trade graph; vertex id = 8 * key + kind, label = kind.
KINDS = {"customer": 0, "part": 1, "supplier": 2, "nation": 3, "region": 4}


def trade(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Customers, parts, suppliers, nations and regions with the links the tables give."""
    t = lambda name: table(spark, sf_dir, name)
    of = lambda column, kind: (F.col(column).cast("long") * 8 + KINDS[kind])
    bought = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(t("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    c, p, s = of("o_custkey", "customer"), of("l_partkey", "part"), of("l_suppkey", "supplier")
    triples = bought.select(F.explode(F.array(F.struct(c.alias("src"), p.alias("dst")), F.struct(c.alias("src"), s.alias("dst")), F.struct(p.alias("src"), s.alias("dst")))).alias("e")).select("e.*").distinct()
    places = t("customer").select(of("c_custkey", "customer").alias("src"), of("c_nationkey", "nation").alias("dst"))
    places = places.union(t("supplier").select(of("s_suppkey", "supplier"), of("s_nationkey", "nation"))).union(t("nation").select(of("n_nationkey", "nation"), of("n_regionkey", "region")))
    keys = {"customer": "c_custkey", "part": "p_partkey", "supplier": "s_suppkey", "nation": "n_nationkey", "region": "r_regionkey"}
    vertices = None
    for kind, key in keys.items():
        rows = t(kind).select(of(key, kind).alias("v"), F.lit(KINDS[kind]).alias("label"))
        vertices = rows if vertices is None else vertices.union(rows)
    return normalise(triples.union(places), vertices)


_TRADE_SQL = """
vertices AS (SELECT c_custkey * 8 AS v, 0 AS label FROM customer UNION ALL SELECT p_partkey * 8 + 1, 1 FROM part
             UNION ALL SELECT s_suppkey * 8 + 2, 2 FROM supplier UNION ALL SELECT n_nationkey * 8 + 3, 3 FROM nation
             UNION ALL SELECT r_regionkey * 8 + 4, 4 FROM region),
bought AS (SELECT DISTINCT o_custkey * 8 AS c, l_partkey * 8 + 1 AS p, l_suppkey * 8 + 2 AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
one_way AS (SELECT c AS src, p AS dst FROM bought UNION SELECT c, s FROM bought UNION SELECT p, s FROM bought
            UNION SELECT c_custkey * 8, c_nationkey * 8 + 3 FROM customer UNION SELECT s_suppkey * 8 + 2, s_nationkey * 8 + 3 FROM supplier
            UNION SELECT n_nationkey * 8 + 3, n_regionkey * 8 + 4 FROM nation),
pairs AS (SELECT src, dst FROM one_way UNION SELECT dst, src FROM one_way)"""


def activity(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Users and the keys of their events; bipartite, so no triangle."""
    e = table(spark, sf_dir, "events").select((F.col("user_id") * 2).alias("src"), (F.get_json_object("props", "$.k").cast("long") * 2 + 1).alias("dst"))
    e = e.where("src IS NOT NULL AND dst IS NOT NULL").distinct()
    keys = e.select(F.col("dst").alias("v")).distinct().select("v", F.expr("CAST(1 + ((v - 1) DIV 2) % 4 AS INT)").alias("label"))
    return normalise(e, e.select(F.col("src").alias("v"), F.lit(0).alias("label")).distinct().union(keys))


_ACTIVITY_SQL = """
raw AS (SELECT DISTINCT user_id * 2 AS src, CAST(json_extract(props, '$.k') AS BIGINT) * 2 + 1 AS dst FROM events
        WHERE user_id IS NOT NULL AND json_extract(props, '$.k') IS NOT NULL),
vertices AS (SELECT DISTINCT src AS v, 0 AS label FROM raw UNION ALL SELECT DISTINCT dst, CAST(1 + ((dst - 1) // 2) % 4 AS INT) FROM raw),
pairs AS (SELECT src, dst FROM raw UNION SELECT dst, src FROM raw)"""


def site(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Pages and hosts; a host's id is negative, from its md5 (60 bits)."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    number = -(F.conv(F.substring(F.md5(host.cast("binary")), 1, 15), 16, 10).cast("long") + 1)
    e = table(spark, sf_dir, "pages").select(F.col("page_id").alias("src"), number.alias("dst"))
    pages = e.select(F.col("src").alias("v"), F.lit(0).alias("label")).distinct()
    return normalise(e, pages.union(e.select("dst", F.lit(1)).distinct()))


_SITE_SQL = """
raw AS (SELECT DISTINCT page_id AS src, -(CAST('0x' || substr(md5(regexp_extract(url, '^[a-z]+://([^/]+)', 1)), 1, 15) AS BIGINT) + 1) AS dst FROM pages),
vertices AS (SELECT DISTINCT src AS v, 0 AS label FROM raw UNION ALL SELECT DISTINCT dst, 1 FROM raw),
pairs AS (SELECT src, dst FROM raw UNION SELECT dst, src FROM raw)"""


def dialogue(spark: SparkSession, sf_dir: str) -> DataGraph:
    """A vertex per turn (4096 * conversation + turn), edges between consecutive turns, label by role."""
    t = table(spark, sf_dir, "conversations").where("conv_id IS NOT NULL AND turn IS NOT NULL")
    v = t.select((F.col("conv_id") * 4096 + F.col("turn")).alias("v"), F.when(F.col("role") == "user", 0).otherwise(1).alias("label"))
    ids = v.select("v").distinct()
    e = ids.select(F.col("v").alias("src")).withColumn("dst", F.col("src") + 1).join(ids.select(F.col("v").alias("dst")), "dst", "left_semi")
    return normalise(e.where(F.expr("src DIV 4096 = dst DIV 4096")), v.groupBy("v").agg(F.min("label").alias("label")))


_DIALOGUE_SQL = """
turns AS (SELECT conv_id * 4096 + turn AS v, min(CASE WHEN role = 'user' THEN 0 ELSE 1 END) AS label FROM conversations
          WHERE conv_id IS NOT NULL AND turn IS NOT NULL GROUP BY 1),
vertices AS (SELECT v, label FROM turns),
raw AS (SELECT a.v AS src, b.v AS dst FROM turns a JOIN turns b ON b.v = a.v + 1 AND a.v // 4096 = b.v // 4096),
pairs AS (SELECT src, dst FROM raw UNION SELECT dst, src FROM raw)"""

GRAPHS: dict[str, Callable[[SparkSession, str], DataGraph]] = {name: part_graph(name) for name in PART_GRAPHS} | {
    "coauthor15": coauthor15, "lexical5": lexical5, "trade": trade, "activity": activity, "site": site, "dialogue": dialogue,
}
_SQL = {name: _part_sql(name) for name in PART_GRAPHS} | {
    "coauthor15": _COAUTHOR_SQL, "lexical5": _LEXICAL_SQL, "trade": _TRADE_SQL, "activity": _ACTIVITY_SQL, "site": _SITE_SQL, "dialogue": _DIALOGUE_SQL,
}


def graph_sql(name: str) -> str:
    """CTE list that ends with edges(src, dst, la, lb); goes after WITH."""
    return _SQL[name].strip() + """,
edges AS (SELECT src, dst, CAST(x.label AS INT) AS la, CAST(y.label AS INT) AS lb FROM pairs JOIN vertices x ON x.v = src JOIN vertices y ON y.v = dst)"""


def build(spark: SparkSession, sf_dir: str, name: str) -> DataGraph:
    return GRAPHS[name](spark, sf_dir)

"""Training-data pipeline over ``documents``: each stage works on what its predecessor kept.

Stages take (spark, docs, sf_dir); each result is written as Parquet and read again as the next one's docs.
All stages but the last return the columns of documents; the last returns one row per packed piece.

Defined results: null or letterless texts go in the first stage; rows with a null id pass the near-duplicate stage;
of repeated rows, with equal ids and texts, one is kept; an empty table passes through all stages.
"""

from __future__ import annotations

import uuid

from subgraph_spark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgraph_spark.llm import language_id, near_dedup, packing, secret_scan, suffix_dedup
from subgraph_spark.session import checkpoint_root, cut, ship


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents whose language the classifier rejects."""
    ship(spark)
    model = language_id.fit(docs.where(language_id.held_out(F.col("doc_id")) == F.lit(False)))
    return language_id.keep_accepted(docs, model)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row, one with the smallest id, of each group of near duplicates, and all rows with a null id."""
    ship(spark)
    named = docs.where(F.col("doc_id").isNotNull())
    if named.groupBy("doc_id").count().where("count > 1").isEmpty():
        best = near_dedup.classes(named, unique=True).where("kept").select("doc_id")
        kept = named.join(best, "doc_id", "left_semi")
    else:
        # ids do not tell rows apart: the rows are numbered, and written down so that the numbers stay
        numbered = cut(named.withColumn("_row", F.monotonically_increasing_id()))
        of_row = near_dedup.classes(numbered, "_row", unique=True).join(numbered.select("_row", "doc_id"), "_row")
        best = of_row.groupBy("component_id").agg(F.min(F.struct("doc_id", "_row")).alias("m")).select("m._row")
        kept = numbered.join(best, "_row", "left_semi")
    return kept.select(docs.columns).unionByName(docs.where(F.col("doc_id").isNull()))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes byte strings of 200 or more that occur elsewhere; n_chars follows the new text."""
    ship(spark)
    out = suffix_dedup.strip(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets by a mark; n_chars follows the new text."""
    out = secret_scan.redact(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the token pieces of all documents into sequences of 2048."""
    ship(spark)
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language),
    ("minhash_near_dedup", near_duplicates),
    ("suffix_array_dedup", repeated_passages),
    ("secret_scan", secrets),
    ("best_fit_packing", pack),
]

#: Trained and iterative stages are beyond SQL; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again."""
    folder = f"{checkpoint_root(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{number}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs

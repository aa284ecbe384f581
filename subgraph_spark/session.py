"""Session helpers that work with the session as given: nothing fixed at start is ever changed."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession


def checkpoint_root(spark: SparkSession) -> str:
    """The shared folder for cut lineage: spark.checkpoint.dir where set, else one made for local tests."""
    jvm_dir = spark.sparkContext.getCheckpointDir()
    if jvm_dir:
        return jvm_dir
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root is None:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = os.path.join(tempfile.gettempdir(), "checkpoints", uuid.uuid4().hex)
    spark.sparkContext.setCheckpointDir(root)
    return spark.sparkContext.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise a frame in the shared folder and cut its lineage (reliable checkpoint)."""
    checkpoint_root(df.sparkSession)
    return df.checkpoint(eager=True)


def _folder(path: str):
    sc = SparkSession.getActiveSession().sparkContext
    found = sc._jvm.org.apache.hadoop.fs.Path(path)
    return found.getFileSystem(sc._jsc.hadoopConfiguration()), found


def stored(df: DataFrame, files: int | None = None, codec: str | None = None) -> DataFrame:
    """Write a frame as a table in the shared folder and read it again: lineage is cut and columns can be pruned.

    Unlike a checkpoint the table is compressed, and ``discard`` frees it as soon as nothing needs it. ``files``
    gathers a frame of known small size in so many files, after it was computed by as many tasks as it takes.
    """
    df = df if files is None else df.repartition(files)
    path = f"{checkpoint_root(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    (df.write if codec is None else df.write.option("compression", codec)).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete stored tables that nothing will read any more; other frames are left alone."""
    for df in frames:
        if path := getattr(df, "_stored_at", None):
            fs, found = _folder(path)
            fs.delete(found, True)


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Bytes of an Arrow batch for Python workers, so that long texts do not add up to large batches.
BATCH_BYTES = 4 << 20


def ship(spark: SparkSession) -> SparkSession:
    """Sends this package to the Python workers once per context, wherever they run, and bounds their batches."""
    sc = spark.sparkContext
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    if getattr(sc, "_subgraph_shipped", False):
        return spark
    package = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp()
    target = os.path.join(folder, "subgraph_spark_package.zip")
    with zipfile.ZipFile(target, "w") as z:
        for at, _, names in os.walk(package):
            for name in names:
                if name.endswith(".py"):
                    path = os.path.join(at, name)
                    z.write(path, os.path.relpath(path, os.path.dirname(package)))
    sc.addPyFile(target)
    sc._subgraph_shipped = True
    return spark

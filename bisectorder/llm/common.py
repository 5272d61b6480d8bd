"""Helpers shared by the corpus operators."""

from __future__ import annotations

import gc
import os
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Read one of the given tables through Spark's own reader."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_root(spark: SparkSession) -> str:
    """Folder that the driver and all executors share.

    Taken from ``spark.checkpoint.dir``; where that is unset, a temporary folder
    serves, but only for a local master, whose threads share one machine.
    """
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    current = sc._jsc.sc().getCheckpointDir()
    if root:
        if not current.isDefined():
            sc.setCheckpointDir(root)
        return root.rstrip("/")
    if current.isDefined():
        return current.get().rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    made = tempfile.mkdtemp(prefix="corpus-")
    sc.setCheckpointDir(f"file://{made}")
    return f"file://{made}"


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh path below the shared folder."""
    return os.path.join(checkpoint_root(spark), f"{label}-{uuid.uuid4().hex}")


def release(spark: SparkSession) -> None:
    """Let Spark's context cleaner remove what ended jobs have shuffled: it acts on plans that the driver's
    JVM has collected, which a driver with little to do would put off until disks are full."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    time.sleep(0.2)  # what the first collection lets go of holds further objects
    spark.sparkContext._jvm.System.gc()


def through_table(df: DataFrame, label: str) -> DataFrame:
    """Write a frame once to the shared folder and read it back: a cut in lineage
    that survives the loss of any executor.  What was shuffled for it goes when it is written."""
    spark = df.sparkSession
    path = shared_path(spark, label)
    df.write.option("compression", "zstd").parquet(path)
    release(spark)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_at = path
    return out


def forget(df: DataFrame) -> None:
    """Delete a table made by :func:`through_table` that nothing reads any more."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df.written_at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def free_name(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of ``df`` has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def documents_of(docs: DataFrame) -> DataFrame:
    """``doc_id`` and ``text`` alone; a null text counts as empty."""
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))

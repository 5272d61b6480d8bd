"""Session defaults and the shared folder used to cut lineage."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Settings that suit the iterative passes; all can be set on a running session.
RUNTIME_CONF = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    # a chain count -> join -> sum on one key keeps its partitioning
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
}


def build(app: str = "bisectorder", master: str = "local[8]", partitions: int = 8) -> SparkSession:
    spark = SparkSession.builder.appName(app).master(master).config("spark.sql.shuffle.partitions", str(partitions)).config("spark.ui.enabled", "false").getOrCreate()
    for k, v in RUNTIME_CONF.items():
        spark.conf.set(k, v)
    return spark


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where that is unset, a temporary folder, for a local master only."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    made = "file://" + tempfile.mkdtemp(prefix="bisect-")
    spark.sparkContext.setCheckpointDir(made)
    return made


def materialise(df: DataFrame, label: str = "state") -> DataFrame:
    """Write once to the shared folder and read back, so that later plans start from files."""
    spark = df.sparkSession
    path = os.path.join(shared_folder(spark), f"{label}-{uuid.uuid4().hex}")
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)

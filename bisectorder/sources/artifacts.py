"""Artefact tables, sinks, and rewriting a corpus in a new order."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def sink(df: DataFrame, fmt: str, path: str, partition_by: list[str] | None = None) -> None:
    """Write as parquet, orc, json or csv, or to nowhere (``noop``)."""
    w = df.write.mode("overwrite").format(fmt)
    (w.partitionBy(*partition_by) if partition_by else w).save(None if fmt == "noop" else path)


def load_artifact(spark: SparkSession, path: str, schema: str, fmt: str = "parquet") -> DataFrame:
    """Read with a fixed schema."""
    return spark.read.schema(schema).format(fmt).load(path)


def rewrite_sorted(df: DataFrame, key: str, ordering: DataFrame, path: str) -> None:
    """Store rows in the order of their new numbers: range-partitioned, sorted within files."""
    moved = ordering.withColumnRenamed("node", "__node")
    placed = df.join(moved, df[key] == moved["__node"]).drop("__node")
    placed.repartitionByRange("pos").sortWithinPartitions("pos").write.mode("overwrite").parquet(path)

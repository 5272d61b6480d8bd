"""Edge lists as text: one pair a line, comments skipped."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_edges(spark: SparkSession, path: str, sep: str = "\t", types: str = "node BIGINT, feature BIGINT", comment: str = "#") -> DataFrame:
    return spark.read.schema(types).option("sep", sep).option("comment", comment).option("mode", "DROPMALFORMED").csv(path)


def write_edges(pairs: DataFrame, path: str, sep: str = "\t") -> None:
    pairs.write.mode("overwrite").option("sep", sep).csv(path)

"""Streams of incidences: de-duplication, windowed activity, running degrees, placing new nodes, drift."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import schemas
from ..operators.gains import feature_biases
from ..operators.level_pass import count_sides, with_halves
from ..operators.measures import loggap
from ..session import shared_folder


def stream_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream, with a time column that watermarks accept."""
    src = spark.readStream.schema(schemas.EVENTS).option("pathGlobFilter", "events.parquet*").option("recursiveFileLookup", "true").parquet(sf_dir)
    return src.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_incidences(events: DataFrame) -> DataFrame:
    """(node: hour, feature: user, ts)."""
    return events.select(F.floor(F.unix_seconds("ts") / 3600).alias("node"), F.col("user_id").alias("feature"), "ts")


def dedup_stream(incidences: DataFrame, late: str = "1 hour") -> DataFrame:
    """First occurrence of each pair; state is dropped once the watermark has passed."""
    return incidences.withWatermark("ts", late).dropDuplicatesWithinWatermark(["node", "feature"])


def windowed_incidences(events: DataFrame, kind: str, late: str = "1 hour") -> DataFrame:
    """Events and value per tumbling day, sliding six hours, or session of half an hour and user."""
    marked = events.withWatermark("ts", late)
    if kind == "tumbling":
        return marked.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("events"))
    if kind == "sliding":
        return marked.groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("events"))
    return marked.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events"))


def running_degrees(incidences: DataFrame) -> DataFrame:
    """Incidences per feature so far (update mode)."""
    return incidences.groupBy("feature").agg(F.count(F.lit(1)).alias("df"))


def run_to_table(df: DataFrame, mode: str = "append") -> DataFrame:
    """Drive a stream over all that is there now; the result as a batch frame.

    Append mode goes through files in the shared folder; other modes keep the last batch's state in memory.
    """
    spark = df.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.outputMode("append").format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{folder}/out")
    name = f"t_{uuid.uuid4().hex}"
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def late_rows(query) -> int:
    """Rows that came after the watermark, from the query's progress."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def section_stats(incidence: DataFrame, ordering: DataFrame, total: int, levels: int) -> DataFrame:
    """Biases of every section down to a level, kept to place later nodes: (level, lo, n, feature, bias)."""
    from ..operators.engine import sections_at

    out = None
    for level in range(1, levels + 1):
        state = sections_at(ordering, total, level)
        halves = with_halves(state)
        stats = feature_biases(count_sides(incidence, halves), "face")
        part = stats.select(F.lit(level).alias("level"), "lo", (F.col("n1") + F.col("n2")).alias("n"), "feature", F.coalesce("l2r", "r2l").alias("bias"))
        out = part if out is None else out.unionByName(part)
    return out


def place_new_nodes(batch: DataFrame, stats: DataFrame, total: int, levels: int) -> DataFrame:
    """Leaf section of each new node: descend the frozen tree by the sum of its features' pulls.

    ``batch(node, feature)``.  Positive sums go right; ties go left.
    """
    at = batch.select("node").distinct().select("node", F.lit(0).cast("long").alias("lo"), F.lit(total).cast("long").alias("n"))
    for level in range(1, levels + 1):
        own = stats.where(F.col("level") == level).select("lo", "feature", "bias")
        pull = batch.join(at, "node").join(own, ["lo", "feature"]).groupBy("node").agg(F.sum("bias").alias("pull"))
        at = at.join(pull, "node", "left").select(
            "node",
            F.when(F.coalesce("pull", F.lit(0)) > 0, F.col("lo") + F.expr("n div 2")).otherwise(F.col("lo")).alias("lo"),
            F.when(F.coalesce("pull", F.lit(0)) > 0, F.col("n") - F.expr("n div 2")).otherwise(F.expr("n div 2")).alias("n"),
        )
    return at


def loggap_monitor(stream: DataFrame, graph, ordering: DataFrame, limit: float, report) -> object:
    """Start a query that measures loggap with each batch's incidences added and reports when it exceeds ``limit``."""
    from ..operators.graph import BipartiteGraph

    def measure(batch: DataFrame, number: int) -> None:
        known = batch.join(ordering, "node", "left_semi").select("node", "feature", F.lit(1).alias("tf"))
        both = graph.incidence.select("node", "feature", "tf").unionByName(known).dropDuplicates(["node", "feature"])
        value = loggap(BipartiteGraph(both, graph.nodes), ordering).first()["loggap"]
        report(number, value, value is not None and value > limit)

    folder = f"{shared_folder(stream.sparkSession)}/monitor-{uuid.uuid4().hex}"
    return stream.writeStream.foreachBatch(measure).option("checkpointLocation", folder).trigger(availableNow=True).start()

"""Connected components of a link table, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, through_table


def _settled(rows: DataFrame) -> bool:
    """Whether links (a, b) are stars: every a has one b, and no b is an a."""
    per = rows.groupBy("a").agg(F.count(F.lit(1)).alias("n"))
    if per.where("n > 1").limit(1).count():
        return False
    return not rows.join(rows.select(F.col("a").alias("x")), F.col("b") == F.col("x"), "left_semi").limit(1).count()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges(a, b)``: root is the least node of its component.

    Each round replaces links by links to the least neighbour, which keeps components and
    halves their depth; a hub's links are joined back, never gathered in one row.
    """
    rows = edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    rows = through_table(rows, "links")
    for _ in range(max_rounds):
        if _settled(rows):
            break
        both = rows.select("a", "b").unionAll(rows.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where((F.col("b") > F.col("a")) & (F.col("b") != F.col("m"))).select(F.col("b").alias("a"), F.col("m").alias("b"))
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct(F.col("b").alias("x"), F.col("m").alias("y")), F.struct(F.col("a").alias("x"), F.col("m").alias("y")))).alias("e"))
        shorter = through_table(small.select(F.col("e.x").alias("a"), F.col("e.y").alias("b")).where("a <> b").distinct(), "links")
        forget(rows)
        rows = shorter
    else:
        raise RuntimeError("components did not settle")
    roots = rows.select("b").distinct().select(F.col("b").alias("node"), F.col("b").alias("root"))
    return rows.select(F.col("a").alias("node"), F.col("b").alias("root")).unionAll(roots)

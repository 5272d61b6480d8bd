"""Joins whose keys may hold a large share of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def hot_keys(df: DataFrame, key: str, share: float) -> DataFrame:
    """(key, n) of the keys with more than ``share`` of all rows; fewer than 1 / share of them."""
    counts = df.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("__n"))
    total = df.agg(F.count(F.lit(1)).alias("__total"))
    return counts.crossJoin(F.broadcast(total)).where(F.col("__n") > F.col("__total") * share).select(key, F.col("__n").alias("n"))  # total: one row


def salted_join(large: DataFrame, small: DataFrame, key: str, salt_by: list[str], salts: int = 16, share: float = 0.01, how: str = "inner") -> DataFrame:
    """``large`` joined to ``small`` on ``key``, "inner" or "left", hot keys spread over ``salts`` tasks each.

    Rows of a hot key take a salt from the hash of their ``salt_by`` columns, so that a task that runs again
    sends them where they went before; the rows of ``small`` with that key are copied once a salt.  Other keys
    have one salt.  Rows of ``large`` without a key match nothing and are spread as well.
    """
    if how not in ("inner", "left"):
        raise ValueError("how: inner or left")
    hot = F.broadcast(hot_keys(large, key, share).select(key, F.lit(salts).alias("__salts")))
    drawn = F.pmod(F.xxhash64(*salt_by), F.lit(salts)).cast("int")
    spread = large.join(hot, key, "left").withColumn("__salt", F.when(F.col("__salts").isNotNull() | F.col(key).isNull(), drawn).otherwise(0)).drop("__salts")
    copies = small.join(hot, key, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.coalesce("__salts", F.lit(1)) - 1))).drop("__salts")
    return spread.join(copies, [key, "__salt"], how).drop("__salt")

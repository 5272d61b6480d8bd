"""Uniform random sharding with exact shard sizes (hypergeometric communication matrix).

How many rows each partition sends to each destination is drawn exactly: rows of the
matrix sum to the partitions' sizes, columns to the destinations' sizes, and the
whole matrix follows the multivariate hypergeometric law, as if all rows were shuffled at
once.  Every task permutes its rows, deals them out by its own row of the matrix,
and each destination permutes what it got: together a uniform permutation.

The matrix is never held whole.  Halving the list of partitions again and again gives a
tree; the counts of a left half are one hypergeometric draw, seeded by the node,
so a task derives its row in O(log partitions) draws.  A shard is dealt out as
buckets of bounded, exactly known size, so no task holds a shard, and a bucket's first
slot is known beforehand.

Defined results: law ``rows`` (counts at most one apart); every row is placed,
repeated rows and rows with nulls too; null text has size 1 and crc of no bytes; an
empty table gives an empty result; other columns can travel along (``carry``).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpoint_root

#: Rows of a bucket, until there are MAX_BUCKETS of them; with more rows buckets grow, so that a task's row of the
#: matrix stays short (3e10 documents give buckets of 2 million narrow rows).
BUCKET_ROWS, MAX_BUCKETS = 4096, 16_384
#: Fixed value: the generator's hypergeometric draws take sums below this.
LARGEST_DRAW = 10**9


def destination_sizes(total: int, shards: int, bucket_rows: int = BUCKET_ROWS) -> list[tuple[int, int, int]]:
    """(shard, first slot, rows) of each bucket; shards differ by at most one row."""
    out = []
    for s in range(shards):
        size = total // shards + (s < total % shards)
        parts = max(1, -(-size // bucket_rows))
        at = 0
        for b in range(parts):
            n = size // parts + (b < size % parts)
            out.append((s, at, n))
            at += n
    return out


def drawn(rng: np.random.Generator, columns: np.ndarray, take: int) -> np.ndarray:
    """How many of ``take`` rows fall into each column: a multivariate hypergeometric draw of any size.

    Columns that hold more rows together than the generator takes at once are halved, and one draw of two
    colours tells how many rows go to either half.
    """
    out = np.zeros(len(columns), np.int64)
    stack = [(0, len(columns), int(take))]
    before = np.concatenate([[0], np.cumsum(columns)])
    while stack:
        lo, hi, n = stack.pop()
        if hi - lo == 1:
            out[lo] = n
        elif int(before[hi] - before[lo]) < LARGEST_DRAW:
            out[lo:hi] = rng.multivariate_hypergeometric(columns[lo:hi], n, method="marginals")
        else:
            mid = (lo + hi) // 2
            left = two_colours(rng, int(before[mid] - before[lo]), int(before[hi] - before[mid]), n)
            stack += [(lo, mid, left), (mid, hi, n - left)]
    return out


def two_colours(rng: np.random.Generator, good: int, bad: int, take: int) -> int:
    """Number of good ones among ``take`` drawn of good + bad without replacement.

    The generator's limit is passed by inversion: probabilities of neighbouring counts have a simple ratio,
    so from the most probable count outwards they add up until the uniform number is reached.
    """
    if good < LARGEST_DRAW and bad < LARGEST_DRAW and take < LARGEST_DRAW:
        return int(rng.hypergeometric(good, bad, take))
    lo, hi = max(0, take - bad), min(take, good)
    mode = min(hi, max(lo, (take + 1) * (good + 1) // (good + bad + 2)))
    # twelve deviations either side hold all but about 1e-32 of the mass
    spread = math.sqrt(max(1.0, take * (good / (good + bad)) * (bad / (good + bad)) * (good + bad - take) / max(1, good + bad - 1)))
    lo, hi = max(lo, mode - int(12 * spread) - 2), min(hi, mode + int(12 * spread) + 2)
    ratio = lambda k: ((good - k) / (k + 1.0)) * ((take - k) / (bad - take + k + 1.0))  # noqa: E731 - of the chances of k + 1 and k
    right = np.cumprod(ratio(np.arange(mode, hi, dtype=np.float64)))
    left = np.cumprod(1.0 / ratio(np.arange(mode - 1, lo - 1, -1, dtype=np.float64)))
    chance = np.concatenate([left[::-1], [1.0], right])
    total = np.cumsum(chance)
    return lo + int(np.searchsorted(total, rng.random() * total[-1], side="right").clip(0, len(total) - 1))


def matrix_row(sizes: list[int], columns: np.ndarray, index: int, seed: int) -> np.ndarray:
    """Row ``index`` of the communication matrix, derived alone.

    ``columns`` are the destinations' sizes; ``sizes`` those of the partitions.
    """
    before = np.concatenate([[0], np.cumsum(sizes)])
    lo, hi, left = 0, len(sizes), columns.astype(np.int64)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        rng = np.random.default_rng([seed, lo, hi])
        first = drawn(rng, left, int(before[mid] - before[lo]))
        lo, hi, left = (lo, mid, first) if index < mid else (mid, hi, left - first)
    return left


def shuffle_into_shards(df: DataFrame, shards: int, seed: int = 0, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """All columns of ``df`` plus ``shard`` (int) and ``slot`` (long, gapless from 0 in a shard)."""
    from pyspark.sql.types import IntegerType, LongType, StructType

    spark = df.sparkSession
    checkpoint_root(spark)
    names = df.columns
    fixed = df.checkpoint(eager=True)  # partitions and their row order must not change between the two passes
    counted = fixed.select(F.spark_partition_id().alias("p")).groupBy("p").count().collect()
    of = {r["p"]: r["count"] for r in counted}
    sizes = [of[p] for p in sorted(of)]
    rank_of = {p: i for i, p in enumerate(sorted(of))}
    total = sum(sizes)
    plan = destination_sizes(total, shards, max(bucket_rows, -(-total // MAX_BUCKETS)))
    columns = np.array([n for _, _, n in plan], dtype=np.int64)
    shared = spark.sparkContext.broadcast((rank_of, sizes, columns, plan))

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ranks, all_sizes, cols, places = shared.value
        wanted, at, me = None, 0, -1
        for pdf in batches:
            if not len(pdf):
                continue
            if wanted is None:
                me = ranks[int(pdf["__part"].iloc[0])]
                row = matrix_row(all_sizes, cols, me, seed)
                wanted = np.repeat(np.arange(len(cols), dtype=np.int32), row)
                np.random.default_rng([seed, 1, me]).shuffle(wanted)
            n = len(pdf)
            pdf = pdf.drop(columns="__part")
            pdf["__bucket"] = wanted[at : at + n]
            spot = [places[b] for b in wanted[at : at + n]]
            pdf["__shard"] = np.array([s for s, _, _ in spot], np.int32)
            pdf["__first"] = np.array([f for _, f, _ in spot], np.int64)
            pdf["__from"] = np.int32(me)
            pdf["__rank"] = np.arange(at, at + n, dtype=np.int64)
            at += n
            yield pdf

    schema = StructType([*df.schema.fields]).add("__bucket", IntegerType()).add("__shard", IntegerType()).add("__first", LongType()).add("__from", IntegerType()).add("__rank", LongType())
    dealt = fixed.withColumn("__part", F.spark_partition_id()).mapInPandas(deal, schema)
    # a bucket's rows meet here; the order within is a second permutation, by keys that depend on the row's origin only
    w = Window.partitionBy("__bucket").orderBy(F.xxhash64(F.lit(seed), "__from", "__rank"), "__from", "__rank")
    placed = dealt.withColumn("__k", F.row_number().over(w) - 1)
    return placed.select(*names, F.col("__shard").alias("shard"), (F.col("__first") + F.col("__k")).cast("long").alias("slot"))


def shard_documents(docs: DataFrame, shards: int = 8, seed: int = 0, carry: tuple[str, ...] = ()) -> DataFrame:
    """Digest of every document's place; ``carry`` names further columns that travel along."""
    raw = F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8")
    narrow = docs.select(
        "doc_id", (F.octet_length(F.coalesce(F.col("text"), F.lit(""))) + 1).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"), *carry
    )
    return shuffle_into_shards(narrow, shards, seed).select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), *carry
    )

"""Interval self-join that counts the meetings of every pair of users.

Users are dealt into blocks.  A pair of blocks is a cell: one task gets the events of both, counts the pairs of
events in a matrix of the cell's users, and passes on final rows.  What is shuffled is events, once a block, and
never pairs, whose number grows with the square of the events in an interval.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Users of a block, about: a cell's matrix has the square of that.
BLOCK = 4096
#: Blocks at least, so that cells outnumber slots.
MIN_BLOCKS = 8
#: Pairs of events that are held at once.
PAIRS = 4_000_000


def count_cell(u: np.ndarray, tu: np.ndarray, v: np.ndarray, tv: np.ndarray, nu: int, nv: int, width: int) -> np.ndarray:
    """(nu, nv) matrix: pairs of events of numbered users u and v that lie ``width`` apart at most."""
    by = np.argsort(tv, kind="stable")
    v, tv = v[by], tv[by]
    begin, end = np.searchsorted(tv, tu - width, "left"), np.searchsorted(tv, tu + width, "right")
    ends = np.cumsum(end - begin)
    out = np.zeros(nu * nv, np.int64)
    a = done = 0
    while a < len(u):
        b = max(a + 1, int(np.searchsorted(ends, done + PAIRS, "right")))
        n = end[a:b] - begin[a:b]
        at = np.repeat(begin[a:b] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        code = np.repeat(u[a:b] * nv, n) + v[at]
        if len(code) * 8 > len(out):
            out += np.bincount(code, minlength=len(out))
        else:
            np.add.at(out, code, 1)
        a, done = b, int(ends[b - 1])
    return out.reshape(nu, nv)


def _work(width: int):
    def finish(cell: list):
        x, y, user, t = (np.concatenate(c) for c in zip(*cell, strict=True))
        own = x <= y  # of the block with the smaller number
        first, u = np.unique(user[own], return_inverse=True)
        if x[0] == y[0]:
            second, v, tv = first, u, t
        else:
            second, v = np.unique(user[~own], return_inverse=True)
            tv = t[~own]
        if not len(first) or not len(second):
            return
        seen = count_cell(u, t[own], v, tv, len(first), len(second), width)
        if x[0] == y[0]:
            seen = np.triu(seen, 1)
        step = max(1, 500_000 // len(second))
        for at in range(0, len(first), step):
            i, j = np.nonzero(seen[at : at + step])
            p, q = first[at + i], second[j]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), pa.array(seen[at + i, j])], names=["u", "v", "meetings"])

    def work(batches):
        cell, now = [], None
        for batch in batches:
            key, x, y, user, t = (c.to_numpy() for c in batch.columns)
            cuts = [0, *(np.nonzero(np.diff(key))[0] + 1).tolist(), len(key)]
            for a, z in zip(cuts, cuts[1:], strict=False):
                if z == a:
                    continue
                if now is not None and key[a] != now:
                    yield from finish(cell)
                    cell = []
                now = int(key[a])
                cell.append([c[a:z].copy() for c in (x, y, user, t)])
        if cell:
            yield from finish(cell)

    return work


def meetings(events: DataFrame, width: int) -> DataFrame:
    """(u, v, meetings): pairs u < v of ``events(user_id, t)`` with their pairs of events ``width`` apart at most."""
    clean = events.where(F.col("user_id").isNotNull() & F.col("t").isNotNull()).select(F.col("user_id").cast("long").alias("user"), F.col("t").cast("long").alias("t"))
    blocks = max(MIN_BLOCKS, -(-clean.agg(F.countDistinct("user")).first()[0] // BLOCK))
    x, y = F.col("x"), F.col("y")
    dealt = clean.withColumn("x", F.pmod(F.xxhash64("user"), F.lit(blocks)).cast("int")).withColumn("y", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    cell = F.least(x, y) * blocks + F.greatest(x, y)
    # the cells, numbered without holes, are dealt evenly
    low, high = F.least(x, y), F.greatest(x, y)
    place = F.expr(f"{blocks} * least(x, y) - (least(x, y) * (least(x, y) - 1)) div 2").cast("int") + (high - low)
    tasks = blocks * (blocks + 1) // 2
    rows = dealt.select(cell.alias("cell"), "x", "y", "user", "t", place.alias("place"))
    return rows.repartitionById(tasks, F.pmod("place", F.lit(tasks))).sortWithinPartitions("cell").select("cell", "x", "y", "user", "t").mapInArrow(_work(width), "u long, v long, meetings long")

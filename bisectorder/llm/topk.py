"""Exact top-k inner-product search with multi-resolution segment statistics.

A vector is cut into segments.  With mean m and deviation s of a segment of L
components, Cauchy-Schwarz bounds the segment's share of the inner product by
``L * (mq * mx + sq * sx)``, so the squared distance has a matching lower bound.
Bounds are taken coarse to fine (few long segments, then many short ones); only
pairs that can still enter a query's k best get their exact integer score.

Defined results: rows whose vector is null, or holds a null or a non-finite
component, or whose id is null, take no part; a query meets every row with another id,
also those that share its vector; vectors of another length than the query's are
no candidates; equal scores rank by the smaller id; with fewer than k candidates
all are returned; an empty table gives an empty result; repeated rows count as often
as they stand in the table.  Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import through_table

#: Numbers of segments, coarse to fine.
RESOLUTIONS = (4, 16)
#: Queries handled in one pass over the rows: at most this many are held by a task.
QUERY_BLOCK = 4096
#: Candidate rows compared at once with a block of queries.
ROW_CHUNK = 256
#: Pairs whose vectors are gathered side by side at once.
PAIR_SLICE = 2**15
#: A matrix product costs about as much a pair as gathering one in so many.
DENSE = 32
#: Components below this keep every product and sum of 2**10 of them exact in int64.
SAFE_COMPONENT = 2**26


def quantised(rows: DataFrame, scale: int = 256) -> DataFrame:
    """Valid vectors as integers: ``vec_id``, ``vec`` (array of long)."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < F.lit(float("inf")))
    ok = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & F.forall("embedding", finite)
    return rows.where(ok).select(
        F.col("vec_id").cast("long").alias("vec_id"),
        F.transform("embedding", lambda x: F.floor(F.lit(float(scale)) * x.cast("double")).cast("long")).alias("vec"),
    )


def segment_statistics(m: np.ndarray, parts: int) -> np.ndarray:
    """Per row sqrt(L)*mean and sqrt(L)*deviation of each segment, side by side, so
    that the dot product of two rows' statistics bounds their inner product."""
    cuts = [c for c in np.array_split(np.arange(m.shape[1]), parts) if len(c)]
    out = np.empty((len(m), 2 * len(cuts)))
    for j, c in enumerate(cuts):
        seg = m[:, c].astype(np.float64)
        mean = seg.mean(axis=1)
        out[:, 2 * j] = mean * np.sqrt(len(c))
        out[:, 2 * j + 1] = np.sqrt(((seg - mean[:, None]) ** 2).sum(axis=1))
    return out


def paired(q: np.ndarray, x: np.ndarray, qi: np.ndarray, xi: np.ndarray, product) -> np.ndarray:
    """``product`` of the rows q[qi] and x[xi], in slices of bounded memory."""
    return np.concatenate([product(q[qi[i : i + PAIR_SLICE]], x[xi[i : i + PAIR_SLICE]]) for i in range(0, len(qi), PAIR_SLICE)])


def on_survivors(alive: np.ndarray, q: np.ndarray, x: np.ndarray, product) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query, row and product of all pairs marked in ``alive``.

    Where enough pairs of the rows and queries concerned are left, one matrix product of these is cheaper
    than gathering the pairs' vectors; either way only marked pairs are returned.
    """
    qi, xi = np.nonzero(alive)
    if not len(qi):
        return qi, xi, np.empty(0)
    rows, cols = np.nonzero(alive.any(axis=1))[0], np.nonzero(alive.any(axis=0))[0]
    if q.dtype.kind != "f" or len(qi) * DENSE < len(rows) * len(cols):
        return qi, xi, paired(q, x, qi, xi, product)
    table = q[rows] @ x[cols].T
    return qi, xi, table[np.searchsorted(rows, qi), np.searchsorted(cols, xi)]


def row_products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    return np.einsum("ij,ij->i", q, x)


def exact_scores(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Row-wise integer inner products."""
    if max(np.abs(q).max(initial=0), np.abs(x).max(initial=0)) < SAFE_COMPONENT:
        return row_products(q, x)
    return np.array([sum(int(a) * int(b) for a, b in zip(r, s, strict=True)) for r, s in zip(q, x, strict=True)], dtype=np.int64)


class BestOf:
    """The k best (score, id) of each query seen so far."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int):
        self.ids, self.q, self.k = ids, vectors, k
        self.wide = vectors.astype(np.float64)
        self.stats = [segment_statistics(vectors, p) for p in RESOLUTIONS]
        self.score = np.full((len(ids), k), np.iinfo(np.int64).min)
        self.other = np.full((len(ids), k), np.iinfo(np.int64).max)

    def offer(self, ids: np.ndarray, x: np.ndarray) -> None:
        slack = 1e-9 * (1 + np.abs(self.stats[0]).max(initial=0) * np.abs(x).max(initial=0) * x.shape[1])
        floor = self.score[:, -1].astype(np.float64) - slack
        first = segment_statistics(x, RESOLUTIONS[0])
        alive = (self.stats[0] @ first.T >= floor[:, None]) & (self.ids[:, None] != ids[None, :])
        for p, own in zip(RESOLUTIONS[1:], self.stats[1:], strict=True):
            qi, xi, bound = on_survivors(alive, own, segment_statistics(x, p), row_products)
            keep = bound >= floor[qi]
            alive[qi[~keep], xi[~keep]] = False
        if not alive.any():
            return
        small = float(np.abs(self.q).max(initial=0)) * float(np.abs(x).max(initial=0)) * x.shape[1] < 2**53  # sums are exact as doubles too
        q, c = (self.wide, x.astype(np.float64)) if small else (self.q, x)
        qi, xi, score = on_survivors(alive, q, c, row_products if small else exact_scores)
        score, cand = score.astype(np.int64), ids[xi]
        keep = score >= self.score[qi, -1]
        qi, score, cand = qi[keep], score[keep], cand[keep]
        hit = np.unique(qi)
        qi = np.concatenate([qi, np.repeat(hit, self.k)])
        score = np.concatenate([score, self.score[hit].ravel()])
        cand = np.concatenate([cand, self.other[hit].ravel()])
        order = np.lexsort((cand, -score.astype(np.float64), qi)) if np.abs(score[score > np.iinfo(np.int64).min]).max(initial=0) < 2**52 else np.array(sorted(range(len(qi)), key=lambda i: (qi[i], -int(score[i]), cand[i])))
        qi, score, cand = qi[order], score[order], cand[order]
        begin = np.searchsorted(qi, hit)
        pick = begin[:, None] + np.arange(self.k)[None, :]
        self.score[hit], self.other[hit] = score[pick], cand[pick]

    def rows(self) -> pd.DataFrame:
        qi, j = np.nonzero(self.other < np.iinfo(np.int64).max)
        return pd.DataFrame({"query_id": self.ids[qi], "vec_id": self.other[qi, j], "score": self.score[qi, j]})


def _searcher(block, k: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        best: dict[int, BestOf] = {}
        for ids, vectors in block.value:
            best[vectors.shape[1]] = BestOf(ids, vectors, k)
        for pdf in batches:
            length = pdf["vec"].map(len).to_numpy()
            for n in np.unique(length):
                if n in best:
                    part = pdf[length == n]
                    ids = part["vec_id"].to_numpy(np.int64)
                    x = np.stack(part["vec"].to_list()).astype(np.int64).reshape(len(part), n)
                    for i in range(0, len(ids), ROW_CHUNK):
                        best[n].offer(ids[i : i + ROW_CHUNK], x[i : i + ROW_CHUNK])
        for b in best.values():
            yield b.rows()

    return run


def nearest(rows: DataFrame, is_query, k: int = 5, scale: int = 256) -> DataFrame:
    """k best rows for every query row.

    ``is_query`` is a predicate on ``vec_id``.  Queries are read in blocks of at most
    QUERY_BLOCK, cut by id ranges; each block is broadcast (its size is fixed) and meets
    all rows where they lie, without a shuffle of rows; only k rows a query and task travel.
    With several blocks, one is searched and its result written before the next is read, so the
    driver holds one block at a time.  Query rows that share an id are searched each, and their
    id's result is the best of all.
    """
    spark = rows.sparkSession
    base = quantised(rows, scale)
    queries = base.where(is_query)
    n = queries.count()
    blocks = max(1, -(-n // QUERY_BLOCK))
    edges = [None, None]
    if blocks > 1:
        by_rank = queries.select("vec_id").stat.approxQuantile("vec_id", [i / blocks for i in range(1, blocks)], 0.1 / blocks)
        edges = [None, *sorted(set(by_rank)), None]
    found = None
    for lo, hi in zip(edges, edges[1:], strict=False):
        part = queries
        part = part.where(F.col("vec_id") > F.lit(int(lo))) if lo is not None else part
        part = part.where(F.col("vec_id") <= F.lit(int(hi))) if hi is not None else part
        got: dict[int, list] = {}
        for r in part.collect() if n else []:
            got.setdefault(len(r["vec"]), []).append(r)
        packed = [
            (np.array([r["vec_id"] for r in rs], np.int64), np.array([r["vec"] for r in rs], np.int64).reshape(len(rs), length))
            for length, rs in got.items()
        ]
        block = spark.sparkContext.broadcast(packed)
        piece = base.mapInPandas(_searcher(block, k), "query_id long, vec_id long, score long")
        if blocks > 1:
            piece = through_table(piece, "neighbours")
            block.unpersist()
        found = piece if found is None else found.unionAll(piece)
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

"""Passes over a held graph that is too large for one task: lists stay where they lie, in blocks of arrays.

A block is some nodes with their lists, its features numbered from 0.  In a pass each block counts its features by
section and half; the counts of a feature meet in one of several tasks, which prices it for every block that holds it;
each block then sums its nodes' prices.  Only counts and prices are shuffled, no incidences.  The driver holds one number a node
(NODES of them at most), selects and trades with the kernel's arithmetic, so that the result is that of the other passes.
"""

from __future__ import annotations

import time
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialise
from . import kernel
from .gains import UNIT, np_fixed, np_gain

#: Incidences of a block, about, at most.
BLOCK = 12_000_000
#: Nodes of a graph at most; larger ones go through passes over shuffles.
NODES = 4_000_000
#: Counters that a block holds at once; with more sections than fit it goes over its lists several times.
COUNTERS = 16_000_000
#: Prices that are broadcast at most, in bytes; more of them are joined by a shuffle.
PRICES = 120_000_000

_BLOCKS = "b long, nodes binary, sizes binary, own binary, cuts binary, ids binary"
_COUNTS = "p int, s int, b long, feats binary, has binary, m binary, r binary"
_PRICES = "b long, p int, s int, has binary, left binary, right binary"


def _rows(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    types = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    fields = [f.split() for f in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, types[t]) for (_, t), c in zip(fields, zip(*rows, strict=True), strict=True)], names=[n for n, _ in fields])


def _array(batch, name: str, i: int, kind) -> np.ndarray:
    return np.frombuffer(batch.column(name)[i].as_buffer(), kind)


def _packer(buckets: int):
    """Lists (node, feats) -> one block of all of a task's lists; its number is that of the task."""

    def work(batches):
        nodes, sizes, chunks = [], [], []
        for batch in batches:
            feats = batch.column("feats")
            nodes.append(batch.column("node").to_numpy().copy())
            sizes.append(pc.fill_null(pc.list_value_length(feats), 0).to_numpy(zero_copy_only=False).astype(np.int64))
            chunks.append(feats.flatten().to_numpy(zero_copy_only=False).copy())
        if not sum(map(len, chunks)):
            return
        ids, feats = pd.factorize(np.concatenate(chunks))
        chunks.clear()
        order = np.lexsort((feats, feats % buckets))
        place = np.empty(len(feats), np.int32)
        place[order] = np.arange(len(feats))
        cuts = np.searchsorted((feats % buckets)[order], np.arange(buckets + 1))
        columns = np.concatenate(nodes), np.concatenate(sizes), feats[order], cuts.astype(np.int64), place[ids]
        yield _rows(_BLOCKS, [(TaskContext.get().partitionId(), *(c.tobytes() for c in columns))])

    return work


class Blocks:
    """The blocks of a held graph in files, and the nodes of each."""

    def __init__(self, forward: DataFrame, size: int):
        self.buckets = slots = max(1, forward.sparkSession.sparkContext.defaultParallelism)
        count = slots * max(1, -(-size // (slots * BLOCK)))  # equal ones, as many for each slot
        lists = forward.select("node", "feats").repartitionById(count, F.pmod(F.xxhash64("node"), F.lit(count)).cast("int"))
        self.rows = materialise(lists.mapInArrow(_packer(self.buckets), _BLOCKS), "blocks")
        seen = self.rows.select("b", "nodes", (F.length("own") / 8).cast("long").alias("features")).collect()
        self.nodes = {r["b"]: np.frombuffer(r["nodes"], np.int64) for r in seen}
        self.features = sum(r["features"] for r in seen)


def _groups(code: np.ndarray, width: int):
    """Runs of the sections that occur in ``code``, with each node's counters' number in the run (those of others: the last)."""
    present = np.unique(code[code >= 0] >> 1)
    step = max(1, COUNTERS // max(1, width) - 1)
    for i in range(0, len(present), step):
        run = present[i : i + step]
        at = np.searchsorted(run, code >> 1)
        inside = (code >= 0) & (at < len(run)) & (run[np.minimum(at, len(run) - 1)] == code >> 1)
        yield run, np.where(inside, at, len(run))


def _worked_on(code: np.ndarray, sizes: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same of the nodes in sections that are worked on."""
    on = code >= 0
    return (code, sizes, ids) if on.all() else (code[on], sizes[on], ids[np.repeat(on, sizes)])


def _counter(batches):
    """Blocks with their nodes' codes -> counts by section and bucket of features."""
    for batch in batches:
        for i in range(batch.num_rows):
            b, code = batch.column("b")[i].as_py(), _array(batch, "code", i, np.int32)
            sizes, own, cuts, ids = (_array(batch, c, i, k) for c, k in (("sizes", np.int64), ("own", np.int64), ("cuts", np.int64), ("ids", np.int32)))
            width, right = len(own), (code & 1).astype(bool)
            for run, at in _groups(code, width):
                top = (len(run) + 1) * width
                m, r = np.zeros(top, np.int32), np.zeros(top, np.int32)
                for x, y, p, q in kernel.sweeps(sizes):
                    pair = ids[p:q] + np.repeat(at[x:y] * width, sizes[x:y])
                    m += np.bincount(pair, minlength=top).astype(np.int32)
                    r += np.bincount(pair[np.repeat(right[x:y], sizes[x:y])], minlength=top).astype(np.int32)
                for k, s in enumerate(run.tolist()):
                    for bucket, (x, y) in enumerate(zip(cuts.tolist(), cuts[1:].tolist(), strict=False)):
                        these = slice(k * width + x, k * width + y)
                        has = m[these] > 0
                        if has.any():
                            yield _rows(_COUNTS, [(bucket, s, b, own[x:y][has].tobytes(), np.packbits(has).tobytes(), m[these][has].tobytes(), r[these][has].tobytes())])


def _pricer(estimator: str, halves: dict[int, tuple[int, int]]):
    """Counts by bucket and section -> prices for each block that sent them."""

    def priced(p: int, s: int, rows: list):
        feats = np.concatenate([f for _, f, _, _, _ in rows])
        order = np.argsort(feats, kind="stable")
        starts = np.nonzero(np.concatenate([[True], np.diff(feats[order]) != 0]))[0]
        m, r = (np.add.reduceat(np.concatenate([x[k] for x in rows])[order].astype(np.int64), starts) for k in (3, 4))
        n1, n2 = halves[s]
        l = m - r
        number = np.empty(len(feats), np.int64)
        number[order] = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(feats))))
        sides = [np_fixed(np_gain(estimator, l, n1, r, n2))]
        if estimator != "face":  # at face value both sides pull alike
            sides.append(np_fixed(-np_gain(estimator, r, n2, l, n1)))
        at = 0
        for b, f, has, _, _ in rows:
            own = number[at : at + len(f)]
            at += len(f)
            out = [x[own].astype(np.int32).tobytes() for x in sides]
            yield _rows(_PRICES, [(b, p, s, has, out[0], out[-1] if len(out) > 1 else b"")])

    def work(batches):
        now, held = None, []
        for batch in batches:
            for i in range(batch.num_rows):
                key = batch.column("p")[i].as_py(), batch.column("s")[i].as_py()
                if held and key != now:
                    yield from priced(*now, held)
                    held = []
                now = key
                held.append((batch.column("b")[i].as_py(), _array(batch, "feats", i, np.int64), batch.column("has")[i].as_py(), _array(batch, "m", i, np.int32), _array(batch, "r", i, np.int32)))
        if held:
            yield from priced(*now, held)

    return work


def _summer(two: bool):
    """Blocks with their nodes' codes and prices -> the nodes' biases, 0 where a node's section is not worked on."""

    def work(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                code = _array(batch, "code", i, np.int32)
                sizes, cuts, ids = (_array(batch, c, i, k) for c, k in (("sizes", np.int64), ("cuts", np.int64), ("ids", np.int32)))
                on = code >= 0
                code, sizes, ids = _worked_on(code, sizes, ids)
                width, right = int(cuts[-1]), code & 1
                bias = np.zeros(len(code), np.int64)
                prices = {}
                for x in batch.column("prices")[i].as_py():
                    prices.setdefault(x["s"], []).append(x)
                for run, at in _groups(code, width):
                    value = np.zeros(((len(run) + 1) * width, 1 + two), np.int64)
                    for k, s in enumerate(run.tolist()):
                        for x in prices.get(s, ()):
                            a, z = int(cuts[x["p"]]), int(cuts[x["p"] + 1])
                            places = k * width + a + np.nonzero(np.unpackbits(np.frombuffer(x["has"], np.uint8), count=z - a))[0]
                            value[places, 0] = np.frombuffer(x["left"], np.int32)
                            if two:
                                value[places, 1] = np.frombuffer(x["right"], np.int32)
                    value = value.ravel()
                    first = at * width * (1 + two) + (right if two else 0)
                    for x, y, p, q in kernel.sweeps(sizes):
                        pair = ids[p:q].astype(np.int64)
                        if two:
                            pair <<= 1
                        pair += np.repeat(first[x:y], sizes[x:y])
                        bias[x:y] += kernel.node_sums(value[pair], sizes[x:y])
                every = np.zeros(len(on), np.int64)
                every[on] = bias
                yield _rows("b long, bias binary", [(batch.column("b")[i].as_py(), every.tobytes())])

    return work


class Spread:
    """The order of a graph's nodes on the driver, and passes over its blocks."""

    def __init__(self, graph, ordering: DataFrame):
        self.graph, self.spark = graph, ordering.sparkSession
        table = ordering.select("node", "pos").toArrow()
        pos = table.column("pos").to_numpy()
        self.node = table.column("node").to_numpy()[np.argsort(pos, kind="stable")]  # a node's number is its place at first
        self.node_at = np.arange(len(self.node))
        self.by_node = np.argsort(self.node, kind="stable")

    def numbers(self, nodes: np.ndarray) -> np.ndarray:
        """The nodes' numbers; the number after the last for those that are not in the order."""
        at = self.by_node[np.minimum(np.searchsorted(self.node, nodes, sorter=self.by_node), len(self.node) - 1)]
        return np.where(self.node[at] == nodes, at, len(self.node))

    @cached_property
    def who(self) -> dict[int, np.ndarray]:
        return {b: self.numbers(nodes) for b, nodes in self.graph.blocks.nodes.items()}

    def place(self, ordering: DataFrame) -> None:
        """Puts these nodes (node, pos) to their slots."""
        table = ordering.toArrow()
        self.node_at[table.column("pos").to_numpy()] = self.numbers(table.column("node").to_numpy())

    def biases(self, sections: list[tuple[int, int]], estimator: str) -> np.ndarray:
        """Of each node, by its number; sections are (lo, n)."""
        code = np.full(len(self.node) + 1, -1, np.int32)
        for s, (lo, n) in enumerate(sections):
            code[self.node_at[lo : lo + n]] = 2 * s + (np.arange(n) >= n // 2)
        rows = [(b, code[who]) for b, who in self.who.items()]
        rows = [(b, c.tobytes()) for b, c in rows if (c >= 0).any()]
        out = np.zeros(len(self.node) + 1, np.int64)
        if not rows:
            return out[:-1]
        two, buckets = estimator != "face", self.graph.blocks.buckets
        codes = F.broadcast(self.spark.createDataFrame(pa.table({"b": pa.array([b for b, _ in rows]), "code": pa.array([c for _, c in rows], pa.binary())})))
        counts = self.graph.blocks.rows.drop("nodes").join(codes, "b").mapInArrow(_counter, _COUNTS)
        counts = counts.repartitionById(buckets, F.col("p")).sortWithinPartitions("p", "s", "b")
        halves = {s: (n // 2, n - n // 2) for s, (_, n) in enumerate(sections)}
        prices = counts.mapInArrow(_pricer(estimator, halves), _PRICES).groupBy("b").agg(F.collect_list(F.struct("s", "p", "has", "left", "right")).alias("prices"))
        if self.graph.blocks.features * len(sections) * 4 * (1 + two) <= PRICES:
            prices = F.broadcast(prices)
        lists = self.graph.blocks.rows.select("b", "sizes", "cuts", "ids").join(codes, "b").join(prices, "b")
        for r in lists.mapInArrow(_summer(two), "b long, bias binary").collect():
            out[self.who[r["b"]]] = np.frombuffer(r["bias"], np.int64)
        return out[:-1]

    def run_level(self, sections: list[tuple[int, int]], o: kernel.Options, level: int, run: str, log: list) -> None:
        """All passes of one level over these sections; those without moves drop out."""
        for number in range(kernel.pass_cap(o)):
            t0 = time.time()
            bias = self.biases(sections, o.estimator)
            lo, n = (np.array(x, np.int64) for x in zip(*sections, strict=True))
            section = np.repeat(np.arange(len(n)), n)
            inner = np.arange(len(section)) - np.repeat(np.cumsum(n) - n, n)
            slots, right = np.repeat(lo, n) + inner, inner >= np.repeat(n // 2, n)
            key = bias[self.node_at[slots]]
            key[right] += int(round(kernel.threshold(o, number) * UNIT))
            out_l, in_r = kernel.movers(key, section, n, right, np.ones(len(n), bool), o)
            gone, come = slots[out_l], slots[in_r]
            self.node_at[gone], self.node_at[come] = self.node_at[come], self.node_at[gone]
            moved = 2 * np.bincount(section[out_l], minlength=len(n))
            t1 = time.time()
            log += [(run, level, a, k, number, m, t0, t1) for (a, k), m in zip(sections, moved.tolist(), strict=True)]
            sections = [x for x, m in zip(sections, moved.tolist(), strict=True) if m]
            if not sections:
                break

    def state(self, sections: list[tuple[int, int]]) -> DataFrame:
        """State rows (node, pos, lo, n) of these sections."""
        lo, n = (np.array([x[k] for x in sections], np.int64) for k in (0, 1))
        slots = np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        columns = {"node": self.node[self.node_at[slots]], "pos": slots, "lo": np.repeat(lo, n), "n": np.repeat(n, n)}
        return materialise(self.spark.createDataFrame(pa.table(columns)), "level")

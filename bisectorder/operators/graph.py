"""Bipartite graphs as tables: normalising, views, filters, numbering, gaps."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import materialise

#: Positions of one range of a list; a task sorts no more of a list than this.
CHUNK = 4_000_000
#: Incidences that a task sorts at once, for the gaps' logarithms or to count features.
RUN = 4_000_000
#: Up to this many nodes, their positions go to every task instead of all lists being shuffled to meet them.
FEW_NODES = 1_000_000


@dataclass(frozen=True)
class BipartiteGraph:
    """``incidence(node, feature, tf)`` without repeats, ``nodes(node, sort_key)``.

    Features keep the type they come in; :func:`densify` numbers them where numbers are needed.
    """

    incidence: DataFrame
    nodes: DataFrame
    #: ``(node, feats, part)`` in files, where the graph is held: nodes with their features as numbers, and the task that
    #: wrote them; ``incidence`` is a view of it.
    forward: DataFrame | None = None

    @cached_property
    def total(self) -> int:
        """Nodes, counted once."""
        return self.nodes.count()

    @cached_property
    def size(self) -> int:
        """Incidences, counted once; of a held graph from its lists' sizes."""
        return self.incidence.count() if self.forward is None else entries(self.forward)

    @cached_property
    def blocks(self):
        """The lists of a held graph in blocks of arrays, packed once for all runs; see :mod:`.spread`."""
        from .spread import Blocks

        return Blocks(self.forward, self.size)

    def transpose(self) -> BipartiteGraph:
        """Relabel the other side: features become nodes."""
        turned = self.incidence.select(F.col("feature").alias("node"), F.col("node").alias("feature"), "tf")
        return BipartiteGraph(turned, turned.select("node", F.col("node").cast("string").alias("sort_key")).distinct())

    def where_nodes(self, keep: DataFrame) -> BipartiteGraph:
        """Sub-graph of the nodes in ``keep(node)``."""
        return BipartiteGraph(self.incidence.join(keep, "node", "left_semi"), self.nodes.join(keep, "node", "left_semi"))


def build_graph(pairs: DataFrame, nodes: DataFrame | None = None, weighted: bool = False) -> BipartiteGraph:
    """Distinct pairs without nulls; with ``weighted``, tf counts repeats, else it is 1."""
    clean = pairs.where(F.col("node").isNotNull() & F.col("feature").isNotNull())
    if weighted:
        edges = clean.groupBy("node", "feature").agg(F.count(F.lit(1)).cast("int").alias("tf"))
    else:
        edges = clean.select("node", "feature").distinct().withColumn("tf", F.lit(1))
    if nodes is None:
        nodes = edges.select("node").distinct().withColumn("sort_key", F.col("node").cast("string"))
    return BipartiteGraph(edges, nodes.where(F.col("node").isNotNull()).groupBy("node").agg(F.min("sort_key").alias("sort_key")))


def feature_table(g: BipartiteGraph) -> DataFrame:
    return g.incidence.groupBy("feature").agg(F.count(F.lit(1)).alias("df"))


def degrees(g: BipartiteGraph) -> DataFrame:
    """(node, count) of the nodes that have features; of a held graph from its lists' sizes."""
    if g.forward is None:
        return g.incidence.groupBy("node").count()
    return g.forward.select("node", F.size("feats").cast("long").alias("count"))


def entries(forward: DataFrame) -> int:
    """Incidences of a held graph."""
    return forward.agg(F.coalesce(F.sum(F.size("feats")), F.lit(0))).first()[0]


def filter_features(g: BipartiteGraph, min_df: int = 4096, max_df_ratio: float = 0.1, keep_filtered: bool = True) -> BipartiteGraph:
    """Keep lists with min_df <= df <= max_df_ratio * N for reordering; all nodes stay.

    ``keep_filtered=False`` gives the lists outside the band instead.  The list of
    features in the band is joined as a semi-join; its strategy is left to AQE.
    """
    n = g.nodes.agg((F.count(F.lit(1)) * max_df_ratio).alias("top"))
    inside = (F.col("df") >= min_df) & (F.col("df") <= F.col("top"))
    if g.forward is not None:  # a held graph stays one
        parts = g.forward.select("part", "feats").mapInArrow(_part_counts, "part int, feature long, m long")
        sizes = parts.withColumn("df", F.sum("m").over(Window.partitionBy("feature")))  # a row a part
        kept = sizes.crossJoin(F.broadcast(n)).where(inside if keep_filtered else ~inside).select("part", "feature")  # one row
        return of_lists(_within(g.forward, kept), g.nodes)
    band = feature_table(g).crossJoin(F.broadcast(n)).where(inside if keep_filtered else ~inside).select("feature")  # one row
    return replace(g, incidence=g.incidence.join(band, "feature", "left_semi").select("node", "feature", "tf"))


def _part_counts(batches):
    """Batches of (part, feats) -> (part, feature, m): how many lists of a part hold a feature, summed by RUN entries."""

    def counted(part: int, chunks: list) -> pa.RecordBatch:
        feature, m = np.unique(np.concatenate(chunks), return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(feature), part, np.int32)), pa.array(feature), pa.array(m.astype(np.int64))], names=["part", "feature", "m"])

    now, chunks, entries = None, [], 0
    for batch in batches:
        part = batch.column("part").to_numpy()
        cuts = [0, *(np.nonzero(np.diff(part))[0] + 1).tolist(), len(part)]
        for a, z in zip(cuts, cuts[1:], strict=False):
            if z == a:
                continue
            if chunks and (part[a] != now or entries >= RUN):
                yield counted(now, chunks)
                chunks, entries = [], 0
            now = int(part[a])
            flat = batch.column("feats").slice(a, z - a).flatten().to_numpy(zero_copy_only=False)
            if len(flat):
                chunks.append(flat.copy())
                entries += len(flat)
    if chunks:
        yield counted(now, chunks)


def _within(forward: DataFrame, kept: DataFrame) -> DataFrame:
    """Lists (node, feats) cut down to the features in ``kept(part, feature)``; empty ones go.

    A part's features come to a task before its lists, which then pass through batch by batch: lists are shuffled
    whole, and of features one a part that holds them, packed into lists as well.
    """
    spark = forward.sparkSession
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    first = kept.groupBy("part", F.pmod("feature", F.lit(8)).alias("eighth")).agg(F.collect_list("feature").alias("feats"))
    rows = first.select("part", F.lit(None).cast("long").alias("node"), "feats").unionByName(forward.select("part", "node", "feats"))
    rows = rows.repartitionById(tasks, F.pmod(F.col("part"), F.lit(tasks))).sortWithinPartitions("part", F.col("node").asc_nulls_first())

    def work(batches):
        now, chunks, index = None, [], None
        for batch in batches:
            part, known = batch.column("part").to_numpy(), batch.column("node").is_null().to_numpy(zero_copy_only=False)
            cuts = [0, *(np.nonzero((np.diff(part) != 0) | (known[1:] != known[:-1]))[0] + 1).tolist(), len(part)]
            for a, z in zip(cuts, cuts[1:], strict=False):
                if z == a:
                    continue
                if part[a] != now:
                    now, chunks, index = part[a], [], None
                lists = batch.column("feats").slice(a, z - a)
                flat = lists.flatten().to_numpy(zero_copy_only=False)
                if known[a]:
                    chunks.append(flat.copy())
                    continue
                if index is None:  # a part counted in several runs names a feature again
                    index, chunks = pd.Index(pd.unique(np.concatenate(chunks)) if chunks else np.empty(0, np.int64)), []
                stays = index.get_indexer(flat) >= 0
                ends = np.cumsum(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64))
                before = np.concatenate([[0], np.cumsum(stays)])[np.concatenate([[0], ends])]
                some = np.nonzero(np.diff(before))[0]
                offsets = np.append(before[some], before[-1]).astype(np.int32)
                node = batch.column("node").slice(a, z - a).to_numpy(zero_copy_only=False)[some].astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(node), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat[stays]))], names=["node", "feats"])

    return rows.mapInArrow(work, "node long, feats array<bigint>")


def of_lists(lists: DataFrame, nodes: DataFrame) -> BipartiteGraph:
    """The held graph of ``lists(node, feats)``, feats being numbers without repeats; it is written once."""
    forward = materialise(lists.select("node", "feats", F.spark_partition_id().alias("part")), "forward")
    return BipartiteGraph(forward.select("node", F.explode("feats").alias("feature")).withColumn("tf", F.lit(1)), nodes, forward)


def as_number(feature: Column, kind: str) -> Column:
    """Features as numbers: words as 64-bit hashes (any two of a million share one with a chance of 3 in 10^8)."""
    return feature.cast("long") if kind in ("int", "bigint") else F.xxhash64(feature)


def hold(g: BipartiteGraph) -> BipartiteGraph:
    """The same graph, built once for all that a query does with it, without weights."""
    if g.forward is not None:
        return g
    number = as_number(F.col("feature"), dict(g.incidence.dtypes)["feature"])
    return of_lists(g.incidence.groupBy("node").agg(F.collect_list(number).alias("feats")), materialise(g.nodes, "nodes"))


def densify(df: DataFrame, keys: list, out: str, label: str = "numbering") -> DataFrame:
    """Number rows from 0 in the order of ``keys``.

    Rows are range-partitioned and sorted; each partition numbers its own rows, and the partitions'
    counts (one number each) give the offsets.  No single task sees all rows.
    """
    marked = materialise(df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("__m", F.monotonically_increasing_id()), label)
    part = F.shiftright("__m", 33)
    counts = marked.groupBy(part.alias("p")).count().collect()
    at, rows = 0, []
    for r in sorted(counts, key=lambda r: r["p"]):
        rows.append((r["p"], at))
        at += r["count"]
    offsets = df.sparkSession.createDataFrame(rows or [(0, 0)], "p long, base long")
    local = F.col("__m").bitwiseAND(F.lit((1 << 33) - 1))
    return marked.join(F.broadcast(offsets), part == offsets["p"]).withColumn(out, F.col("base") + local).drop("__m", "p", "base")


def to_forward(g: BipartiteGraph) -> DataFrame:
    return g.incidence.groupBy("node").agg(F.sort_array(F.collect_list("feature")).alias("feats"))


def relabel(g: BipartiteGraph, ordering: DataFrame) -> DataFrame:
    """incidence with ``pos`` in place of the node."""
    return g.incidence.join(ordering, "node").select("feature", "pos", "tf")


def relabel_both(g: BipartiteGraph, ordering: DataFrame) -> DataFrame:
    """For one label space on both sides: features get the positions of the nodes they name."""
    other = ordering.select(F.col("node").alias("feature"), F.col("pos").alias("fpos"))
    return g.incidence.join(ordering, "node").join(other, "feature").select(F.col("pos").alias("node"), F.col("fpos").alias("feature"), "tf")


def to_inverted(g: BipartiteGraph, ordering: DataFrame) -> DataFrame:
    """Lists in the order of pos; a list is as long as its df, so this is for export, not for measuring."""
    return relabel(g, ordering).groupBy("feature").agg(F.count(F.lit(1)).alias("df"), F.sort_array(F.collect_list(F.struct("pos", "tf"))).alias("list"))


def gaps(g: BipartiteGraph, ordering: DataFrame, chunk: int | None = None) -> DataFrame:
    """(feature, pos, gap): difference to the predecessor in the list, the first from -1.

    With ``chunk``, a list is cut by position ranges so that no task holds a long list whole;
    the first entry of each range takes its predecessor from the ranges' last positions.
    """
    placed = relabel(g, ordering).select("feature", "pos")
    if chunk is None:
        w = Window.partitionBy("feature").orderBy("pos")
        return placed.withColumn("gap", F.col("pos") - F.coalesce(F.lag("pos").over(w), F.lit(-1)))
    placed = placed.withColumn("c", F.floor(F.col("pos") / chunk))
    ends = placed.groupBy("feature", "c").agg(F.max("pos").alias("last"))
    before = F.lag("last").over(Window.partitionBy("feature").orderBy("c"))
    ends = ends.select("feature", "c", F.coalesce(before, F.lit(-1)).alias("before"))
    w = Window.partitionBy("feature", "c").orderBy("pos")
    inner = placed.withColumn("prev", F.lag("pos").over(w))
    return inner.join(ends, ["feature", "c"]).select("feature", "pos", (F.col("pos") - F.coalesce("prev", "before")).alias("gap"))


def gap_sums(g: BipartiteGraph, ordering: DataFrame, cost, chunk: int = CHUNK) -> DataFrame:
    """(feature, c, m, b): entries and summed ``cost`` of the gaps of each list's position ranges.

    Lists are cut by position ranges before they are sorted, so no task holds a long list whole; each range is
    reduced to one row where it lies, and only those rows meet, to price the gap that leads into a range.
    """
    placed = relabel(g, ordering).select("feature", "pos", F.floor(F.col("pos") / chunk).alias("c"))
    prev = F.lag("pos").over(Window.partitionBy("feature", "c").orderBy("pos"))
    inner = F.when(F.col("prev").isNotNull(), cost(F.col("pos") - F.col("prev")))
    ranges = placed.withColumn("prev", prev).groupBy("feature", "c").agg(F.count(F.lit(1)).alias("m"), F.min("pos").alias("first"), F.max("pos").alias("last"), F.sum(inner).alias("inner"))
    return _led(ranges, cost)


def _led(ranges: DataFrame, cost) -> DataFrame:
    """Prices of the ranges' inner gaps with those of the gaps that lead into them."""
    before = F.coalesce(F.lag("last").over(Window.partitionBy("feature").orderBy("c")), F.lit(-1).cast("long"))
    led = ranges.withColumn("gap", F.col("first") - before)
    return led.select("feature", "c", "m", (F.coalesce("inner", F.lit(0)) + cost(F.col("gap"))).alias("b"))


def log_sums(g: BipartiteGraph, ordering: DataFrame) -> DataFrame:
    """As :func:`gap_sums` for binary logarithms, for a held graph.

    Nodes go to tasks by ranges of positions with their whole lists, so that incidences are never shuffled; a task
    reduces runs of RUN incidences, and only one row a run and feature meets the others.
    """
    spark = g.nodes.sparkSession
    total = max(1, g.total)
    tasks = min(total, max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    rows = (F.broadcast(ordering) if total <= FEW_NODES else ordering).join(g.forward, "node").select("pos", "feats")
    rows = rows.repartitionById(tasks, F.pmod(F.floor(F.col("pos") * (tasks / total)).cast("int"), F.lit(tasks))).sortWithinPartitions("pos")

    def reduced(pos: list, sizes: list, feats: list) -> pa.RecordBatch:
        at, feature = np.repeat(np.concatenate(pos), np.concatenate(sizes)), np.concatenate(feats)
        order = np.argsort(feature, kind="stable")
        feature, place = feature[order], at[order]
        starts = np.nonzero(np.concatenate([[True], feature[1:] != feature[:-1]]))[0]
        bits = np.concatenate([[0.0], np.log2(np.maximum(place[1:] - place[:-1], 1).astype(np.float64))])
        bits[starts] = 0.0
        ends = np.append(starts[1:], len(feature))
        columns = feature[starts], np.full(len(starts), at[0]), ends - starts, place[starts], place[ends - 1], np.add.reduceat(bits, starts)
        return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["feature", "c", "m", "first", "last", "inner"])

    def work(batches):
        held: tuple[list, list, list] = ([], [], [])
        entries = 0
        for batch in batches:
            lists = batch.column("feats")
            flat = lists.flatten().to_numpy(zero_copy_only=False)
            if not len(flat):
                continue
            held[0].append(batch.column("pos").to_numpy().copy())
            held[1].append(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64))
            held[2].append(flat.copy())
            entries += len(flat)
            if entries >= RUN:
                yield reduced(*held)
                held, entries = ([], [], []), 0
        if entries:
            yield reduced(*held)

    return _led(rows.mapInArrow(work, "feature long, c long, m long, first long, last long, inner double"), F.log2)


def gap_array(positions: Column) -> Column:
    """Gaps of an ascending array of positions."""
    return F.zip_with(positions, F.concat(F.array(F.lit(-1).cast("long")), F.slice(positions, 1, F.greatest(F.size(positions) - 1, F.lit(0)))), lambda a, b: a - b)


def ungap_array(gap: Column) -> Column:
    """Positions from gaps."""
    start = F.struct(F.lit(-1).cast("long").alias("at"), F.array().cast("array<bigint>").alias("out"))
    return F.aggregate(gap, start, lambda s, x: F.struct((s["at"] + x).alias("at"), F.concat(s["out"], F.array(s["at"] + x)).alias("out")), lambda s: s["out"])


def graph_stats(g: BipartiteGraph) -> DataFrame:
    """n, v, m of the graph."""
    m = g.incidence.agg(F.count(F.lit(1)).alias("m"), F.countDistinct("feature").alias("v"))
    return g.nodes.agg(F.count(F.lit(1)).alias("n")).crossJoin(m).select("n", "v", "m")  # one row each

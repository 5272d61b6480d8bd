"""Drivers of bisection reordering: level-synchronised, partially local, recursive."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import schemas
from ..session import materialise
from . import kernel, level_pass, orders, spread
from .graph import FEW_NODES, RUN, BipartiteGraph, as_number, entries, filter_features
from .kernel import Options

#: Incidences of a graph that one task takes whole.
MAX_ALONE = 40_000_000
#: Incidences that one task takes as a section subtree while others work beside it.
MAX_LOCAL = 20_000_000
#: Incidences of a held graph's section that one task takes for a single level, for which it holds 4 bytes of each.
MAX_LEVEL = 70_000_000
#: Sections for every slot once the work is spread over tasks.
SPREAD = 4
#: Below this many incidences one task does it all.
TINY = 2_000_000
#: From this many incidences on, the levels above that go through several rounds of tasks, each with more sections than the last.
STAGED = 6_000_000


@dataclass(frozen=True)
class ReorderResult:
    ordering: DataFrame  # node, pos
    telemetry: DataFrame  # run, level, lo, n, pass, moved, started, ended


PRESETS: dict[str, dict] = {
    "reference": {"estimator": "exact", "pairing": "sort", "cooling": 0.0, "driver": "recursive"},
    "graph": {"estimator": "exact", "pairing": "sort", "cooling": 1.0, "driver": "levels"},
    "index": {"estimator": "face", "pairing": "sort", "cooling": 1.0, "driver": "levels"},
    "final": {"estimator": "face", "pairing": "median", "cooling": 1.0, "driver": "levels"},
    "quality": {"estimator": "face", "pairing": "median", "cooling": 1.0, "driver": "levels", "min_df": 0, "min_size": 8},
}


def preset(name: str) -> dict:
    return dict(PRESETS[name])


def sections_at(ordering: DataFrame, total: int, level: int) -> DataFrame:
    """State rows (node, pos, lo, n) of a level: arithmetic on positions only."""
    state = ordering.select("node", "pos", F.lit(0).cast("long").alias("lo"), F.lit(total).cast("long").alias("n"))
    for _ in range(level - 1):
        state = level_pass.descend(state)
    return state


def hand_over_level(incidences: int, slots: int, start: int) -> int:
    """The first level whose sections fit tasks; a pass in a task costs far less than one over shuffles."""
    if incidences <= MAX_ALONE:
        return start
    return max(start, 1 + math.ceil(math.log2(incidences / MAX_LOCAL)))


_LOCAL_SCHEMA = "kind int, node long, pos long, level int, lo long, n long, pass int, moved long, started double, ended double"


class _Numbers:
    """Features as numbers from 0, a run of them at a time, so that a large section is held by its numbers only."""

    def __init__(self):
        self.known, self.waiting, self.entries, self.done = None, [], 0, []

    def add(self, feats: np.ndarray) -> None:
        self.waiting.append(feats)
        self.entries += len(feats)
        if self.entries >= RUN:
            self._number()

    def _number(self) -> None:
        feats = np.concatenate(self.waiting)
        self.waiting, self.entries = [], 0
        codes, seen = pd.factorize(feats)
        if self.known is None:
            self.known = pd.Index(seen)
        else:
            at = self.known.get_indexer(seen)
            new = at < 0
            at[new] = len(self.known) + np.arange(int(new.sum()))
            self.known, codes = self.known.append(pd.Index(seen[new])), at[codes]
        self.done.append(codes.astype(np.int32))

    def all(self) -> np.ndarray:
        """Every feature's number; they leave this object on the way, so that they are never held twice."""
        if self.waiting:
            self._number()
        out, at = np.empty(sum(map(len, self.done)), np.int32), 0
        self.done.reverse()
        while self.done:
            c = self.done.pop()
            out[at : at + len(c)] = c
            at += len(c)
        self.known = None
        return out


def _local(o: Options, total: int, level: int, until: int | None):
    """Batches of rows (lo, node, feats) by section and slot -> placed nodes (kind 0) and telemetry (kind 1)."""
    names = [f.split()[0] for f in _LOCAL_SCHEMA.split(", ")]
    types = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}
    schema = pa.schema([(f.split()[0], types[f.split()[1]]) for f in _LOCAL_SCHEMA.split(", ")])

    def rows(frame: pd.DataFrame):
        full = frame.reindex(columns=names, fill_value=0)
        for at in range(0, len(full), 100_000):
            yield pa.RecordBatch.from_pandas(full[at : at + 100_000], schema=schema, preserve_index=False)

    def section(lo: int, nodes: list, sizes: list, numbers: _Numbers):
        placed, log, below = kernel.bisect(np.concatenate(nodes), np.concatenate([[0], np.cumsum(np.concatenate(sizes))]), numbers.all(), lo, total, o, level, until, own=True)
        below = below[below["n"] > 0].sort_values("lo")
        pos = lo + np.arange(len(placed))
        yield from rows(pd.DataFrame({"kind": 0, "node": placed, "pos": pos, "lo": np.repeat(below["lo"].to_numpy(), below["n"]), "n": np.repeat(below["n"].to_numpy(), below["n"])}))
        yield from rows(log.assign(kind=1))

    def work(batches):
        held: tuple[list, list, _Numbers] = ([], [], _Numbers())
        now = None
        for batch in batches:
            lo = batch.column("lo").to_numpy()
            cuts = [0, *(np.nonzero(np.diff(lo))[0] + 1).tolist(), len(lo)]
            for a, z in zip(cuts, cuts[1:], strict=False):
                if z == a:
                    continue
                if now is not None and lo[a] != now:
                    yield from section(now, *held)
                    held = ([], [], _Numbers())
                now = int(lo[a])
                feats = batch.column("feats").slice(a, z - a)
                held[0].append(batch.column("node").slice(a, z - a).to_numpy().copy())
                held[1].append(pc.fill_null(pc.list_value_length(feats), 0).to_numpy(zero_copy_only=False).astype(np.int64))
                flat = feats.flatten().to_numpy(zero_copy_only=False)
                if len(flat):
                    held[2].add(flat.copy())
        if now is not None:
            yield from section(now, *held)

    return work


def _in_tasks(forward: DataFrame, state: DataFrame, o: Options, total: int, level: int, until: int | None, slots: int, written: bool) -> DataFrame:
    """Sections go whole to tasks, by ranges of slots, and their rows reach Python as a stream.

    Where lists lie in files and nodes are few, lists are shuffled once, and nodes without any join them there.
    """
    if written and total <= FEW_NODES:
        rows = forward.join(F.broadcast(state), "node").select("lo", "pos", "node", "feats")
        bare = state.join(F.broadcast(forward.select("node")), "node", "left_anti")
        rows = rows.unionByName(bare.select("lo", "pos", "node", F.lit(None).cast("array<bigint>").alias("feats")))
    else:
        rows = state.join(forward, "node", "left").select("lo", "pos", "node", "feats")
    sections = 2 ** min(level - 1, 40)
    tasks = max(1, min(sections, 2 * SPREAD * slots, total))
    at = F.floor((F.col("lo") + 1) * (tasks / max(1, total))).cast("int")  # the ranges' bounds only spread the work
    return rows.repartitionById(tasks, F.pmod(at, F.lit(tasks))).sortWithinPartitions("lo", "pos").select("lo", "node", "feats").mapInArrow(_local(o, total, level, until), _LOCAL_SCHEMA)


def stops(level: int, slots: int, incidences: int) -> list[int | None]:
    """The levels at which rounds of tasks end that finish all sections from ``level`` on (None: the last level).

    One round for a small graph, or where sections outnumber slots.  Else a round ends at the level that has SPREAD
    sections a slot; the few sections above it keep few tasks busy, so that a large graph gets a round for the first
    level, one for the next two, and so on.
    """
    spread = 1 + math.ceil(math.log2(SPREAD * max(1, slots)))
    if level >= spread or incidences <= TINY:
        return [None]
    if incidences < STAGED:
        return [spread, None]
    out, step = [], 1
    while level < spread:
        level, step = level + step, step + 1
        out.append(level)
    return [*out, None]


def to_local(incidence: DataFrame, state: DataFrame, o: Options, total: int, level: int, run: str, forward: DataFrame | None = None, size: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Finish every section's subtree in tasks, in the rounds that :func:`stops` gives: the ordering, and telemetry."""
    slots = state.sparkSession.sparkContext.defaultParallelism
    held = forward is not None
    if size is None:
        size = entries(forward) if held else incidence.count()
    rounds = stops(level, slots, size)
    if not held:
        forward = incidence.groupBy("node").agg(F.collect_list(F.col("feature").cast("long")).alias("feats"))
        if len(rounds) > 1:
            forward = materialise(forward, "forward")
    logs = []
    for until in rounds:
        done = materialise(_in_tasks(forward, state, o, total, level, until, slots, held or len(rounds) > 1), "local" if until is None else "top")
        logs.append(done.where("kind = 1").select(F.lit(run).alias("run"), "level", "lo", "n", "pass", "moved", "started", "ended"))
        state, level = done.where("kind = 0").select("node", "pos", "lo", "n"), until
    return state.select("node", "pos"), reduce(DataFrame.unionByName, logs)


def run_level(incidence: DataFrame, state: DataFrame, o: Options, level: int, run: str, log: list) -> DataFrame:
    """All passes of one level over all its sections; those without moves drop out.

    Of a held graph ``incidence`` is its :class:`.spread.Spread`, which the level changes, and ``state`` a list of sections (lo, n).
    """
    if isinstance(incidence, spread.Spread):
        return _held_level(incidence, state, o, level, run, log)
    seen = state.agg(F.max("n").alias("n"), F.countDistinct("lo").alias("c")).first()
    largest, sections = seen["n"] or 0, seen["c"]
    done = None
    for number in range(kernel.pass_cap(o)):
        t0 = time.time()
        after = materialise(level_pass.run_pass(incidence, state, number, o, largest, sections), "pass")
        moved = after.groupBy("lo", "n").agg(F.sum(F.col("moved").cast("long")).alias("moved")).collect()  # one row a section
        t1 = time.time()
        log += [(run, level, r["lo"], r["n"], number, r["moved"], t0, t1) for r in moved]
        still = [(r["lo"],) for r in moved if r["moved"]]
        state = after.drop("moved")
        if not still:
            break
        if len(still) < len(moved):
            active = F.broadcast(state.sparkSession.createDataFrame(still, "lo long"))
            rest = state.join(active, "lo", "left_anti").select("node", "pos", "lo", "n")
            done = rest if done is None else done.unionByName(rest)
            state = state.join(active, "lo", "left_semi").select("node", "pos", "lo", "n")
    return state if done is None else state.unionByName(done)


def _held_level(placed: spread.Spread, sections: list[tuple[int, int]], o: Options, level: int, run: str, log: list) -> None:
    """One level of a held graph: by blocks, or in tasks where sections fit them for as long as this level."""
    total = len(placed.node)
    if placed.graph.size * max(n for _, n in sections) / total > MAX_LEVEL:
        placed.run_level(sections, o, level, run, log)
        return
    slots = placed.spark.sparkContext.defaultParallelism
    done = materialise(_in_tasks(placed.graph.forward, placed.state(sections), o, total, level, level + 1, slots, True), "top")
    placed.place(done.where("kind = 0").select("node", "pos"))
    log += [(run, *r) for r in done.where("kind = 1").select("level", "lo", "n", "pass", "moved", "started", "ended").collect()]


def reorder(
    g: BipartiteGraph,
    initial: DataFrame | None = None,
    estimator: str = "face",
    pairing: str = "median",
    cooling: float | Callable[[int], float] = 1.0,
    driver: str = "levels",
    max_passes: int = 20,
    min_size: int = 16,
    start_level: int = 1,
    local_from_level: int | str = "auto",
    min_df: int = 0,
    max_df_ratio: float | None = None,
    placement: str = "slot",
    depth_rule: str = "size",
    limit_rule: str = "passes",
    run: str = "run",
) -> ReorderResult:
    """Renumber the nodes of ``g``.

    Starts from ``initial`` (default: length order), works on levels from ``start_level``,
    and hands sections to in-task kernels from ``local_from_level`` on (``auto``: where they
    fit a task and outnumber the slots; a number beyond the depth keeps all passes distributed).
    ``cooling`` is the threshold's rise a pass, or any function of the pass that does not fall.
    Features outside [min_df, max_df_ratio * N] do not take part (no bound if None).
    """
    o = Options(estimator, pairing, cooling if callable(cooling) else float(cooling), max_passes, min_size, placement, depth_rule, limit_rule)
    spark = g.nodes.sparkSession
    ordering = initial if initial is not None else orders.length_order(g)
    total = ordering.count()
    used = g if max_df_ratio is None and not min_df else filter_features(g, min_df, 1.0 if max_df_ratio is None else max_df_ratio)
    forward = used.forward
    incidence = used.incidence.select("node", "feature")
    if forward is None:
        # written once: every pass reads it twice, and features need no more than a number
        incidence = materialise(incidence.select("node", as_number(F.col("feature"), dict(incidence.dtypes)["feature"]).alias("feature")), "incidence")
    log: list[tuple] = []
    if driver == "recursive" and local_from_level == "auto":
        local_from_level = 1_000
    if local_from_level == "auto":
        local_from_level = hand_over_level(0 if total <= 1000 else incidence.count() if forward is None else used.size, spark.sparkContext.defaultParallelism, start_level)
    size = None if forward is None else used.size
    placed = None
    if forward is not None and int(local_from_level) > start_level:
        if 0 < total <= spread.NODES:
            placed = spread.Spread(used, ordering)
        else:
            incidence = materialise(incidence, "incidence")
    if driver == "recursive":
        ordering, logs = _recursive(incidence, ordering, o, total, start_level, int(local_from_level), run, log, forward, size, placed)
        return ReorderResult(ordering, reduce(DataFrame.unionByName, logs, _log_table(spark, log)))
    if placed is not None:
        return _spread(incidence, placed, o, total, start_level, int(local_from_level), run, log, forward, size)
    state = sections_at(ordering, total, start_level)
    level = start_level
    settled = None
    sizes = kernel.section_sizes(total, 0, start_level - 1) if start_level < 24 else None
    while level < int(local_from_level):
        smallest_first = state.agg(F.max("n")).first()[0] if sizes is None else max((n for _, n in sizes), default=0)
        if not smallest_first or not kernel.goes_on(int(smallest_first), level, total, o):
            break
        small = ~_goes_on_column(o, level, total)
        rest = state.where(small).select("node", "pos")
        settled = rest if settled is None else settled.unionByName(rest)
        state = level_pass.descend(run_level(incidence, state.where(~small), o, level, run, log))
        state = materialise(state, "level")
        level += 1
        sizes = None
    else:
        placed, tele = to_local(incidence, state, o, total, level, run, forward, size)
        ordering = placed if settled is None else placed.unionByName(settled)
        return ReorderResult(ordering, tele.unionByName(_log_table(spark, log)) if log else tele)
    placed = state.select("node", "pos")
    return ReorderResult(placed if settled is None else placed.unionByName(settled), _log_table(spark, log))


def _spread(incidence: DataFrame, placed: spread.Spread, o: Options, total: int, level: int, local_from: int, run: str, log: list, forward: DataFrame, size: int) -> ReorderResult:
    """Levels of a held graph one after another, then tasks for whole sections."""
    while level < local_from:
        sections = [(lo, n) for lo, n in kernel.section_sizes(total, 0, level - 1) if kernel.goes_on(n, level, total, o)]
        if not sections:
            return ReorderResult(placed.state([(0, total)]).select("node", "pos"), _log_table(incidence.sparkSession, log))
        run_level(placed, sections, o, level, run, log)
        level += 1
    ordering, tele = to_local(incidence, placed.state([s for s in kernel.section_sizes(total, 0, level - 1) if s[1]]), o, total, level, run, forward, size)
    return ReorderResult(ordering, tele.unionByName(_log_table(incidence.sparkSession, log)))


def _goes_on_column(o: Options, level: int, total: int):
    if o.depth_rule == "floor" and level > int(math.floor(math.log2(max(1, total / o.min_size)))):
        return F.lit(False)
    return (F.col("n") > o.min_size) & (F.col("n") >= 2)


def _log_table(spark, log: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(a, int(b), int(c), int(d), int(e), int(f), float(x), float(y)) for a, b, c, d, e, f, x, y in log], schemas.TELEMETRY)


def _recursive(incidence, ordering, o: Options, total: int, start: int, local_from: int, run: str, log: list, forward: DataFrame | None = None, size: int | None = None, placed: spread.Spread | None = None) -> tuple[DataFrame, list[DataFrame]]:
    """One job chain a section, children after their parent, siblings side by side.

    A reference executor for tests and for showing the cost of scheduling many small jobs.
    """
    parts: list[DataFrame] = []
    logs: list[DataFrame] = []

    whole: list[tuple[int, int]] = []  # sections of a graph in blocks that go to tasks, all at once

    def section(state: DataFrame | None, lo: int, n: int, level: int) -> None:
        if level >= local_from and kernel.goes_on(n, level, total, o):
            if placed is not None:
                whole.append((lo, n))
                return
            done, tele = to_local(incidence, state, o, total, level, run, forward, size)
            parts.append(done)
            logs.append(tele)
            return
        if not kernel.goes_on(n, level, total, o):
            parts.append((placed.state([(lo, n)]) if placed is not None else state).select("node", "pos"))
            return
        if placed is not None:
            run_level(placed, [(lo, n)], o, level, run, log)
            below = None
        else:
            below = materialise(level_pass.descend(run_level(incidence, state, o, level, run, log)), "section")
        left = n // 2
        children = [(lo, left), (lo + left, n - left)]
        with ThreadPoolExecutor(2) as pool:
            jobs = [pool.submit(section, below if below is None else below.where(F.col("lo") == a), a, k, level + 1) for a, k in children if k]
            for j in jobs:
                j.result()

    top = None if placed is not None else sections_at(ordering, total, start)
    for a, n in kernel.section_sizes(total, 0, start - 1):
        if n:
            section(top if top is None else top.where(F.col("lo") == a), a, n, start)
    if whole:
        done, tele = to_local(incidence, placed.state(sorted(whole)), o, total, max(start, local_from), run, forward, size)
        parts.append(done)
        logs.append(tele)
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return (ordering if out is None else out), logs


def reorder_preset(g: BipartiteGraph, name: str, **changes) -> ReorderResult:
    return reorder(g, **(preset(name) | changes))


__all__ = ["Options", "PRESETS", "ReorderResult", "preset", "reorder", "reorder_preset", "sections_at"]

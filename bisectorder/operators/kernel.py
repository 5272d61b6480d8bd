"""One section's subtree on arrays: level by level, in the memory of one task.

Sections of a level are worked on together, a batch of them in one sweep over flat arrays, so that many small
sections cost no more calls than a large one.  Same integer arithmetic and same total order as the distributed passes, so the level at
which sections are handed over never changes the result.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd

from .gains import UNIT, np_fixed, np_gain, np_tables, np_values


#: Incidences that one sweep of a pass holds as temporary arrays.
SWEEP = 2_000_000
#: Batches with more incidences than this are cut in two at the next level.
BATCH = 1_000_000
#: Up to this many incidences in a task, numbers are as wide as the machine's own and need no conversion when they look up values.
WIDE = 16_000_000


@dataclass(frozen=True)
class Options:
    """How a section is worked on; see :func:`bisectorder.operators.engine.reorder`."""

    estimator: str = "face"
    pairing: str = "median"  # "sort", or "sampled": as median, with pivots from a sample in the task
    cooling: float | Callable[[int], float] = 1.0  # threshold rises by this much a pass, or is this function of the pass; 0: off
    max_passes: int = 20
    min_size: int = 16
    placement: str = "slot"  # or "strength"
    depth_rule: str = "size"  # or "floor"
    limit_rule: str = "passes"  # or "repeat": that many repeats after the first pass


def section_sizes(n: int, lo: int, level: int) -> list[tuple[int, int]]:
    """(lo, n) of a section's descendants ``level`` levels below."""
    out = [(lo, n)]
    for _ in range(level):
        out = [x for a, k in out for x in ((a, k // 2), (a + k // 2, k - k // 2))]
    return out


def pass_cap(o: Options) -> int:
    return o.max_passes + (o.limit_rule == "repeat")


def threshold(o: Options, number: int) -> float:
    """By how much a right node's bias is raised in a pass (first: 0)."""
    return float(o.cooling(number)) if callable(o.cooling) else o.cooling * number


def goes_on(n: int, level: int, total: int, o: Options) -> bool:
    """Whether a section of n nodes at this level (top: 1) is partitioned."""
    if n <= o.min_size or n < 2:
        return False
    if o.depth_rule == "floor":
        return level <= int(np.floor(np.log2(total / o.min_size)))
    return True


def select_left(key: np.ndarray, n1: int) -> np.ndarray:
    """Marks the n1 smallest keys; earlier slots win ties (left side first, then the smaller slot)."""
    out = np.zeros(len(key), bool)
    if n1 <= 0:
        return out
    pivot = np.partition(key, n1 - 1)[n1 - 1]
    out = key < pivot
    ties = np.nonzero(key == pivot)[0]
    out[ties[: n1 - int(out.sum())]] = True
    return out


def select_left_sampled(key: np.ndarray, n1: int, small: int = 600) -> np.ndarray:
    """The same set; the pivot is looked for between two keys of a sorted sample that bracket its expected rank.

    Where the bracket misses, the search goes on below or above it, so that the result never depends on the sample.
    """
    if n1 <= 0:
        return np.zeros(len(key), bool)
    rng = np.random.default_rng(len(key))
    active, want = key, n1
    while len(active) > small:
        size = int(len(active) ** (2 / 3))
        sample = np.sort(active[rng.integers(0, len(active), size)])
        at, slack = want * size // len(active), int(np.sqrt(size * np.log(size))) + 1
        low, high = sample[max(0, at - slack)], sample[min(size - 1, at + slack)]
        below, above = active < low, active > high
        before, inside = int(below.sum()), int(len(active) - below.sum() - above.sum())
        if want <= before:
            active = active[below]
        elif want > before + inside:
            active, want = active[above], want - before - inside
        elif inside < len(active):
            active, want = active[~below & ~above], want - before
        else:
            break  # no key lies outside the bracket
    pivot = np.partition(active, want - 1)[want - 1]
    out = key < pivot
    out[np.nonzero(key == pivot)[0][: n1 - int(out.sum())]] = True
    return out


def select_left_sorted(key: np.ndarray, n1: int) -> np.ndarray:
    """The same set by sorting both halves and walking them in pairs until no pair gains."""
    n = len(key)
    left = np.lexsort((-np.arange(n1), -key[:n1]))  # strongest to leave first; among equals the larger slot
    right = np.lexsort((np.arange(n - n1), key[n1:])) + n1
    k = min(len(left), len(right))
    stop = np.nonzero(key[left[:k]] <= key[right[:k]])[0]
    k = int(stop[0]) if len(stop) else k
    out = np.zeros(n, bool)
    out[:n1] = True
    out[left[:k]] = False
    out[right[:k]] = True
    return out


def select_sections(key: np.ndarray, section: np.ndarray, n: np.ndarray, pairing: str) -> np.ndarray:
    """Marks the n div 2 smallest keys of each section, as :func:`select_left` does; keys lie by section and slot."""
    n1 = n // 2
    if len(n) == 1 or pairing == "sampled":
        select = {"sort": select_left_sorted, "sampled": select_left_sampled}.get(pairing, select_left)
        ends = np.cumsum(n)
        return np.concatenate([select(key[e - k : e], int(k // 2)) for e, k in zip(ends, n, strict=True)])
    begin = np.cumsum(n) - n
    at = np.arange(len(key))
    if pairing != "sort":
        ranked = np.lexsort((key, section))
        out = np.zeros(len(key), bool)
        out[ranked] = at - np.repeat(begin, n) < np.repeat(n1, n)
        return out
    out = at - np.repeat(begin, n) < np.repeat(n1, n)  # the left halves
    left, right = np.nonzero(out)[0], np.nonzero(~out)[0]
    left = left[np.lexsort((-left, -key[left], section[left]))]
    right = right[np.lexsort((right, key[right], section[right]))]
    n2 = n - n1
    partner = right[np.arange(len(left)) - np.repeat(np.cumsum(n1) - n1, n1) + np.repeat(np.cumsum(n2) - n2, n1)]
    gains = key[left] > key[partner]
    out[left[gains]] = False
    out[partner[gains]] = True
    return out


def movers(key: np.ndarray, section: np.ndarray, n: np.ndarray, right: np.ndarray, active: np.ndarray, o: Options) -> tuple[np.ndarray, np.ndarray]:
    """Places of the nodes that leave the left halves of active sections, and of those that come in their stead; all by section and slot."""
    left = select_sections(key, section, n, o.pairing)
    out_l, in_r = np.nonzero(~left & ~right & active[section])[0], np.nonzero(left & right & active[section])[0]
    if o.placement == "strength":
        out_l = out_l[np.lexsort((-out_l, -key[out_l], section[out_l]))]
        in_r = in_r[np.lexsort((in_r, key[in_r], section[in_r]))]
    return out_l, in_r


@dataclass
class Batch:
    """Sections of one level, one after another; nodes in the order of their slots.

    ``ids`` numbers the pairs of section and feature, node by node (``sizes``).  A feature that only one node of a
    section holds pulls on that node by a value of the section and the side, below as well: it is only counted
    (``singles``).
    """

    nodes: np.ndarray
    sizes: np.ndarray
    singles: np.ndarray
    ids: np.ndarray
    lo: np.ndarray  # of each section
    n: np.ndarray

    def reordered(self, order: np.ndarray, sections: np.ndarray) -> Batch:
        """The nodes at the places ``order``, which are all those of the marked sections."""
        begin, sizes = np.cumsum(self.sizes) - self.sizes, self.sizes[order]
        ids = np.empty(int(sizes.sum()), self.ids.dtype)
        for x, y, p, q in sweeps(sizes):
            own = sizes[x:y]
            ids[p:q] = self.ids[np.repeat(begin[order[x:y]] - (np.cumsum(own) - own), own) + np.arange(q - p)]
        return Batch(self.nodes[order], sizes, self.singles[order], ids, self.lo[sections], self.n[sections])

    def halved(self) -> Batch:
        """The same nodes in sections one level down; ``ids`` tells the halves' features apart, those of a section side by side."""
        left = self.n // 2
        lo, n = np.stack([self.lo, self.lo + left], 1).ravel(), np.stack([left, self.n - left], 1).ravel()
        top = int(self.ids.max()) + 1 if len(self.ids) else 0
        right = np.repeat(np.arange(len(n)) % 2 * top, n).astype(self.ids.dtype)
        for x, y, p, q in sweeps(self.sizes):
            self.ids[p:q] += np.repeat(right[x:y], self.sizes[x:y])
        return replace(self, lo=lo, n=n)

    def cut(self) -> list[Batch]:
        """In parts of BATCH incidences at most, or of one section."""
        if len(self.n) < 2 or len(self.ids) <= BATCH:
            return [self]
        s = len(self.n) // 2
        x = int(self.n[:s].sum())
        p = int(self.sizes[:x].sum())
        parts = (slice(0, x), slice(0, p), slice(0, s)), (slice(x, None), slice(p, None), slice(s, None))
        return [b for a, i, k in parts for b in Batch(self.nodes[a], self.sizes[a], self.singles[a], self.ids[i], self.lo[k], self.n[k]).cut()]


def sweeps(sizes: np.ndarray) -> list[tuple[int, int, int, int]]:
    """(first node, end node, first incidence, end incidence) of runs of nodes with about SWEEP incidences."""
    ends = np.cumsum(sizes)
    out, a, p = [], 0, 0
    while a < len(sizes):
        b = max(a + 1, int(np.searchsorted(ends, p + SWEEP, "right")))
        q = int(ends[b - 1])
        out.append((a, b, p, q))
        a, p = b, q
    return out


def without_singles(b: Batch, ranked: bool = False) -> tuple[Batch, np.ndarray]:
    """Features of one node moved from ``ids`` to ``singles``, the others numbered anew; and their counts.

    The numbers take the place of the old ones.  ``ranked`` numbers the most frequent ones first, so that what is looked up most lies close together.
    """
    top = int(b.ids.max()) + 1 if len(b.ids) else 0
    df = np.zeros(top, np.int64)
    for _, _, p, q in sweeps(b.sizes):
        df += np.bincount(b.ids[p:q], minlength=top)
    kept = df > 1
    number, df = (np.cumsum(kept) - 1).astype(b.ids.dtype), df[kept]
    if ranked:
        by_count = np.argsort(-df, kind="stable")
        rank = np.empty(len(df), b.ids.dtype)
        rank[by_count] = np.arange(len(df))
        number[kept], df = rank, df[by_count]
    singles, sizes, end = b.singles.copy(), b.sizes.copy(), 0
    for x, y, p, q in sweeps(b.sizes):
        own = b.ids[p:q]
        stays = kept[own]
        left = number[own[stays]]
        b.ids[end : end + len(left)] = left  # what is left never overtakes what is still to be read
        end += len(left)
        before = np.concatenate([[0], np.cumsum(stays)])
        ends = np.cumsum(b.sizes[x:y])
        sizes[x:y] = before[ends] - before[ends - b.sizes[x:y]]
        singles[x:y] += b.sizes[x:y] - sizes[x:y]
    ids = b.ids[:end]
    return replace(b, singles=singles, sizes=sizes, ids=ids), df


def node_sums(value: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Sums of consecutive runs of ``sizes`` values; 0 for none."""
    out = np.zeros(len(sizes), np.int64)
    some = np.nonzero(sizes)[0]
    if len(some):
        out[some] = np.add.reduceat(value, (np.cumsum(sizes) - sizes)[some])
    return out


def _tables(o: Options, df: np.ndarray, n: np.ndarray) -> list[np.ndarray]:
    """Parts of the values for all counts that occur, once for each size in ``n``: sections of a level have two at most."""
    width = int(df.max(initial=0)) + 1
    return [np.concatenate(t) for t in zip(*(np_tables(o.estimator, width, int(k // 2), int(k - k // 2)) for k in n), strict=True)]


def _values(o: Options, df: np.ndarray, r: np.ndarray, tables: list[np.ndarray], at: np.ndarray | None) -> list[np.ndarray]:
    """What features with ``r`` of their ``df`` nodes on the right add to a left node's bias, and to a right one's where that differs.

    ``at``: where the tables for a feature's section begin (None: at their start).
    """
    l = df - r
    return np_values(o.estimator, tables, *((l, r) if at is None else (l + at, r + at)))


def passes(b: Batch, df: np.ndarray, o: Options, note: Callable, first: int = 0) -> np.ndarray:
    """The passes from ``first`` on over a batch: the place in the batch of the node that ends in each slot.

    ``note(lo, n, pass, moved, started, ended)`` is told of all sections that are still worked on.
    """
    section = np.repeat(np.arange(len(b.n)), b.n)  # of a slot; of a node as well, as none leaves its section
    n1, n2 = b.n // 2, b.n - b.n // 2
    node_at = np.arange(len(b.nodes))
    right = node_at - np.repeat(np.cumsum(b.n) - b.n, b.n) >= np.repeat(n1, b.n)  # of a slot
    side = right.copy()  # of a node
    runs, k = sweeps(b.sizes), len(df)
    kinds, of_section = np.unique(b.n, return_inverse=True)
    many = o.estimator == "exact" and len(kinds) > 1  # only there half sizes matter, and differ
    of_id = np.zeros(k if many else 0, np.int64)
    r = np.zeros(k, np.int64)
    for x, y, p, q in runs:
        own = b.ids[p:q]
        if many:
            of_id[own] = np.repeat(of_section[section[x:y]], b.sizes[x:y])
        r += np.bincount(own[np.repeat(side[x:y], b.sizes[x:y])], minlength=k)
    tables = _tables(o, df, kinds if many else kinds[:1])
    base = of_id * (len(tables[0]) // len(kinds)) if many else None
    two = o.estimator != "face"  # a feature has one value a side then; an id and its node's side stand in one number
    if two:
        for x, y, p, q in runs:
            b.ids[p:q] = 2 * b.ids[p:q] + np.repeat(side[x:y], b.sizes[x:y])
    begin = np.cumsum(b.sizes) - b.sizes
    looked_up = np.empty(max((q - p for _, _, p, q in runs), default=0), np.int64)
    value, seen = np.empty(0, np.int64), r
    narrowed = False
    one, none = np.ones(len(b.n), np.int64), np.zeros(len(b.n), np.int64)
    alone_left = b.singles * np_fixed(np_gain(o.estimator, one, n1, none, n2))[section]
    alone_right = b.singles * np_fixed(-np_gain(o.estimator, one, n2, none, n1))[section]
    active = np.ones(len(b.n), bool)
    for number in range(first, pass_cap(o)):
        t0 = time.time()
        changed = np.nonzero(r != seen)[0] if len(value) else ()
        if len(value) and 2 * len(changed) < k:
            for_side = _values(o, df[changed], r[changed], tables, None if base is None else base[changed])
            for offset, v in enumerate(for_side):
                value[len(for_side) * changed + offset] = v
        else:
            for_side = _values(o, df, r, tables, base)
            value = np.stack(for_side, 1).ravel()
        seen = r.copy()
        key = np.where(side, alone_right, alone_left)
        for x, y, p, q in runs:
            if p < q:
                key[x:y] += node_sums(np.take(value, b.ids[p:q], out=looked_up[: q - p], mode="clip"), b.sizes[x:y])
        key = key[node_at]  # from here on by slot
        key[right] += int(round(threshold(o, number) * UNIT))
        out_l, in_r = movers(key, section, b.n, right, active, o)
        moved = 2 * np.bincount(section[out_l], minlength=len(b.n))
        gone, come = node_at[out_l], node_at[in_r]
        node_at[out_l], node_at[in_r] = come, gone
        side[gone], side[come] = True, False
        for nodes, sign in ((gone, 1), (come, -1)):
            nodes = np.sort(nodes)
            sizes = b.sizes[nodes]
            for x, y, p, q in sweeps(sizes):
                own = sizes[x:y]
                at = np.repeat(begin[nodes[x:y]] - (np.cumsum(own) - own), own) + np.arange(q - p)
                ids = b.ids[at]
                r += sign * np.bincount(ids >> 1 if two else ids, minlength=k)
                if two:
                    b.ids[at] = ids ^ 1
        note(b.lo[active], b.n[active], number, moved[active], t0, time.time())
        active &= moved > 0
        if not active.any():
            break
        if number + 1 < pass_cap(o) and 2 * b.n[active].sum() <= len(b.nodes):  # go on with the moving sections only
            narrowed = True
            break
    if two:
        np.right_shift(b.ids, 1, out=b.ids)
    if narrowed:
        places = np.nonzero(active[section])[0]
        rest, df = without_singles(b.reordered(node_at[places], active))
        node_at[places] = node_at[places][passes(rest, df, o, note, number + 1)]
    return node_at


def bisect(nodes: np.ndarray, indptr: np.ndarray, feats: np.ndarray, lo: int, total: int, o: Options, level: int = 1, until: int | None = None, own: bool = False) -> tuple[np.ndarray, pd.DataFrame, pd.DataFrame]:
    """Order the section's nodes (given in the order of their slots) down to the smallest sections, or to level ``until``.

    ``nodes[i]`` has the features ``feats[indptr[i]:indptr[i+1]]`` (numbered from 0).
    Returns the nodes by slot, telemetry (level, lo, n, pass, moved, started, ended), and the sections (lo, n) that
    are left at level ``until``; smaller ones that need no more work are among them as they are.  With ``own``, ``feats``
    may be written over.
    """
    out, log, ended = np.array(nodes, np.int64), [], []
    ids = np.asarray(feats)
    del feats
    kind = np.int64 if len(ids) <= WIDE else np.int32
    ids = np.array(ids, kind, copy=None if own else True) if not len(ids) or ids.max() < 2**31 else np.unique(ids, return_inverse=True)[1].astype(kind)
    sizes = np.diff(np.asarray(indptr, np.int64))
    batches = [Batch(out.copy(), sizes, np.zeros(len(out), np.int64), ids, np.array([lo], np.int64), np.array([len(out)], np.int64))]
    del ids, sizes
    while batches and level != until:
        below = []
        while batches:
            b = batches.pop()
            on = (b.n > o.min_size) & (b.n >= 2)
            if o.depth_rule == "floor":
                on &= level <= int(np.floor(np.log2(max(1, total / o.min_size))))
            ended += [(b.lo[~on], b.n[~on])]
            if not on.any():
                continue
            if not on.all():
                b = b.reordered(np.nonzero(np.repeat(on, b.n))[0], on)
            b, df = without_singles(b, ranked=not log)

            def note(at, n, number, moved, t0, t1, level=level):
                log.append(pd.DataFrame({"level": level, "lo": at, "n": n, "pass": number, "moved": moved, "started": t0, "ended": t1}))

            order = passes(b, df, o, note)
            out[np.repeat(b.lo - lo - (np.cumsum(b.n) - b.n), b.n) + np.arange(len(b.nodes))] = b.nodes[order]
            if level + 1 == until:  # nothing is left to do: lists are not put into their nodes' order
                below.append(replace(b, ids=b.ids[:0], sizes=np.zeros_like(b.sizes)).halved())
                continue
            b = b.reordered(order, np.ones(len(b.n), bool))
            below += b.halved().cut()
        batches = below
        level += 1
    ended += [(b.lo, b.n) for b in batches]
    telemetry = pd.concat(log, ignore_index=True) if log else pd.DataFrame({c: [] for c in ("level", "lo", "n", "pass", "moved", "started", "ended")})
    return out, telemetry, pd.DataFrame({"lo": np.concatenate([a for a, _ in ended]), "n": np.concatenate([n for _, n in ended])})


def bisect_section(nodes: np.ndarray, indptr: np.ndarray, feats: np.ndarray, lo: int, total: int, o: Options, level: int = 1, run: str = "") -> tuple[np.ndarray, list[tuple]]:
    """As :func:`bisect`: the nodes by slot and telemetry rows (run, level, lo, n, pass, moved, started, ended)."""
    order, log, _ = bisect(nodes, indptr, feats, lo, total, o, level)
    return order, [(run, *r) for r in log.itertuples(index=False)]

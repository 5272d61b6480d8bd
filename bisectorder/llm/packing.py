"""Packing by minimum bin slack, with a bitset for the subset sums.

A document longer than a window first fills whole windows.  The remaining lengths
form a multiset; for each window the largest remaining length is fixed, a bitset of
reachable sums (one shift per power-of-two bundle of equal lengths) shows the
fill closest to the capacity, and backtracking gives the counts, which are used as often
as the multiset allows.  What then still leaves slack is filled by cutting one
further piece, since documents may be cut anywhere.

Tasks pack groups of bounded size where the rows lie: no shuffle, and every
group leaves one window with padding at most.  A window whose fill is a power of two
needs no padding.

Defined results: null and empty texts hold the end id alone; repeated rows are
packed each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import documents_of
from .tokens import PieceTokenizer, batches_of, with_end

#: Ids packed together at most (one document at least).
GROUP_IDS = 6_000_000


def best_fill(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """Counts per length whose sum comes closest to ``capacity`` from below."""
    mask = (1 << (capacity + 1)) - 1
    reach, trail = 1, []
    for length in sorted(counts, reverse=True):
        if length > capacity:
            continue
        left, bundle = min(counts[length], capacity // length), 1
        while left:
            k = min(bundle, left)
            new = (reach | (reach << (k * length))) & mask
            trail.append((length, k, reach))
            reach = new
            left -= k
            bundle *= 2
            if reach >> capacity:
                break
        if reach >> capacity:
            break
    at = reach.bit_length() - 1
    out: dict[int, int] = {}
    for length, k, before in reversed(trail):
        if not (before >> at) & 1:
            out[length] = out.get(length, 0) + k
            at -= k * length
    return out


def pack_lengths(lengths: list[int], capacity: int) -> list[list[tuple[int, int, int]]]:
    """Windows as lists of (document, start, length): every id in exactly one piece."""
    windows: list[list[tuple[int, int, int]]] = []
    waiting: dict[int, list[tuple[int, int]]] = {}
    for d, n in enumerate(lengths):
        whole = n // capacity
        windows += [[(d, i * capacity, capacity)] for i in range(whole)]
        if n % capacity:
            waiting.setdefault(n % capacity, []).append((d, whole * capacity))
    counts = {k: len(v) for k, v in waiting.items()}

    def draw(length: int) -> tuple[int, int]:
        counts[length] -= 1
        if not counts[length]:
            del counts[length]
        return waiting[length].pop()

    while counts:
        top = max(counts)
        counts[top] -= 1
        rest = best_fill({k: c for k, c in counts.items() if c}, capacity - top)
        counts[top] += 1
        rest[top] = rest.get(top, 0) + 1
        times = min(counts[k] // c for k, c in rest.items())
        fill = sum(k * c for k, c in rest.items())
        if fill < capacity:
            times = 1
        for _ in range(times):
            window = [(*draw(k), k) for k, c in rest.items() for _ in range(c)]
            if fill < capacity and counts:  # cut one more piece; its rest waits on
                k = min((x for x in counts if x > capacity - fill), default=max(counts))
                d, start = draw(k)
                used = min(k, capacity - fill)
                window.append((d, start, used))
                if k > used:
                    waiting.setdefault(k - used, []).append((d, start + used))
                    counts[k - used] = counts.get(k - used, 0) + 1
            windows.append(window)
    return windows


def _packer(vocabulary: str, end: int, capacity: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tok = PieceTokenizer(vocabulary, spaces_matter=vocabulary.startswith("byte"))
        next_id = TaskContext.get().partitionId() << 36
        held: list[tuple[list, np.ndarray, np.ndarray]] = []
        n_held = 0

        def flush() -> pa.RecordBatch:
            nonlocal next_id, held, n_held
            names = [d for h in held for d in h[0]]
            sizes = np.concatenate([h[1] for h in held])
            raw = memoryview(np.concatenate([h[2] for h in held]).astype("<u4").tobytes())
            base = (np.cumsum(sizes) - sizes).tolist()
            sizes = sizes.tolist()
            rows = []
            for window in pack_lengths(sizes, capacity):
                offset = 0
                for d, start, n in window:
                    a = 4 * (base[d] + start)
                    rows.append((names[d], start, n, zlib.crc32(raw[a : a + 4 * n]), sizes[d], next_id, offset))
                    offset += n
                next_id += 1
            held, n_held = [], 0
            columns = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], columns)

        for batch in batches:
            names = batch.column("doc_id").to_pylist()
            for i, texts in batches_of(batch.column("text")):
                ids, sizes = with_end(*tok.encode(texts), end)
                held.append((names[i : i + len(texts)], sizes, ids))
                n_held += len(ids)
                if n_held >= GROUP_IDS:
                    yield flush()
        if held:
            yield flush()

    return run


def pack_documents(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", end: int = 1, capacity: int = 2048) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    return documents_of(docs).mapInArrow(
        _packer(vocabulary, end, capacity), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    )

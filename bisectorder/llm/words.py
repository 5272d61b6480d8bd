"""Words and word shingles: one definition for all operators on shingles."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Words of a shingle, and the least similarity of near duplicates.
SHINGLE, SIMILARITY = 5, 0.8


def words(text: Column) -> Column:
    """Lower-case runs of letters and digits.

    Select this as a column of its own before using it in lambdas: inside one it would be
    evaluated again for every element.
    """
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def word_hashes(w: Column) -> Column:
    return F.transform(w, lambda x: F.xxhash64(x))


def shingle_texts(w: Column, k: int) -> Column:
    """Every run of k words."""
    none = F.array().cast("array<string>")
    return F.when(F.size(w) >= k, F.transform(F.sequence(F.lit(1), F.size(w) - (k - 1)), lambda i: F.array_join(F.slice(w, i, k), " "))).otherwise(none)


def shingle_sets(hashes: np.ndarray, sizes: np.ndarray, k: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every text, from its word hashes laid end to end.

    A text of fewer than k words has one shingle of all its words, one without words has none.
    """
    prime, mix = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15)
    h = hashes.view(np.uint64)

    def blend(parts) -> np.ndarray:
        out = np.uint64(len(parts))
        for p in parts:
            out = (out ^ p) * prime
            out = out ^ (out >> np.uint64(32))
        out = out * mix
        return out ^ (out >> np.uint64(29))

    with np.errstate(over="ignore"):
        n = max(0, len(h) - k + 1)
        runs = blend([h[j : j + n] for j in range(k)]) if n else np.empty(0, np.uint64)
        out, at = [], 0
        for size in sizes.tolist():
            if size >= k:
                out.append(np.unique(runs[at : at + size - k + 1]))
            elif size:
                out.append(blend([h[at + j : at + j + 1] for j in range(size)]))
            else:
                out.append(np.empty(0, np.uint64))
            at += size
    return out

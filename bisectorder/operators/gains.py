"""Gain estimators: the pull that a feature exerts on the nodes that hold it, in bits.

A positive value pulls right.  With l and r incidences in halves of n1 and n2 nodes,
moving one incidence from left to right changes the modelled size of the two lists.
Values are rounded once to units of 2**-20 bit: sums of integers do not
depend on order, partitioning or engine.  log2 of 0 counts as 0.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

UNIT = 1 << 20
LOG2_E = 1.4426950408889634
#: Two-digit value of the constant, for comparison with printed tables.
LOG2_E_SHORT = 1.44
ESTIMATORS = ("exact", "linear", "face")


def log2_0(x: Column) -> Column:
    return F.when(x > 0, F.log2(x)).otherwise(F.lit(0.0))


def list_bits(f: Column, n: Column) -> Column:
    """Model size of a list of f entries over n nodes."""
    return f * (F.log2(n) - F.log2(f + 1))


def gain_exact(l: Column, n1: Column, r: Column, n2: Column) -> Column:
    """Exact difference of the model, in a form without differences of large products."""
    inside = lambda x: x * F.log1p(1.0 / F.greatest(x, F.lit(1))) * LOG2_E
    return (log2_0(n1) - log2_0(l) - inside(l)) - (log2_0(n2) - F.log2(r + 1) - inside(r + 1))


def gain_linear(l: Column, r: Column, log2_e: float = LOG2_E) -> Column:
    """Equal halves, logarithm linearised."""
    return F.log2(r + 2) - log2_0(l) - log2_e / (r + 1)


def gain_face(l: Column, r: Column) -> Column:
    """Counts at face value."""
    return log2_0(r) - log2_0(l)


def gain(estimator: str, l: Column, n1: Column, r: Column, n2: Column) -> Column:
    if estimator == "exact":
        return gain_exact(l, n1, r, n2)
    if estimator == "linear":
        return gain_linear(l, r)
    if estimator == "face":
        return gain_face(l, r)
    raise ValueError(f"unknown estimator {estimator!r}")


def fixed(x: Column) -> Column:
    return F.floor(x * UNIT + 0.5).cast("long")


def feature_biases(stats, estimator: str):
    """``l2r`` where the left half holds the feature, ``r2l`` where the right half does, as fixed-point integers."""
    l, r, n1, n2 = F.col("l"), F.col("r"), F.col("n1"), F.col("n2")
    return stats.withColumn("l2r", F.when(l > 0, fixed(gain(estimator, l, n1, r, n2)))).withColumn("r2l", F.when(r > 0, fixed(-gain(estimator, r, n2, l, n1))))


# --- the same on arrays ---------------------------------------------------------

_MEMO = np.concatenate([[0.0], np.log2(np.arange(1, 4096, dtype=np.float64))])


def np_log2(x: np.ndarray) -> np.ndarray:
    """log2 with a memo for small counts."""
    if len(x) and x.max() < len(_MEMO):
        return _MEMO[x]
    return np.where(x < len(_MEMO), _MEMO[np.minimum(x, len(_MEMO) - 1)], np.log2(np.maximum(x, 1).astype(np.float64)))


def _inside(x: np.ndarray) -> np.ndarray:
    return x * np.log1p(1.0 / np.maximum(x, 1)) * LOG2_E


_INSIDE = _inside(np.arange(len(_MEMO)))


def np_inside(x: np.ndarray) -> np.ndarray:
    """x log2(1 + 1/x), 0 for 0, with a memo for small counts."""
    if len(x) and x.max() < len(_INSIDE):
        return _INSIDE[x]
    return np.where(x < len(_INSIDE), _INSIDE[np.minimum(x, len(_INSIDE) - 1)], _inside(x))


def _log2_size(n: int | np.ndarray) -> float | np.ndarray:
    """log2 of section sizes, which are one number, or many that hardly differ; the same float for either."""
    if not isinstance(n, np.ndarray):
        return math.log2(max(n, 1))
    if not len(n):
        return np.empty(0)
    least, most = int(n.min()), int(n.max())
    return np.array([math.log2(max(x, 1)) for x in range(least, most + 1)])[n - least]


def np_gain(estimator: str, l: np.ndarray, n1: int | np.ndarray, r: np.ndarray, n2: int | np.ndarray) -> np.ndarray:
    if estimator == "exact":
        a, b = _log2_size(n1), _log2_size(n2)
        return (a - np_log2(l) - np_inside(l)) - (b - np_log2(r + 1) - np_inside(r + 1))
    if estimator == "linear":
        return np_log2(r + 2) - np_log2(l) - LOG2_E / (r + 1)
    if estimator == "face":
        return np_log2(r) - np_log2(l)
    raise ValueError(f"unknown estimator {estimator!r}")


def np_tables(estimator: str, width: int, n1: int, n2: int) -> list[np.ndarray]:
    """Parts of the gains for counts below ``width``, in units; :func:`np_values` puts them together.

    Scaling by a power of two is exact, so that the parts give the same numbers as :func:`np_gain`.
    """
    x = np.arange(width)
    log2 = np_log2(x)
    if estimator == "face":
        return [UNIT * log2]
    if estimator == "linear":
        return [UNIT * log2, UNIT * np_log2(x + 2), UNIT * (LOG2_E / (x + 1))]
    one, two = (UNIT * (_log2_size(n) - log2 - np_inside(x)) for n in (n1, n2))
    one_more, two_more = (UNIT * (_log2_size(n) - np_log2(x + 1) - np_inside(x + 1)) for n in (n1, n2))
    return [one, two, one_more, two_more]


def np_values(estimator: str, tables: list[np.ndarray], l: np.ndarray, r: np.ndarray) -> list[np.ndarray]:
    """Fixed-point gains of left nodes, and the negative ones of right nodes where they differ; l and r are places in the tables."""
    if estimator == "face":
        return [_rounded(tables[0][r] - tables[0][l])]
    if estimator == "linear":
        log2, log2_more, rest = tables
        return [_rounded(log2_more[r] - log2[l] - rest[r]), _rounded(-(log2_more[l] - log2[r] - rest[l]))]
    one, two, one_more, two_more = tables
    return [_rounded(one[l] - two_more[r]), _rounded(-(two[r] - one_more[l]))]


def _rounded(x: np.ndarray) -> np.ndarray:
    return np.floor(x + 0.5).astype(np.int64)


def np_fixed(x: np.ndarray) -> np.ndarray:
    return np.floor(x * UNIT + 0.5).astype(np.int64)

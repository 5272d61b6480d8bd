"""Sizes of lists under integer codecs, from their published definitions; some with encoder and decoder.

Gap-wise codecs are expressions over the gaps of :func:`bisectorder.operators.graph.gaps`; list-wise ones
(interpolative, partitioned Elias-Fano, reference copying) take positions list by list in Arrow batches.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .graph import BipartiteGraph, gap_sums, gaps, relabel

RUN = 128
#: Rows that a row may copy from, and rows coded together.
COPY_WINDOW, CHUNK_ROWS = 7, 4096


def bit_length(x: Column) -> Column:
    """Bits of a non-negative integer, exactly; 0 for 0."""
    return F.when(x > 0, F.length(F.bin(x))).otherwise(0)


def floor_log2(g: Column) -> Column:
    return bit_length(g) - 1


def vbyte_bits(g: Column) -> Column:
    return F.lit(8) * F.greatest(F.lit(1), F.ceil(bit_length(g - 1) / 7)).cast("long")


def gamma_bits(g: Column) -> Column:
    return 2 * floor_log2(g) + 1


def delta_bits(g: Column) -> Column:
    return floor_log2(g) + 2 * floor_log2(floor_log2(g) + 1) + 1


def bytestream_gap_bytes(g: Column) -> Column:
    x = g - 1
    return F.when(x >= 1 << 24, 4).when(x >= 1 << 16, 3).when(x >= 1 << 8, 2).otherwise(1)


def _per_incidence(bits: DataFrame) -> DataFrame:
    return bits.agg(F.sum("m").alias("incidences"), F.sum("b").cast("long").alias("bits")).select("incidences", "bits", F.round(F.col("bits") / F.col("incidences"), 6).alias("bits_per_id"))


def codec_bits(g: BipartiteGraph, ordering: DataFrame, codec: str) -> DataFrame:
    """One row: incidences, bits, bits_per_id."""
    one = F.count(F.lit(1)).alias("m")
    if codec in ("interpolative", "pef", "reference"):
        return _per_incidence(_list_bits(g, ordering, codec))
    if codec == "fixed32":
        return _per_incidence(relabel(g, ordering).agg(one, (F.count(F.lit(1)) * 32).alias("b")))
    simple = {"gamma": gamma_bits, "delta": delta_bits, "vbyte": vbyte_bits}
    if codec in simple:
        return _per_incidence(gap_sums(g, ordering, simple[codec]))
    if codec == "bytestream":
        per = gap_sums(g, ordering, bytestream_gap_bytes).groupBy("feature").agg(F.sum("m").alias("m"), F.sum("b").alias("bytes"))
        return _per_incidence(per.select("m", (8 * (F.col("bytes") + F.ceil(F.col("m") / 4))).alias("b")))
    if codec == "block128":
        gp, x = gaps(g, ordering), F.col("gap")
        w = Window.partitionBy("feature").orderBy("pos")
        runs = gp.withColumn("run", F.floor((F.row_number().over(w) - 1) / RUN))
        per = runs.groupBy("feature", "run").agg(one, F.max(bit_length(x - 1)).alias("w"), F.sum(vbyte_bits(x)).alias("tail"))
        return _per_incidence(per.select("m", F.when(F.col("m") == RUN, 8 + RUN * F.col("w")).otherwise(F.col("tail")).alias("b")))
    raise ValueError(f"unknown codec {codec!r}")


CODECS = ("interpolative", "pef", "block128", "bytestream", "fixed32", "gamma", "delta", "vbyte")


# --- list-wise codecs -------------------------------------------------------------


def delta_length(x: int) -> int:
    b = x.bit_length() - 1
    return b + 2 * ((b + 1).bit_length() - 1) + 1


def _codeword_bits(span: int) -> int:
    return (span - 1).bit_length()


def interpolative_walk(n: int):
    """Middle elements in coding order: (left, middle, right) index ranges, by a stack."""
    stack = [(0, n)]
    while stack:
        a, b = stack.pop()
        if a >= b:
            continue
        m = (a + b) // 2
        yield a, m, b
        stack.append((m + 1, b))
        stack.append((a, m))


def interpolative_bits(positions, universe: int) -> int:
    """Bits of an ascending list within [0, universe), header included."""
    p, n = list(positions), len(positions)
    bits = delta_length(n + 1)
    for a, m, b in interpolative_walk(n):
        lo = p[a - 1] + 1 if a else 0
        hi = p[b] - 1 if b < n else universe - 1
        bits += _codeword_bits(hi - (b - 1 - m) - (lo + m - a) + 1)
    return bits


def interpolative_encode(positions, universe: int) -> str:
    p, n, out = list(positions), len(positions), []
    for a, m, b in interpolative_walk(n):
        lo = (p[a - 1] + 1 if a else 0) + m - a
        hi = (p[b] - 1 if b < n else universe - 1) - (b - 1 - m)
        k = _codeword_bits(hi - lo + 1)
        if k:
            out.append(format(p[m] - lo, f"0{k}b"))
    return "".join(out)


def interpolative_decode(bits: str, n: int, universe: int) -> list[int]:
    p: list[int] = [0] * n
    at = 0
    for a, m, b in interpolative_walk(n):
        lo = (p[a - 1] + 1 if a else 0) + m - a
        hi = (p[b] - 1 if b < n else universe - 1) - (b - 1 - m)
        k = _codeword_bits(hi - lo + 1)
        p[m] = lo + (int(bits[at : at + k], 2) if k else 0)
        at += k
    return p


PART_HEADER = 8


def part_bits(n: int, u: int) -> int:
    """Cheapest of nothing (all ones), a bit vector and Elias-Fano, for n entries in a universe of u."""
    if n == u:
        return 0
    low = max(0, (u // n).bit_length() - 1)
    return min(u, n * low + n + -(-u // (1 << low)))


def pef_bits(positions, universe: int, partition: str = "uniform") -> int:
    """Partitioned Elias-Fano: parts of 128 entries, or the cheapest of few power-of-two part sizes a stretch."""
    p = np.asarray(positions, np.int64)
    n = len(p)
    if not n:
        return 1
    upper = max(1, universe.bit_length())

    def cost(a: int, b: int) -> int:
        base = int(p[a - 1]) + 1 if a else 0
        return part_bits(b - a, int(p[b - 1]) - base + 1) + PART_HEADER + upper

    bits = delta_length(n + 1)
    if partition == "uniform":
        return bits + sum(cost(a, min(n, a + RUN)) for a in range(0, n, RUN))
    sizes = [8 << i for i in range(9)]  # geometric lengths stand for the capped costs of the approximate shortest path
    best = [0] + [1 << 62] * n
    for a in range(n):
        for s in sizes:
            b = min(n, a + s)
            c = best[a] + cost(a, b)
            if c < best[b]:
                best[b] = c
            if b == n:
                break
    return bits + best[n]


ZETA = 3


def zeta_length(x: int, k: int = ZETA) -> int:
    """Length of the code for x >= 1 with shrinking parameter k."""
    h = (x.bit_length() - 1) // k
    left, right = 1 << (h * k), 1 << ((h + 1) * k)
    width = right - left
    short = (1 << (width - 1).bit_length()) - width
    b = (width - 1).bit_length()
    return h + 1 + (b - 1 if x - left < short else b)


def copied_bits(lists: list[list[int]], window: int = 7) -> list[int]:
    """Bits of each row when it may copy from one of the ``window`` rows before it."""
    out = []
    for i, own in enumerate(lists):
        best = None
        for back in range(0, min(window, i) + 1):
            ref = lists[i - back] if back else []
            have = set(own)
            kept = [x in have for x in ref]
            blocks = 1 + sum(1 for a, b in zip(kept, kept[1:], strict=False) if a != b) if ref else 0
            rest = sorted(have - set(ref))
            bits = delta_length(back + 1) + (delta_length(blocks + 1) + sum(delta_length(2) for _ in range(blocks)) if ref else 0) + delta_length(len(rest) + 1)
            prev = -1
            for x in rest:
                bits += zeta_length(x - prev)
                prev = x
            best = bits if best is None or bits < best else best
        out.append(best)
    return out


def _list_bits(g: BipartiteGraph, ordering: DataFrame, codec: str) -> DataFrame:
    total = ordering.count()
    if codec == "reference":
        # rows in the order of their new number, in chunks; each chunk also gets the rows that its first ones may copy from
        feats = g.incidence.groupBy("node").agg(F.sort_array(F.collect_list(F.pmod(F.xxhash64("feature"), F.lit(1 << 31)))).alias("list"))
        rows = ordering.join(feats, "node", "left").select("pos", F.coalesce("list", F.array().cast("array<bigint>")).alias("list"))
        own = rows.select("pos", "list", F.floor(F.col("pos") / CHUNK_ROWS).alias("c"))
        ahead = own.where(F.col("pos") % CHUNK_ROWS >= CHUNK_ROWS - COPY_WINDOW).withColumn("c", F.col("c") + 1)

        def copy(key, pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("pos")
            lists = [[int(x) for x in v] for v in pdf["list"]]
            here = (pdf["pos"] >= int(key[0]) * CHUNK_ROWS).to_numpy()
            bits = np.array(copied_bits(lists, COPY_WINDOW), np.int64)
            full = here & np.array([len(x) > 0 for x in lists], bool)  # a row without features has no list to store
            return pd.DataFrame({"m": [sum(len(x) for x, h in zip(lists, here, strict=True) if h)], "b": [int(bits[full].sum())]})

        return own.unionByName(ahead).groupBy("c").applyInPandas(copy, "m long, b long")
    lists = relabel(g, ordering).groupBy("feature").agg(F.sort_array(F.collect_list("pos")).alias("list"))
    size = interpolative_bits if codec == "interpolative" else pef_bits

    def measure(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"m": [len(v) for v in pdf["list"]], "b": [size([int(x) for x in v], total) for v in pdf["list"]]})

    return lists.select("list").mapInPandas(measure, "m long, b long")


def vbyte_encode(gaps_: list[int]) -> bytes:
    out = bytearray()
    for g in gaps_:
        x = g - 1
        while x >= 128:
            out.append(x & 127)
            x >>= 7
        out.append(x | 128)
    return bytes(out)


def vbyte_decode(data: bytes) -> list[int]:
    out, x, shift = [], 0, 0
    for b in data:
        x |= (b & 127) << shift
        shift += 7
        if b & 128:
            out.append(x + 1)
            x, shift = 0, 0
    return out


def bytestream_encode(gaps_: list[int]) -> bytes:
    """Two control bits a gap, four to a byte, then the data bytes."""
    control, data = bytearray(), bytearray()
    for i, g in enumerate(gaps_):
        x = g - 1
        k = max(1, -(-x.bit_length() // 8))
        if i % 4 == 0:
            control.append(0)
        control[-1] |= (k - 1) << (2 * (i % 4))
        data += x.to_bytes(k, "little")
    return bytes(control) + bytes(data)


def bytestream_decode(raw: bytes, n: int) -> list[int]:
    at, out = -(-n // 4), []
    for i in range(n):
        k = (raw[i // 4] >> (2 * (i % 4)) & 3) + 1
        out.append(int.from_bytes(raw[at : at + k], "little") + 1)
        at += k
    return out

"""Token ids in a binary format: static range asymmetric numeral system (rANS).

A segment is a run of documents in ascending id order.  Its ids give one frequency table,
shared by its blocks; a block holds whole documents and is coded on its own by
interleaved lanes (lane j takes every LANES-th id), whose 32-bit words stand in one
stream in decoding order.  Every CHECKPOINT_STEPS steps the lanes' states and the
position in the stream are noted, so that a reader can start there; checksums
over payload and ids guard both.  Segments and blocks are rows of a Parquet
table in the shared folder (``kind`` 0: table, 1: block), so that any store
that Spark reaches can hold them, and a lost task is simply run again.

Defined results: null and empty texts hold the end id alone; equal doc ids follow
each other by text; null doc ids come first; an empty table gives an empty result.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents_of, shared_path
from .tokens import PieceTokenizer, batches_of, with_end

#: Fixed values of the format.
MAGIC = 0x52414E31
SCALE_BITS = 18
LOW = 1 << 31
LANES = 4096
CHECKPOINT_STEPS = 128
#: Ids in a segment and in a block, about.
SEGMENT_IDS = 4_000_000
BLOCK_IDS = 1_000_000

FILE_SCHEMA = "part int, seq long, kind int, seg long, first_token long, n_tokens long, n_docs long, payload binary"


def frequencies(ids: np.ndarray, bits: int = SCALE_BITS) -> np.ndarray:
    """Counts scaled to a sum of 2**bits, at least 1 for every id present."""
    count = np.bincount(ids).astype(np.int64)
    total = 1 << bits
    if np.count_nonzero(count) > total:
        raise ValueError("more distinct ids than the table has slots")
    freq = np.where(count > 0, np.maximum(1, count * total // max(1, count.sum())), 0)
    short = total - int(freq.sum())
    if short >= 0:
        freq[int(np.argmax(freq))] += short
        return freq
    for i in np.argsort(-freq, kind="stable"):
        take = min(int(freq[i]) - 1, -short)
        freq[i] -= take
        short += take
        if not short:
            break
    return freq


def pack_table(freq: np.ndarray) -> bytes:
    at = np.nonzero(freq)[0].astype(np.uint32)
    body = struct.pack("<II", MAGIC, len(at)) + at.tobytes() + freq[at].astype(np.uint32).tobytes()
    return body + struct.pack("<I", zlib.crc32(body))


class Table:
    """Frequencies, starts and, for decoding, the id of every slot."""

    def __init__(self, freq: np.ndarray):
        self.freq = freq.astype(np.uint64)
        self.start = (np.cumsum(freq) - freq).astype(np.uint64)
        self.slots = np.repeat(np.arange(len(freq), dtype=np.uint32), freq)

    @classmethod
    def read(cls, payload: bytes) -> Table:
        if zlib.crc32(payload[:-4]) != struct.unpack("<I", payload[-4:])[0]:
            raise ValueError("frequency table is damaged")
        magic, n = struct.unpack_from("<II", payload)
        if magic != MAGIC:
            raise ValueError("not a frequency table")
        at = np.frombuffer(payload, np.uint32, n, 8)
        freq = np.zeros(int(at.max()) + 1 if n else 0, np.int64)
        freq[at] = np.frombuffer(payload, np.uint32, n, 8 + 4 * n)
        return cls(freq)


def encode_block(ids: np.ndarray, table: Table) -> tuple[np.ndarray, np.ndarray, list[tuple[int, np.ndarray]]]:
    """(words, first states, checkpoints as (words read before, states)) of a block."""
    bits, low = np.uint64(SCALE_BITS), np.uint64(32)
    steps = -(-len(ids) // LANES)
    state = np.full(LANES, LOW, np.uint64)
    freq, start = table.freq[ids], table.start[ids]
    limit = (np.uint64((LOW >> SCALE_BITS) << 32)) * freq
    out: list[np.ndarray] = []
    marks: list[tuple[int, np.ndarray]] = []
    for t in range(steps - 1, -1, -1):
        a, b = t * LANES, min(len(ids), (t + 1) * LANES)
        x, f = state[: b - a], freq[a:b]
        full = x >= limit[a:b]
        if full.any():
            out.append((x[full] & np.uint64(0xFFFFFFFF)).astype(np.uint32))
            x = np.where(full, x >> low, x)
        else:
            out.append(np.empty(0, np.uint32))
        q = x // f
        state[: b - a] = (q << bits) + (x - q * f) + start[a:b]
        if t and t % CHECKPOINT_STEPS == 0:
            marks.append((t, state.copy()))
    sizes = np.array([len(w) for w in reversed(out)], np.int64)
    before = np.cumsum(sizes) - sizes
    words = np.concatenate(out[::-1]) if out else np.empty(0, np.uint32)
    return words, state, [(int(before[t]), s) for t, s in reversed(marks)]


def decode_block(words: np.ndarray, state: np.ndarray, n: int, table: Table, at_word: int = 0, at_step: int = 0) -> np.ndarray:
    """Ids from step ``at_step`` on, given the states and the stream position there."""
    bits, mask, low = np.uint64(SCALE_BITS), np.uint64((1 << SCALE_BITS) - 1), np.uint64(32)
    state = state.copy()
    out = np.empty(n - at_step * LANES, np.uint32)
    for a in range(0, len(out), LANES):
        b = min(len(out), a + LANES)
        x = state[: b - a]
        slot = x & mask
        sym = table.slots[slot]
        out[a:b] = sym
        x = table.freq[sym] * (x >> bits) + slot - table.start[sym]
        want = x < np.uint64(LOW)
        k = int(np.count_nonzero(want))
        if k:
            x[want] = (x[want] << low) | words[at_word : at_word + k].astype(np.uint64)
            at_word += k
        state[: b - a] = x
    return out


def write_block(doc_ids: list, sizes: np.ndarray, ids: np.ndarray, table: Table) -> bytes:
    words, state, marks = encode_block(ids, table)
    known = np.array([d is not None for d in doc_ids], np.uint8)
    docs = np.array([0 if d is None else d for d in doc_ids], np.int64)
    body = b"".join(
        [
            struct.pack("<IIQQII", MAGIC, LANES, len(ids), len(words), len(docs), len(marks)),
            docs.tobytes(), known.tobytes(), sizes.astype(np.int64).tobytes(), state.tobytes(),
            *(struct.pack("<Q", at) + s.tobytes() for at, s in marks), words.tobytes(),
            struct.pack("<I", zlib.crc32(ids.astype("<u4").tobytes())),
        ]
    )
    return body + struct.pack("<I", zlib.crc32(body))


def read_block(payload: bytes, table: Table, from_checkpoint: int = 0):
    """(doc ids, ids per document, ids); ids from the given checkpoint on (0: all, checked)."""
    if zlib.crc32(payload[:-4]) != struct.unpack("<I", payload[-4:])[0]:
        raise ValueError("block is damaged")
    magic, lanes, n, n_words, n_docs, n_marks = struct.unpack_from("<IIQQII", payload)
    if magic != MAGIC or lanes != LANES:
        raise ValueError("not a block of this format")
    at = struct.calcsize("<IIQQII")

    def take(kind, k):
        nonlocal at
        got = np.frombuffer(payload, kind, k, at)
        at += got.nbytes
        return got

    docs, known, sizes, state = take(np.int64, n_docs), take(np.uint8, n_docs), take(np.int64, n_docs), take(np.uint64, LANES)
    marks = [(int(take(np.uint64, 1)[0]), take(np.uint64, LANES)) for _ in range(n_marks)]
    words = take(np.uint32, n_words)
    names = [int(d) if k else None for d, k in zip(docs, known, strict=True)]
    if from_checkpoint:
        pos, st = marks[from_checkpoint - 1]
        return names, sizes, decode_block(words, st, n, table, pos, from_checkpoint * CHECKPOINT_STEPS)
    ids = decode_block(words, state, n, table)
    if zlib.crc32(ids.astype("<u4").tobytes()) != struct.unpack_from("<I", payload, at)[0]:
        raise ValueError("decoded ids do not match their checksum")
    return names, sizes, ids


def _writer(vocabulary: str, end: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        tok = PieceTokenizer(vocabulary, spaces_matter=vocabulary.startswith("byte"))
        seq = seg = first = 0
        held: list[tuple[list, np.ndarray, np.ndarray]] = []
        n_held = 0

        def flush():
            nonlocal seq, seg, first, held, n_held
            if not held:
                return None
            docs = [d for h in held for d in h[0]]
            sizes = np.concatenate([h[1] for h in held])
            ids = np.concatenate([h[2] for h in held])
            freq = frequencies(ids)
            table = Table(freq)
            rows = [(part, seq, 0, seg, first, 0, 0, pack_table(freq))]
            seq += 1
            ends = np.cumsum(sizes)
            i = done = 0
            while i < len(docs):
                j = max(i + 1, int(np.searchsorted(ends, done + BLOCK_IDS, side="right")))
                stop = int(ends[j - 1])
                rows.append((part, seq, 1, seg, first + done, stop - done, j - i, write_block(docs[i:j], sizes[i:j], ids[done:stop], table)))
                seq += 1
                i, done = j, stop
            first += done
            seg += 1
            held, n_held = [], 0
            names = ["part", "seq", "kind", "seg", "first_token", "n_tokens", "n_docs", "payload"]
            types = [pa.int32(), pa.int64(), pa.int32(), *[pa.int64()] * 4, pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

        for batch in batches:
            names = batch.column("doc_id").to_pylist()
            for i, texts in batches_of(batch.column("text")):
                ids, sizes = with_end(*tok.encode(texts), end)
                held.append((names[i : i + len(texts)], sizes, ids))
                n_held += len(ids)
                if n_held >= SEGMENT_IDS:
                    yield flush()
        out = flush()
        if out is not None:
            yield out

    return run


def write_tokens(docs: DataFrame, path: str, vocabulary: str, end: int, partitions: int | None = None) -> None:
    """Encode all documents in ascending doc_id order and write the files."""
    src = documents_of(docs)
    n = partitions or max(src.rdd.getNumPartitions(), int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    # dealt by doc_id alone: the driver's sample of keys must not hold texts
    ordered = src.repartitionByRange(n, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    ordered.mapInArrow(_writer(vocabulary, end), FILE_SCHEMA).write.option("compression", "none").parquet(path)


def _reader(offsets):
    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq")
        tables = {r.seg: Table.read(r.payload) for r in pdf[pdf["kind"] == 0].itertuples()}
        base = offsets.value[int(key[0])]
        out = []
        for r in pdf[pdf["kind"] == 1].itertuples():
            names, sizes, ids = read_block(r.payload, tables[r.seg])
            raw = memoryview(ids.astype("<u4").tobytes())
            ends = np.cumsum(sizes)
            crc = [zlib.crc32(raw[4 * (e - s) : 4 * e]) for s, e in zip(sizes.tolist(), ends.tolist(), strict=True)]
            out.append(pd.DataFrame({"doc_id": pd.array(names, dtype="Int64"), "start": base + r.first_token + ends - sizes, "n_tokens": sizes, "ids_crc32": crc}))
        return pd.concat(out) if out else pd.DataFrame({"doc_id": [], "start": [], "n_tokens": [], "ids_crc32": []})

    return run


def read_tokens(spark, path: str) -> DataFrame:
    """Decode the files: per document doc_id, start, n_tokens, ids_crc32.

    Offsets of the parts (one number a part) come from the headers alone.  A segment's
    rows are brought to one task: their size is fixed.
    """
    files = spark.read.schema(FILE_SCHEMA).parquet(path)
    heads = sorted((r["part"], r["n"]) for r in files.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    base, at = {}, 0
    for part, n in heads:
        base[part] = at
        at += n
    offsets = spark.sparkContext.broadcast(base)
    return files.groupBy("part", "seg").applyInPandas(_reader(offsets), "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokens_to_files(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end: int = 2) -> DataFrame:
    """Write all documents' ids and read the files back."""
    path = shared_path(docs.sparkSession, "tokens")
    write_tokens(docs, path, vocabulary, end)
    return read_tokens(docs.sparkSession, path)


__all__ = ["decode_block", "encode_block", "frequencies", "read_block", "read_tokens", "tokens_to_files", "write_block", "write_tokens"]

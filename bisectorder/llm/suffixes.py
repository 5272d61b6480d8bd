"""Removal of passages repeated across documents: a sparse suffix array, sorted deep-shallow.

A passage of LENGTH bytes counts as repeated in a document if it also starts in a document
with a smaller id.  Suffixes are sampled so that no passage escapes: in every
LENGTH-byte window, the GRAM-byte strings with the least hash are anchors, which depends on
the window's bytes alone, so equal windows have equal anchors.  Three steps:

1. Distinct texts are written once, in numbered blocks.  Each block reports its anchors' hashes, two
   documents a hash at most; a hash seen in one document only is dropped (a bit each).
2. For shared anchors the block sends the distinct regions around them: the bytes of all windows
   that have this anchor, aligned at the anchor.  Regions of one hash meet in one bucket.  All
   suffixes there that start a window are sorted: multikey digit by digit to
   SHALLOW bytes, then blind tries order the groups that still agree.  Neighbours that agree
   in LENGTH bytes are one passage; its least document is found and sent back per region.
3. Each block marks the windows whose least document is smaller than its own.

Copies of a whole text are one text with the least doc_id first of all, found by content hash
with map-side reduction; the others hold nothing that does not start earlier.

Defined results: null and empty texts keep 0 bytes; texts shorter than LENGTH bytes keep
all; rows that share a doc_id are one document as far as "smaller" goes: none removes
another; null ids come after all others and remove nothing from each other;
other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import through_table

LENGTH, GRAM = 50, 20
WINDOW = LENGTH - GRAM + 1
#: Bytes compared digit by digit before blind tries take over.
SHALLOW = 16
#: Bytes of text in a block, and anchors or regions in a bucket, about.
BLOCK_BYTES, BUCKET_ROWS = 4_000_000, 300_000
#: Low bits of a window's least value that hold a place.
PLACE_BITS = 24
NO_ID = np.iinfo(np.int64).max
_MIX = np.uint64(0x9E3779B97F4A7C15)


def gram_hashes(data: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k-byte string, by doubling."""
    base = 0x100000001B3
    h = data.astype(np.uint64) + np.uint64(1)
    have, todo = 1, k
    # value of the string of length 2**i at every place; combined left to right
    levels = {1: h}
    while have * 2 <= k:
        f = np.uint64(pow(base, have, 2**64))
        h = h[:-have] * f + h[have:]
        have *= 2
        levels[have] = h
    n = len(data) - k + 1
    out, at = np.zeros(n, np.uint64), 0
    for size in sorted(levels, reverse=True):
        while todo >= size:
            out = out * np.uint64(pow(base, size, 2**64)) + levels[size][at : at + n]
            at += size
            todo -= size
    out ^= out >> np.uint64(31)
    out *= _MIX
    out ^= out >> np.uint64(29)
    return out


def sliding(values: np.ndarray, w: int, op) -> np.ndarray:
    """op over every run of w values, by doubling."""
    have, run = 1, values
    while have * 2 <= w:
        run = op(run[:-have], run[have:])
        have *= 2
    rest = w - have
    return op(run[: len(values) - w + 1], run[rest : rest + len(values) - w + 1]) if rest else run


class Text:
    """Anchors of one or more texts laid end to end."""

    def __init__(self, texts: list[bytes]):
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        self.sizes = np.array([len(t) for t in texts], np.int64)
        self.ends = np.cumsum(self.sizes)
        n = len(self.data)
        self.anchor = np.empty(0, np.int64)
        self.hash = np.empty(0, np.uint64)
        self.first = self.last = self.doc = np.empty(0, np.int64)
        if n < LENGTH:
            return
        h = gram_hashes(self.data, GRAM)
        doc_of = np.repeat(np.arange(len(texts)), self.sizes)
        pos = _rightmost(h)
        starts = np.arange(len(pos))
        valid = starts + LENGTH <= self.ends[doc_of[: len(pos)]]
        pos = np.where(valid, pos, -1)
        change = np.nonzero((pos >= 0) & np.concatenate([[True], pos[1:] != pos[:-1]]))[0]
        stop = np.nonzero((pos >= 0) & np.concatenate([pos[1:] != pos[:-1], [True]]))[0]
        self.anchor, self.first, self.last = pos[change], change, stop  # windows first..last have this anchor
        self.hash = h[self.anchor]
        self.doc = doc_of[self.anchor]


def _rightmost(h: np.ndarray) -> np.ndarray:
    """Place of the rightmost string in each window whose hash is the window's least.

    The place, counted backwards, stands in the low bits of the value that is minimised, so
    that the later of two equal hashes is less.  Equal windows must choose alike in texts of every
    length, so the bits are always the same and long texts are taken in overlapping stretches.
    """
    bits = np.uint64(PLACE_BITS)
    mask = (np.uint64(1) << bits) - np.uint64(1)
    step = (1 << PLACE_BITS) - WINDOW
    out = []
    for a in range(0, len(h) - WINDOW + 1, step):
        part = h[a : a + step + WINDOW - 1]
        keys = (part & ~mask) | (mask - np.arange(len(part), dtype=np.uint64))
        out.append((mask - (sliding(keys, WINDOW, np.minimum) & mask)).astype(np.int64) + a)
    return np.concatenate(out) if out else np.empty(0, np.int64)


# --- deep-shallow sorting -------------------------------------------------------


def _digits(rows: np.ndarray, depth: int) -> np.ndarray:
    """Eight bytes from ``depth`` on as one big-endian digit."""
    part = np.zeros((len(rows), 8), np.uint8)
    width = min(8, rows.shape[1] - depth)
    part[:, :width] = rows[:, depth : depth + width]
    return part.view(">u8").ravel().astype(np.uint64)


def blind_trie_order(rows: list[bytes]) -> list[int]:
    """Order of equally long strings by a trie that stores branching depths only.

    A string first descends blindly by its bytes at the branching depths; one comparison with
    any leaf below gives the true common prefix, and the new branch goes in at that depth.
    Nodes are [depth, {byte: child}], leaves are lists of equal strings.
    """
    if not rows:
        return []
    root: list = [0]
    for i, s in enumerate(rows[1:], 1):
        node = root
        while isinstance(node, tuple):
            nxt = node[1].get(s[node[0]])
            node = nxt if nxt is not None else next(iter(node[1].values()))
        other = rows[node[0]]
        if other == s:
            node.append(i)
            continue
        lcp = next(k for k, (a, b) in enumerate(zip(s, other, strict=True)) if a != b)
        parent, key, node = None, None, root
        while isinstance(node, tuple) and node[0] < lcp:
            parent, key = node, s[node[0]]
            node = node[1][key]
        if isinstance(node, tuple) and node[0] == lcp:
            node[1][s[lcp]] = [i]
            continue
        branch = (lcp, {s[lcp]: [i], other[lcp]: node})
        if parent is None:
            root = branch
        else:
            parent[1][key] = branch
    out: list[int] = []
    stack = [root]
    while stack:
        node = stack.pop()
        if isinstance(node, tuple):
            stack += [node[1][b] for b in sorted(node[1], reverse=True)]
        else:
            out += node
    return out


def deep_shallow_order(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted order of equally long byte rows and the number of each row's class of equals.

    Shallow: multikey sorting by 8-byte digits to SHALLOW bytes, groups only.  Deep: groups that
    still hold different rows go through a blind trie.
    """
    n = len(rows)
    if not n:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    keys = [_digits(rows, d) for d in range(0, min(SHALLOW, rows.shape[1]), 8)]
    order = np.lexsort(keys[::-1])
    new = np.zeros(n, bool)
    new[0] = True
    for k in keys:
        new[1:] |= k[order][1:] != k[order][:-1]
    begin = np.append(np.nonzero(new)[0], n)
    ranked = rows[order]
    differ = np.concatenate([[False], (ranked[1:] != ranked[:-1]).any(axis=1)]) & ~new
    mixed = np.unique(np.searchsorted(begin, np.nonzero(differ)[0], side="right") - 1)
    for g in mixed:  # groups with a long common prefix that still differ
        a, b = int(begin[g]), int(begin[g + 1])
        inner = blind_trie_order([r.tobytes() for r in ranked[a:b]])
        order[a:b] = order[a:b][inner]
        ranked[a:b] = rows[order[a:b]]
    new[1:] |= (ranked[1:] != ranked[:-1]).any(axis=1)
    return order, np.cumsum(new) - 1


# --- the three steps ---------------------------------------------------------------


def _texts(pdf: pd.DataFrame) -> tuple[list[bytes], np.ndarray]:
    pdf = pdf.sort_values(["rid", "sha"], kind="stable")
    return [t.encode("utf-8", "surrogatepass") for t in pdf["text"]], pdf["rid"].to_numpy(np.int64)


def _pieces(pdf: pd.DataFrame) -> Iterator[tuple[Text, np.ndarray, int]]:
    """A block's texts in the same order each time, a bounded number of bytes at once."""
    texts, ids = _texts(pdf)
    a = held = base = 0
    for i in range(len(texts) + 1):
        if i == len(texts) or (held and held + len(texts[i]) > 250_000):
            if i > a:
                yield Text(texts[a:i]), ids[a:i], base
            a, held, base = i, 0, base + held
        if i < len(texts):
            held += len(texts[i])


def _number_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A block number for every row: runs of rows with about BLOCK_BYTES bytes, numbered within the task."""
    from pyspark import TaskContext

    block, held = TaskContext.get().partitionId() << 32, 0
    for batch in batches:
        sizes = pc.binary_length(batch.column("text")).to_numpy(zero_copy_only=False)
        numbers = np.empty(len(sizes), np.int64)
        for i, n in enumerate(sizes.tolist()):
            if held and held + n > BLOCK_BYTES:
                block, held = block + 1, 0
            numbers[i] = block
            held += n
        yield pa.RecordBatch.from_arrays([pa.array(numbers), *batch.columns], ["block", *batch.schema.names])


def _report(buckets: int):
    """Step 1, block side: the anchors' hashes by bucket, and whether two documents of the block hold one.

    Rows of a block follow each other.  Where a file is read in two parts, a block reports in two parts.
    """

    def close(held: list[pd.DataFrame]) -> pd.DataFrame:
        found = [(t.hash, ids[t.doc]) for t, ids, _ in _pieces(pd.concat(held))]
        h, d = np.concatenate([x for x, _ in found]), np.concatenate([x for _, x in found])
        order = np.lexsort((d, h))
        h, d = h[order], d[order]
        new = np.concatenate([[True], h[1:] != h[:-1]]) if len(h) else np.zeros(0, bool)
        begin = np.nonzero(new)[0]
        end = np.append(begin[1:], len(h)) - 1
        u, two = h[begin], d[begin] != d[end] if len(h) else np.zeros(0, bool)
        rows = []
        for i, at in _by_bucket(u, buckets):
            rows.append((int(held[0]["block"].iloc[0]), i, _six_bytes(u[at]), np.packbits(two[at]).tobytes()))
        return pd.DataFrame(rows, columns=["block", "bucket", "hashes", "two"])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        for pdf in batches:
            for block, part in pdf.groupby("block", sort=False):
                if held and held[0]["block"].iloc[0] != block:
                    yield close(held)
                    held = []
                held.append(part)
        if held:
            yield close(held)

    return run


def _by_bucket(h: np.ndarray, buckets: int) -> Iterator[tuple[int, np.ndarray]]:
    b = (h % np.uint64(buckets)).astype(np.int64)
    by = np.argsort(b, kind="stable")
    cut = np.searchsorted(b[by], np.arange(buckets + 1))
    for i in range(buckets):
        if cut[i + 1] > cut[i]:
            yield i, by[cut[i] : cut[i + 1]]


def _six_bytes(h: np.ndarray) -> bytes:
    """The upper 48 bits: in step 1 a hash only rules documents out, so a chance agreement costs work, not truth."""
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 2:]).tobytes()


def _from_six(raw: bytes) -> np.ndarray:
    part = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    out = np.zeros((len(part), 8), np.uint8)
    out[:, 2:] = part
    return out.view("<u8").ravel().astype(np.uint64)


def _shared(key, pdf: pd.DataFrame) -> pd.DataFrame:
    """Step 1, bucket side: which of each block's hashes more than one document holds."""
    hashes = [_from_six(b) for b in pdf["hashes"]]
    two = [np.unpackbits(np.frombuffer(t, np.uint8), count=len(h)).astype(bool) for t, h in zip(pdf["two"], hashes, strict=True)]
    h, t = np.concatenate(hashes), np.concatenate(two)
    order = np.argsort(h, kind="stable")
    hs = h[order]
    new = np.concatenate([[True], hs[1:] != hs[:-1]])
    begin = np.nonzero(new)[0]
    many = (np.diff(np.append(begin, len(hs))) > 1) | np.logical_or.reduceat(t[order], begin)
    out = np.zeros(len(h), bool)
    out[order] = many[np.cumsum(new) - 1]
    at, rows = 0, []
    for b, raw, own in zip(pdf["block"], pdf["hashes"], hashes, strict=True):
        keep = out[at : at + len(own)]
        at += len(own)
        if keep.any():
            rows.append((int(b), np.frombuffer(raw, np.uint8).reshape(-1, 6)[keep].tobytes()))
    return pd.DataFrame(rows, columns=["block", "hashes"])


LEFT = LENGTH - GRAM  # bytes before an anchor that a window with it can reach
REGION = LEFT + LENGTH


def _regions(text: Text, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes from LEFT before to LENGTH after the picked anchors, blanked outside their windows, and the windows' range."""
    a, first, last = text.anchor[pick], text.first[pick], text.last[pick]
    padded = np.concatenate([np.zeros(LEFT, np.uint8), text.data, np.zeros(LENGTH, np.uint8)])
    col = np.arange(REGION)
    rows = padded[a[:, None] + col[None, :]]
    lo, hi = (first - (a - LEFT)), (last - (a - LEFT))
    inside = (col[None, :] >= lo[:, None]) & (col[None, :] < (hi + LENGTH)[:, None])
    rows[~inside] = 0
    return rows, lo.astype(np.uint8), hi.astype(np.uint8)


def _picked(pdf: pd.DataFrame, shared: np.ndarray) -> Iterator[tuple[Text, np.ndarray, int, np.ndarray]]:
    for text, ids, base in _pieces(pdf):
        if len(text.hash) and len(shared):
            short = text.hash & ~np.uint64(0xFFFF)
            at = np.minimum(np.searchsorted(shared, short), len(shared) - 1)
            pick = np.nonzero(shared[at] == short)[0]
            if len(pick):
                yield text, ids, base, pick


def _shared_hashes(bits: pd.DataFrame) -> np.ndarray:
    parts = [_from_six(b) for b in bits["hashes"]]
    return np.sort(np.concatenate(parts)) if parts else np.empty(0, np.uint64)


def _block_regions(pdf: pd.DataFrame, shared: np.ndarray):
    """Distinct (hash, range, bytes) of a block with the least document of each, and every occurrence."""
    hs, rs, los, his, ds, places = [], [], [], [], [], []
    for text, ids, base, pick in _picked(pdf, shared):
        rows, lo, hi = _regions(text, pick)
        hs.append(text.hash[pick])
        rs.append(rows)
        los.append(lo)
        his.append(hi)
        ds.append(ids[text.doc[pick]])
        places.append((base + text.first[pick], len(pick)))
    if not hs:
        return None
    h, r, lo, hi, d = (np.concatenate(x) for x in (hs, rs, los, his, ds))
    wide = np.concatenate([h.astype(">u8").view(np.uint8).reshape(-1, 8), lo[:, None], hi[:, None], r], axis=1)
    order, group = deep_shallow_order(wide)
    cls = np.empty(len(wide), np.int64)
    cls[order] = group
    n = int(group[-1]) + 1
    first = np.full(n, len(wide))
    np.minimum.at(first, cls, np.arange(len(wide)))
    least = np.full(n, NO_ID)
    np.minimum.at(least, cls, d)
    return wide[first], least, cls, d, places


_NOTHING = pd.DataFrame({"block": [], "bucket": [], "regions": [], "least": [], "numbers": []})


def _send(buckets: int):
    """Step 2, block side."""

    def run(pdf: pd.DataFrame, bits: pd.DataFrame) -> pd.DataFrame:
        if not len(pdf) or not len(bits):
            return _NOTHING
        got = _block_regions(pdf, _shared_hashes(bits))
        if got is None:
            return _NOTHING
        wide, least, _, _, _ = got
        h = np.ascontiguousarray(wide[:, :8]).view(">u8").ravel().astype(np.uint64)
        block = int(pdf["block"].iloc[0])
        rows = [(block, i, wide[at].tobytes(), least[at].tobytes(), at.astype(np.int32).tobytes()) for i, at in _by_bucket(h, buckets)]
        return pd.DataFrame(rows, columns=["block", "bucket", "regions", "least", "numbers"])

    return run


def _sort_bucket(key, pdf: pd.DataFrame) -> pd.DataFrame:
    """Step 2, bucket side: sort all suffixes that start a window; least document of each passage, per region."""
    width = 10 + REGION
    wides = [np.frombuffer(b, np.uint8).reshape(-1, width) for b in pdf["regions"]]
    wide, least = np.concatenate(wides), np.concatenate([np.frombuffer(b, np.int64) for b in pdf["least"]])
    order, group = deep_shallow_order(wide)
    n = int(group[-1]) + 1
    cls = np.empty(len(wide), np.int64)
    cls[order] = group
    first = np.full(n, len(wide))
    np.minimum.at(first, cls, np.arange(len(wide)))
    low = np.full(n, NO_ID)
    np.minimum.at(low, cls, least)
    uniq = wide[first]  # distinct regions of this bucket
    span = uniq[:, 9].astype(np.int64) - uniq[:, 8] + 1
    h = np.ascontiguousarray(uniq[:, :8]).view(">u8").ravel()
    per_hash = np.unique(h, return_inverse=True)[1]
    alone = np.bincount(per_hash)[per_hash] == 1
    # windows of a hash with one region only need no finer sort: its least document is theirs
    owner = np.repeat(np.arange(n), span)
    begin = np.cumsum(span) - span
    offset = np.arange(len(owner)) - begin[owner] + uniq[owner, 8]
    result = low[owner].copy()
    todo = np.nonzero(~alone[owner])[0]
    if len(todo):
        o, f = owner[todo], offset[todo]
        strings = np.empty((len(todo), 9 + LENGTH), np.uint8)
        col = np.arange(LENGTH)
        for a in range(0, len(todo), 100_000):
            sl = slice(a, a + 100_000)
            strings[sl, :8] = uniq[o[sl], :8]
            strings[sl, 8] = f[sl]
            strings[sl, 9:] = uniq[o[sl][:, None], (10 + f[sl])[:, None] + col[None, :]]
        order2, group2 = deep_shallow_order(strings)
        best = np.full(int(group2[-1]) + 1, NO_ID)
        np.minimum.at(best, group2, low[o[order2]])
        result[todo[order2]] = best[group2]
    at, rows = 0, []
    for block, w, numbers in zip(pdf["block"], wides, pdf["numbers"], strict=True):
        mine = cls[at : at + len(w)]
        at += len(w)
        sizes = span[mine]
        idx = np.repeat(begin[mine] - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
        rows.append((int(block), numbers, sizes.astype(np.uint8).tobytes(), result[idx].tobytes()))
    return pd.DataFrame(rows, columns=["block", "numbers", "sizes", "docs"])


def _mark(pdf: pd.DataFrame, bits: pd.DataFrame, found: pd.DataFrame) -> pd.DataFrame:
    """Step 3: what each text keeps."""
    pdf = pdf.sort_values(["rid", "sha"], kind="stable")
    texts, ids = _texts(pdf)
    begins = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    delta = np.zeros(int(begins[-1]) + 1, np.int32)
    got = _block_regions(pdf, _shared_hashes(bits)) if len(bits) else None
    if got is not None and len(found):
        wide, _, cls, docs, places = got
        span = wide[:, 9].astype(np.int64) - wide[:, 8] + 1
        begin = np.cumsum(span) - span
        least = np.full(int(span.sum()), NO_ID)
        for numbers, sizes, values in zip(found["numbers"], found["sizes"], found["docs"], strict=True):
            number, size = np.frombuffer(numbers, np.int32).astype(np.int64), np.frombuffer(sizes, np.uint8).astype(np.int64)
            least[np.repeat(begin[number] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))] = np.frombuffer(values, np.int64)
        at = 0
        for firsts, k in places:
            c, d = cls[at : at + k], docs[at : at + k]
            at += k
            n = span[c]
            inner = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            hit = least[np.repeat(begin[c], n) + inner] < np.repeat(d, n)
            start = np.repeat(firsts, n) + inner
            np.add.at(delta, start[hit], 1)
            np.add.at(delta, start[hit] + LENGTH, -1)
    covered = np.cumsum(delta[:-1]) > 0 if len(delta) > 1 else np.zeros(0, bool)
    rows = []
    for i, t in enumerate(texts):
        cut = covered[begins[i] : begins[i + 1]]
        removed = int(cut.sum())
        spans = int(cut[0]) + int((cut[1:] & ~cut[:-1]).sum()) if len(cut) else 0
        kept = np.frombuffer(t, np.uint8)[~cut].tobytes() if removed else t
        rows.append((pdf["sha"].iloc[i], int(ids[i]), len(t), removed, spans, hashlib.sha256(kept).hexdigest()))
    return pd.DataFrame(rows, columns=["sha", "rid", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def repeated_passages(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every document."""
    kind = dict(docs.dtypes)["doc_id"]
    text = F.coalesce(F.col("text"), F.lit(""))
    named = docs.select("doc_id", text.alias("text"), F.sha2(F.encode(text, "UTF-8"), 256).alias("sha"), F.coalesce(F.col("doc_id").cast("long"), F.lit(int(NO_ID))).alias("rid"))
    reps = named.groupBy("sha").agg(F.min("rid").alias("rid"), F.first("text").alias("text"))
    # distinct texts are written once; every step starts from this table
    reps = through_table(reps.mapInArrow(_number_blocks, "block long, sha string, rid long, text string"), "texts")
    total = reps.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(8, -(-total * 2 // (WINDOW * BUCKET_ROWS)))
    reported = reps.mapInPandas(_report(buckets), "block long, bucket int, hashes binary, two binary")
    # the hashes that two documents share are few; a written table keeps the plan short and survives lost executors
    shared = through_table(reported.groupBy("bucket").applyInPandas(_shared, "block long, hashes binary"), "shared-anchors")
    by_block = reps.groupBy("block")
    sent = by_block.cogroup(shared.groupBy("block")).applyInPandas(_send(buckets), "block long, bucket int, regions binary, least binary, numbers binary")
    found = through_table(sent.groupBy("bucket").applyInPandas(_sort_bucket, "block long, numbers binary, sizes binary, docs binary"), "passages")
    hints = shared.select("block", F.lit(0).alias("what"), F.col("hashes").alias("x"), F.lit(None).cast("binary").alias("y"), F.lit(None).cast("binary").alias("z"))
    hints = hints.unionAll(found.select("block", F.lit(1).alias("what"), F.col("numbers").alias("x"), F.col("sizes").alias("y"), F.col("docs").alias("z")))
    marked = by_block.cogroup(hints.groupBy("block")).applyInPandas(_mark_with, "sha string, rid long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    own = named.select("doc_id", "sha", F.col("rid").alias("r"))
    copy = (F.col("r") > F.col("rid")) & (F.col("n_bytes") >= LENGTH)
    nothing = hashlib.sha256(b"").hexdigest()
    return own.join(marked, "sha").select(
        F.col("doc_id").cast(kind),
        "n_bytes",
        F.when(copy, F.col("n_bytes")).otherwise(F.col("n_removed")).alias("n_removed"),
        F.when(copy, F.lit(1).cast("long")).otherwise(F.col("n_spans")).alias("n_spans"),
        F.when(copy, F.lit(nothing)).otherwise(F.col("kept_sha256")).alias("kept_sha256"),
    )


def _mark_with(pdf: pd.DataFrame, hints: pd.DataFrame) -> pd.DataFrame:
    bits = hints[hints["what"] == 0].rename(columns={"x": "hashes"})
    found = hints[hints["what"] == 1].rename(columns={"x": "numbers", "y": "sizes", "z": "docs"})
    return _mark(pdf, bits, found) if len(pdf) else pd.DataFrame({"sha": [], "rid": [], "n_bytes": [], "n_removed": [], "n_spans": [], "kept_sha256": []})

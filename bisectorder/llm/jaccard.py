"""Near duplicates: Jaccard join on word shingles by a MinHash LSH forest.

Documents with the same shingle set are one node.  Each of TREES trees labels a node with a sequence of
MAX_DEPTH minima.  Sorted by label, the nodes of a tree form a prefix trie: nodes that share a prefix of
some length stand next to each other, and how many minima neighbours share says how deep their paths
part.  One range-partitioned sort of all trees, by label and node, gives every depth at once;
equal labels may spread over partitions, whose ends are joined afterwards.

Matched prefixes start at MAX_DEPTH and are shortened level by level.  Every neighbouring pair carries one bit
of each of its minima, which estimate its similarity, so a level shows how many similar pairs it adds to
those found deeper.  Shortening ends where a pair at the threshold is found with a chance of RECALL_FLOOR
at least and the last level added no more than one in 1 / (1 - RECALL) of the similar pairs, or where that
chance has reached RECALL by itself.

Nodes under a common prefix are linked to their neighbours, not in pairs; components
of these links contain every candidate pair.  In each component all pairs are compared
exactly: in blocks of BLOCK nodes where it is larger, one task a pair of blocks, which reports
only counts and a spanning forest of the verified links.  Components of those are the classes.

Defined results: documents without a word form one class (their sets are equal); texts
shorter than five words count as one shingle; repeated rows belong to one class;
``n_links`` counts the other rows whose similarity is at least 0.8; ``class_id`` is the least
doc_id of the class (null if it has none); null ids keep their rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, through_table
from .graph import components
from .words import SIMILARITY, shingle_sets, word_hashes, words

TREES, MAX_DEPTH, RECALL, RECALL_FLOOR, SEED = 24, 8, 0.9999, 0.999, 11
#: Estimated similarity from which a neighbouring pair counts as similar when levels are measured.
SIMILAR = SIMILARITY - 0.08
#: Nodes of a component compared in one task at most, with as many others.
BLOCK = 768
#: Bytes of a minimum in a label.
WIDTH = 4


def chance_of_meeting(depth: int, similarity: float = SIMILARITY, trees: int = TREES) -> float:
    """Chance that two sets of this similarity share a prefix of ``depth`` minima in some tree."""
    return 1 - (1 - similarity**depth) ** trees


def matching_depth(added: dict[int, int]) -> int:
    """Depth at which shortening ends, given how many similar neighbours part at each depth."""
    found = 0
    for depth in range(MAX_DEPTH, 0, -1):
        new = added.get(depth, 0)
        found += new
        chance = chance_of_meeting(depth)
        if chance >= RECALL or (chance >= RECALL_FLOOR and new <= (1 - RECALL) * found):
            return depth
    return 1


def signatures(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Minima of every non-empty set (rows), tree by tree (columns), vectorised over shingles."""
    rng = np.random.default_rng(SEED)
    n = TREES * MAX_DEPTH
    xor = rng.integers(0, 2**32, n, dtype=np.uint64).astype(np.uint32)
    odd = rng.integers(0, 2**32, n, dtype=np.uint64).astype(np.uint32) | np.uint32(1)
    x = (values >> np.uint64(32)).astype(np.uint32)
    out = np.empty((len(offsets) - 1, n), np.uint32)
    buf = np.empty_like(x)
    for d in range(n):
        np.bitwise_xor(x, xor[d], out=buf)
        np.multiply(buf, odd[d], out=buf)
        out[:, d] = np.minimum.reduceat(buf, offsets[:-1])
    return out


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo in range(0, batch.num_rows, 200):
            part = batch.slice(lo, 200)
            lists = part.column("h")
            sets = shingle_sets(np.asarray(lists.flatten()).astype(np.int64), np.asarray(lists.value_lengths()).astype(np.int64))
            sizes = np.array([len(s) for s in sets])
            full = np.nonzero(sizes)[0]
            minima = np.zeros((len(sets), TREES * MAX_DEPTH), np.uint32)
            if len(full):
                minima[full] = signatures(np.concatenate([sets[i] for i in full]), np.concatenate([[0], np.cumsum(sizes[full])]))
            node = [hashlib.md5(s.tobytes()).hexdigest() for s in sets]
            # big-endian bytes sort like the minima; a minimum's upper half is mixed better than its lowest bit
            labels = [r.tobytes() for r in minima.astype(">u4")]
            bits = [r.tobytes() for r in np.packbits((minima >> np.uint32(16)) & np.uint32(1), axis=1)]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), part.column("th"), pa.array(node), pa.array(sizes, pa.int32()), pa.array(labels, pa.binary()), pa.array(bits, pa.binary())],
                ["doc_id", "th", "node", "size", "labels", "bits"],
            )


def shared_prefix(labels: np.ndarray) -> np.ndarray:
    """How many minima each row of label bytes shares with the row before it (the first: 0)."""
    out = np.zeros(len(labels), np.int32)
    if len(labels) > 1:
        minima = labels.reshape(len(labels), MAX_DEPTH, WIDTH)
        same = (minima[1:] == minima[:-1]).all(axis=2)
        out[1:] = np.cumprod(same, axis=1).sum(axis=1)
    return out


def similarity_of(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated similarity of rows of bits: equal minima agree, others by chance in one bit of two."""
    differing = np.bitwise_count(a ^ b).sum(axis=1)
    return 1 - 2 * differing / (8 * a.shape[1])


_NEIGHBOURS = "node string, other string, shared int, similarity double, part int, last boolean, tree int, label binary, bits binary"


def _neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted leaves of a partition: each with the leaf before it, and the first and the last leaf in full."""
    from pyspark import TaskContext

    part = TaskContext.get().partitionId()
    names = [f.strip().split()[0] for f in _NEIGHBOURS.split(",")]
    types = [pa.string(), pa.string(), pa.int32(), pa.float64(), pa.int32(), pa.bool_(), pa.int32(), pa.binary(), pa.binary()]

    def ends(leaf: tuple, last: bool) -> pa.RecordBatch:
        tree, label, node, bits = leaf
        row = (node, None, None, None, part, last, tree, label, bits)
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, types, strict=True)], names)

    before = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = [batch.column(c) for c in ("tree", "label", "node", "bits")]
        here = lambda i, rows=rows: tuple(c[i].as_py() for c in rows)
        if before is None:
            yield ends(here(0), False)
        else:
            rows = [pa.concat_arrays([pa.array([v], c.type), c]) for v, c in zip(before, rows, strict=True)]
        n = len(rows[0])
        tree = np.asarray(rows[0])
        table = lambda column, width: np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, width)
        shared = shared_prefix(table(rows[1], MAX_DEPTH * WIDTH))
        shared[1:][tree[1:] != tree[:-1]] = 0
        at = np.nonzero(shared)[0]
        before = tuple(c[n - 1].as_py() for c in rows)
        if len(at):
            bits = table(rows[3], TREES * MAX_DEPTH // 8)
            nothing = [pa.nulls(len(at), t) for t in types[4:]]
            columns = [rows[2].take(pa.array(at)), rows[2].take(pa.array(at - 1)), pa.array(shared[at]), pa.array(similarity_of(bits[at], bits[at - 1])), *nothing]
            yield pa.RecordBatch.from_arrays(columns, names)
    if before is not None:
        yield ends(before, True)


def forest_links(nodes: DataFrame) -> DataFrame:
    """(a, b) of neighbours in the tries' sorted leaves that share a prefix of the depth where shortening ends."""
    spark = nodes.sparkSession
    tree_bytes = MAX_DEPTH * WIDTH
    cut = F.transform(F.sequence(F.lit(0), F.lit(TREES - 1)), lambda t: F.struct(t.alias("tree"), F.col("labels").substr(t * tree_bytes + 1, F.lit(tree_bytes)).alias("label")))
    leaves = nodes.where("size > 0").select("node", "bits", F.explode(cut).alias("l")).select(F.col("l.tree").alias("tree"), F.col("l.label").alias("label"), "node", "bits")
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), nodes.rdd.getNumPartitions())
    ordered = leaves.repartitionByRange(n, "tree", "label", "node").sortWithinPartitions("tree", "label", "node")
    met = through_table(ordered.mapInArrow(_neighbours, _NEIGHBOURS), "neighbours")
    # two rows a partition: where one ends and the next begins
    rows = met.where("part is not null").select("part", "last", "tree", "label", "node", "bits").collect()
    rows.sort(key=lambda r: (r["part"], r["last"]))
    joints = []
    for a, b in zip(rows, rows[1:], strict=False):
        if a["part"] != b["part"] and a["tree"] == b["tree"]:
            byte = lambda x: np.frombuffer(x, np.uint8)
            shared = int(shared_prefix(np.stack([byte(a["label"]), byte(b["label"])]))[1])
            if shared:
                joints.append((b["node"], a["node"], shared, float(similarity_of(byte(a["bits"])[None, :], byte(b["bits"])[None, :])[0])))
    pairs = met.where("part is null").select("node", "other", "shared", "similarity")
    if joints:
        pairs = pairs.unionAll(spark.createDataFrame(joints, "node string, other string, shared int, similarity double"))
    deepest = pairs.where(F.col("similarity") >= SIMILAR).groupBy("node", "other").agg(F.max("shared").alias("shared"))
    depth = matching_depth({r["shared"]: r["count"] for r in deepest.groupBy("shared").count().collect()})
    return pairs.where(F.col("shared") >= depth).select(F.col("node").alias("a"), F.col("other").alias("b"))


def shared_counts(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections.  Rare shingles add their pairs one by one, common ones by a matrix product."""
    n = len(sets)
    out = np.zeros((n, n), np.float32)
    if n == 1:
        return out
    ids = np.concatenate(sets)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    order = np.argsort(ids, kind="stable")
    ids, owner = ids[order], owner[order]
    start = np.nonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))[0]
    df = np.diff(np.append(start, len(ids)))
    for d in np.unique(df[(df > 1) & (df <= 8)]):
        at = start[df == d][:, None] + np.arange(d)[None, :]
        who = owner[at]
        for i in range(d):
            for j in range(d):
                if i != j:
                    np.add.at(out, (who[:, i], who[:, j]), 1)
    many = np.nonzero(df > 8)[0]
    for lo in range(0, len(many), 2048):
        part = many[lo : lo + 2048]
        a = np.zeros((n, len(part)), np.float32)
        for c, m in enumerate(part):
            a[owner[start[m] : start[m] + df[m]], c] = 1
        out += a @ a.T
    return out


def compare(nodes: list[str], mult: np.ndarray, sets: list[np.ndarray], side: np.ndarray) -> tuple[np.ndarray, list[tuple[str, str]]]:
    """(weighted links of each node, node and first node of its component) over pairs of similarity 0.8 or more.

    ``side`` holds the block numbers: with two of them, only pairs across count.
    """
    n = len(nodes)
    links, forest = np.zeros(n, np.int64), []
    if n < 2:
        return links, forest
    size = np.array([len(s) for s in sets], np.int64)
    both = shared_counts(sets).astype(np.int64)
    # exact form of both / (a + b - both) >= 0.8
    near = 9 * both >= 4 * (size[:, None] + size[None, :])
    np.fill_diagonal(near, False)
    if side.min() != side.max():
        near &= side[:, None] != side[None, :]
    links = near @ mult
    todo = np.ones(n, bool)
    for i in range(n):  # breadth first, a whole frontier at once
        if not todo[i]:
            continue
        todo[i] = False
        frontier = np.array([i])
        while len(frontier):
            reached = near[frontier].any(axis=0) & todo
            frontier = np.nonzero(reached)[0]
            todo[frontier] = False
            forest += [(nodes[j], nodes[i]) for j in frontier.tolist()]
    return links, forest


def _verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows come sorted by (root, x, y): one group is held at a time."""

    def close(held: list[pd.DataFrame]) -> pd.DataFrame:
        g = pd.concat(held, ignore_index=True).drop_duplicates("node")
        sets = [shingle_sets(np.asarray(h, np.int64), np.array([len(h)]))[0] for h in g["h"]]
        names = g["node"].tolist()
        links, forest = compare(names, g["mult"].to_numpy(np.int64), sets, g["block"].to_numpy())
        a = pd.DataFrame({"node": names, "links": links, "other": None})
        b = pd.DataFrame({"node": [x for x, _ in forest], "links": 0, "other": [y for _, y in forest]})
        out = pd.concat([a[a["links"] > 0], b], ignore_index=True)
        return out.astype({"links": "int64"})

    key, held = None, []
    for pdf in batches:
        if not len(pdf):
            continue
        for k, part in pdf.groupby(["root", "x", "y"], sort=False):
            if key is not None and k != key:
                yield close(held)
                held = []
            key = k
            held.append(part)
    if held:
        yield close(held)


def hashed_words(rows: DataFrame) -> DataFrame:
    """``text`` replaced by the hashes ``h`` of its words."""
    kept = [c for c in rows.columns if c != "text"]
    return rows.select(*kept, words(F.col("text")).alias("w")).select(*kept, word_hashes(F.col("w")).alias("h"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, class_id, n_links for every row of ``docs``."""
    return classes(docs).select("doc_id", "class_id", "n_links")


def classes(docs: DataFrame) -> DataFrame:
    """The same with ``th``, a hash of the text that tells rows apart, and ``class_key``, which is never null."""
    base = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"), F.col("text"))
    kind = dict(docs.dtypes)["doc_id"]
    hashed = hashed_words(base.select("doc_id", "th", "text"))
    signed = through_table(hashed.mapInArrow(_sign, f"doc_id {kind}, th long, node string, size int, labels binary, bits binary"), "signatures")
    first = F.min(F.struct("th", "doc_id")).alias("first")
    nodes = through_table(signed.groupBy("node").agg(F.count(F.lit(1)).alias("mult"), F.min("doc_id").alias("least"), first, F.max("size").alias("size"), F.first("labels").alias("labels"), F.first("bits").alias("bits")), "nodes")
    members = components(forest_links(nodes))
    weight = members.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    placed = members.join(weight, "root").withColumn("block", F.pmod(F.xxhash64("node", F.lit(1)), F.col("blocks")).cast("int"))
    wanted = placed.join(nodes.select("node", "mult", "first.th", "first.doc_id"), "node")
    text = base.select(F.col("doc_id").alias("d2"), F.col("th").alias("t2"), "text")
    fetched = wanted.join(text, (F.col("th") == F.col("t2")) & F.col("doc_id").eqNullSafe(F.col("d2")))
    rows = hashed_words(fetched.select("root", "node", "mult", "block", "blocks", "text"))
    spread = rows.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("o")).select("root", F.least("block", "o").alias("x"), F.greatest("block", "o").alias("y"), "node", "mult", "block", "h")
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    grouped = spread.repartition(n, "root", "x", "y").sortWithinPartitions("root", "x", "y")
    checked = through_table(grouped.mapInPandas(_verify, "node string, links long, other string"), "verified")
    kept = components(checked.where("other is not null").select(F.col("node").alias("a"), F.col("other").alias("b")))
    own = kept.join(nodes.select("node", "least"), "node")
    named = own.join(own.groupBy("root").agg(F.min("least").alias("class_id")), "root").select("node", "root", "class_id")
    counted = checked.where("links > 0").groupBy("node").agg(F.sum("links").alias("links"))
    table = nodes.select("node", "mult", "least").join(named, "node", "left").join(counted, "node", "left")
    table = table.select("node", F.coalesce("root", "node").alias("class_key"), F.when(F.col("root").isNull(), F.col("least")).otherwise(F.col("class_id")).alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("mult") - 1).cast("long").alias("n_links"))
    return signed.select("doc_id", "th", "node").join(table, "node").select("doc_id", "th", "class_key", "class_id", "n_links")


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of each class, with all its columns: the one with the least doc_id."""
    own = classes(docs).where(F.col("doc_id").eqNullSafe(F.col("class_id")))
    chosen = own.groupBy("class_key").agg(F.min(F.struct("th", "doc_id")).alias("c")).select(F.col("c.th").alias("t2"), F.col("c.doc_id").alias("d2"))
    th = F.xxhash64(F.coalesce("text", F.lit("")))
    name, t2, d2 = (free_name(docs, x) for x in ("__th", "__t2", "__d2"))
    chosen = chosen.select(F.col("t2").alias(t2), F.col("d2").alias(d2))
    kept = docs.withColumn(name, th).join(chosen, (F.col(name) == F.col(t2)) & F.col("doc_id").eqNullSafe(F.col(d2)), "left_semi")
    return kept.dropDuplicates(["doc_id", name]).select(docs.columns)

"""Simple orders: the starting points of reordering and the baselines it is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import BipartiteGraph, degrees, densify


def _ordering(rows: DataFrame, keys: list) -> DataFrame:
    return densify(rows, keys, "pos").select("node", "pos")


def random_order(g: BipartiteGraph, seed: int = 42) -> DataFrame:
    """Order of a keyed hash: the same on any engine and partitioning."""
    mixed = F.md5(F.concat(F.col("node").cast("string"), F.lit(str(seed))))
    return _ordering(g.nodes.select("node", mixed.alias("k")), ["k", "node"])


def key_order(g: BipartiteGraph) -> DataFrame:
    """Lexicographic by the nodes' descriptor (URL or other), nulls first."""
    return _ordering(g.nodes.select("node", "sort_key"), [F.col("sort_key").asc_nulls_first(), F.col("node")])


def length_order(g: BipartiteGraph) -> DataFrame:
    """Most incidences first."""
    deg = g.nodes.select("node").join(degrees(g), "node", "left")
    return _ordering(deg.select("node", (-F.coalesce("count", F.lit(0))).alias("k")), ["k", "node"])


def identity_order(g: BipartiteGraph) -> DataFrame:
    return _ordering(g.nodes.select("node"), ["node"])


def minhash_order(g: BipartiteGraph) -> DataFrame:
    """A cheap similarity-based start: nodes by the two least hashes among their features."""
    low = g.incidence.groupBy("node").agg(F.min(F.xxhash64("feature")).alias("a"), F.min(F.xxhash64(F.lit(7), "feature")).alias("b"))
    return _ordering(g.nodes.select("node").join(low, "node", "left"), [F.col("a").asc_nulls_first(), F.col("b").asc_nulls_first(), F.col("node")])


ORDERS = {"random": random_order, "key": key_order, "length": length_order, "identity": identity_order, "minhash": minhash_order}


def default_order(g: BipartiteGraph, kind: str) -> DataFrame:
    """Graphs start from the length order, text indexes from the key order."""
    return length_order(g) if kind == "graph" else key_order(g)


def mapping(ordering: DataFrame) -> DataFrame:
    """old number -> new number."""
    return ordering.select(F.col("node").alias("old"), F.col("pos").alias("new"))


def invert(ordering: DataFrame) -> DataFrame:
    """The inverse permutation, as an ordering of positions."""
    return ordering.select(F.col("pos").alias("node"), F.col("node").alias("pos"))


def compose(first: DataFrame, second: DataFrame) -> DataFrame:
    """Apply ``first``, then ``second`` to its positions."""
    return first.join(second.select(F.col("node").alias("mid"), F.col("pos").alias("last")), F.col("pos") == F.col("mid")).select("node", F.col("last").alias("pos"))


def check_permutation(ordering: DataFrame) -> DataFrame:
    """One row: whether positions are a bijection onto 0 .. N-1."""
    return ordering.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("node").alias("nodes"), F.countDistinct("pos").alias("positions"), F.min("pos").alias("lo"), F.max("pos").alias("hi")).select(
        "n", ((F.col("n") == 0) | ((F.col("n") == F.col("nodes")) & (F.col("n") == F.col("positions")) & (F.col("lo") == 0) & (F.col("hi") == F.col("n") - 1))).alias("ok")
    )

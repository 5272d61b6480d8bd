"""The given tables, and graphs built from them (workloads W1 to W9)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.graph import BipartiteGraph, build_graph, hold, of_lists
from ..session import materialise

#: Fixed value: what counts as a token, also in the oracles.
TOKEN = r"[\p{L}\p{N}]+"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokens(text) -> F.Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(0))


def visible(html) -> F.Column:
    """Page text without scripts, styles and tags."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.regexp_replace(bare, r"<[^>]*>", " ")


def _terms(df: DataFrame, key: str, text) -> DataFrame:
    return df.select(F.col(key).alias("node"), F.explode(tokens(text)).alias("feature"))


def doc_terms(spark, sf_dir) -> BipartiteGraph:
    docs = load(spark, sf_dir, "documents")
    return build_graph(_terms(docs, "doc_id", F.col("text")), docs.select(F.col("doc_id").alias("node"), F.col("source").alias("sort_key")), weighted=True)


def page_terms(spark, sf_dir) -> BipartiteGraph:
    pages = load(spark, sf_dir, "pages")
    return build_graph(_terms(pages, "page_id", visible(F.col("html"))), pages.select(F.col("page_id").alias("node"), F.col("url").alias("sort_key")), weighted=True)


def page_links(spark, sf_dir) -> BipartiteGraph:
    pages = load(spark, sf_dir, "pages")
    pairs = pages.select(F.col("page_id").alias("node"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("feature"))
    return build_graph(pairs, pages.select(F.col("page_id").alias("node"), F.col("url").alias("sort_key")))


def part_supp(spark, sf_dir) -> BipartiteGraph:
    items = load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("node"), F.col("l_suppkey").alias("feature"))
    names = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("node"), F.col("p_name").alias("sort_key"))
    return build_graph(items, items.select("node").distinct().join(names, "node", "left"))


def vec_knn(spark, sf_dir, k: int = 16, block: int = 2048) -> BipartiteGraph:
    """k nearest vectors by cosine, ties to the smaller id.

    Every vector is a stated query against all rows.  Rows are packed into blocks of about ``block``
    vectors; a pair of blocks is one matrix product in one task, which passes on k rows a query only.
    """
    v = load(spark, sf_dir, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    blocks = max(1, -(-v.count() // block))
    packed = v.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("b")).agg(F.collect_list(F.struct("vec_id", "e")).alias("rows"))
    left = packed.select("b", "rows", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"))
    right = packed.select(F.col("b").alias("other"), F.col("rows").alias("others"))
    pairs = left.join(right, "other").select("rows", "others")

    def nearest(batches):
        def unit(rows):
            ids = np.array([r["vec_id"] for r in rows], np.int64)
            m = np.array([r["e"] for r in rows], np.float64)
            with np.errstate(invalid="ignore", divide="ignore"):
                return ids, m / np.sqrt((m * m).sum(axis=1))[:, None]

        for pdf in batches:
            for a, b in zip(pdf["rows"], pdf["others"], strict=True):
                (ids, m), (far, n) = unit(a), unit(b)
                s = np.round(m @ n.T, 6)
                s[ids[:, None] == far[None, :]] = -np.inf
                by_id = np.argsort(far, kind="stable")
                best = by_id[np.argsort(-s[:, by_id], axis=1, kind="stable")[:, :k]]
                top = np.take_along_axis(s, best, axis=1)
                keep = np.isfinite(top)
                yield pd.DataFrame({"node": np.repeat(ids, best.shape[1])[keep.ravel()], "feature": far[best][keep], "s": top[keep]})

    overall = Window.partitionBy("node").orderBy(F.desc("s"), "feature")
    best = pairs.mapInPandas(nearest, "node long, feature long, s double")
    best = best.withColumn("r", F.row_number().over(overall)).where(F.col("r") <= k)
    return build_graph(best.select("node", "feature"), v.select(F.col("vec_id").alias("node"), F.col("label").cast("string").alias("sort_key")))


def hour_users(spark, sf_dir) -> BipartiteGraph:
    ev = load(spark, sf_dir, "events")
    hour = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 3600)
    pairs = ev.select(hour.alias("node"), F.col("user_id").alias("feature"))
    return build_graph(pairs, pairs.select("node").distinct().withColumn("sort_key", F.col("node").cast("string")))


def conv_terms(spark, sf_dir) -> BipartiteGraph:
    c = load(spark, sf_dir, "conversations")
    return build_graph(_terms(c, "conv_id", F.col("text")), c.select(F.col("conv_id").alias("node"), F.lit(None).cast("string").alias("sort_key")).distinct(), weighted=True)


def cust_parts(spark, sf_dir) -> BipartiteGraph:
    o = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("node"))
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("feature"))
    pairs = o.join(li, o.o_orderkey == li.l_orderkey).select("node", "feature")
    seg = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node"), F.col("c_mktsegment").alias("sort_key"))
    return build_graph(pairs, pairs.select("node").distinct().join(seg, "node", "left"))


def bench_docs(spark, sf_dir) -> BipartiteGraph:
    """Documents and benchmark items together; items get negative node numbers."""
    d = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("node"), "text", F.col("source").alias("sort_key"))
    b = load(spark, sf_dir, "benchmark").select((-1 - F.col("item_id")).alias("node"), "text", F.lit("benchmark").alias("sort_key"))
    both = d.unionByName(b)
    return build_graph(_terms(both, "node", F.col("text")), both.select("node", "sort_key"), weighted=True)


#: Text graphs: table, key and text.
TEXTS = {
    "doc_terms": ("documents", "doc_id", lambda: F.col("text")),
    "page_terms": ("pages", "page_id", lambda: visible(F.col("html"))),
    "conv_terms": ("conversations", "conv_id", lambda: F.col("text")),
}


def held(spark, sf_dir, w: str) -> BipartiteGraph:
    """A workload's graph without weights, built once and held as lists of features as numbers.

    A text's words become distinct numbers where the text lies, and only where nodes have several rows do their lists
    meet: words are not shuffled one by one.
    """
    g = WORKLOADS[w](spark, sf_dir)
    if w not in TEXTS:
        return hold(g)
    name, key, text = TEXTS[w]
    nodes = materialise(g.nodes, "nodes")
    rows = load(spark, sf_dir, name).where(F.col(key).isNotNull())
    words = F.transform(tokens(F.coalesce(text(), F.lit(""))), lambda x: F.xxhash64(x))
    lists = rows.select(F.col(key).alias("node"), F.array_distinct(words).alias("feats"))
    if rows.select(key).count() > nodes.count():  # rows of one node lie apart
        lists = lists.groupBy("node").agg(F.array_distinct(F.flatten(F.collect_list("feats"))).alias("feats"))
    return of_lists(lists, nodes)


WORKLOADS = {
    "doc_terms": doc_terms,
    "page_terms": page_terms,
    "page_links": page_links,
    "part_supp": part_supp,
    "vec_knn": vec_knn,
    "hour_users": hour_users,
    "conv_terms": conv_terms,
    "cust_parts": cust_parts,
    "bench_docs": bench_docs,
}

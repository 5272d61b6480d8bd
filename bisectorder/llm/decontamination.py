"""Benchmark decontamination, in DataFrame operations only.

Documents are compared with benchmark items through windows of an item's own length.  A
similar window holds a shingle of a known subset of the item's, but at any place: words
inserted, deleted or moved shift it.  So around every such shingle of a document all windows that
hold it are formed, save those that a document's end leaves too short.  Their SimHash fingerprints (64 bits, each shingle
counted as often as it occurs) are looked up in a multi-index: the fingerprint is cut
into BLOCKS blocks, and within RADIUS differing bits at least one block differs in
RADIUS // BLOCKS bits or fewer, so listing each item's blocks with all values that near
finds every item in the radius.  Candidates are verified by the exact weighted Jaccard
similarity of the shingle multisets.

RADIUS is set so that a window of similarity 0.8 lies beyond it with a chance of about one in a
million (expected distance 9.5 bits, deviation 2.9).

Items are taken in blocks of bounded size, each broadcast; rows of documents stay where
they are, so a passage that a third of all documents share causes no skew.

Defined results: items of fewer than five words count as one shingle of all their words;
items without a word match nothing; null and empty texts match nothing; windows are
clipped at a document's ends; repeated rows give one result; a null doc_id is reported
as null; per document and item the most similar window counts, ties to the earlier start.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import free_name, through_table
from .words import SHINGLE, SIMILARITY, shingle_texts, words

BLOCKS, RADIUS = 8, 23
BITS = 64 // BLOCKS
#: Items broadcast at once.
ITEM_BLOCK = 1000


def simhash(hashed: Column) -> Column:
    """64 majority bits over the hashes of a shingle multiset (a tie counts as 0)."""
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    set_in = lambda h, b: F.call_function("shiftrightunsigned", h, b).bitwiseAND(one)
    votes = F.transform(F.sequence(F.lit(0), F.lit(63)), lambda b: F.aggregate(hashed, none, lambda n, h: n + set_in(h, b)))
    bits = F.transform(votes, lambda v, b: F.when(v * 2 > F.size(hashed), F.call_function("shiftleft", one, b)).otherwise(none))
    return F.aggregate(bits, none, lambda x, y: x.bitwiseOR(y))


def block_value(fingerprint: Column, b: int) -> Column:
    return F.shiftrightunsigned(fingerprint, b * BITS).bitwiseAND(F.lit((1 << BITS) - 1).cast("long")).cast("int")


def near_masks() -> list[int]:
    """All block values within RADIUS // BLOCKS bits of 0."""
    return [sum(1 << b for b in c) for k in range(RADIUS // BLOCKS + 1) for c in combinations(range(BITS), k)]


def weighted_jaccard(a: Column, b: Column) -> Column:
    """Sum of the lesser counts over the sum of the greater, over all shingles of both."""
    count = lambda xs, x: F.size(F.filter(xs, lambda y: y == x))
    both = F.aggregate(F.array_intersect(a, b), F.lit(0), lambda n, x: n + F.least(count(a, x), count(b, x)))
    total = F.size(a) + F.size(b) - both
    return F.when(total > 0, both / total).otherwise(F.lit(0.0))


def _items(benchmark: DataFrame) -> DataFrame:
    w = words(F.col("text"))
    return (
        benchmark.where(F.col("item_id").isNotNull())
        .select("item_id", w.alias("w"))
        .where(F.size("w") > 0)
        .select("item_id", "w", F.size("w").alias("n"), F.least(F.size("w"), F.lit(SHINGLE)).alias("k"))
        .dropDuplicates(["item_id", "w"])
    )


def contaminated(docs: DataFrame, benchmark: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """doc_id, item_id, start_word, n_words, similarity of every document and item that meet."""
    items = _items(benchmark)
    sizes = items.groupBy("k").count().collect()
    total = sum(r["count"] for r in sizes)
    out = None
    for k in sorted(r["k"] for r in sizes):
        n_blocks = max(1, -(-total // ITEM_BLOCK))
        for block in range(n_blocks):
            own = items.where((F.col("k") == k) & (F.pmod(F.xxhash64("item_id"), F.lit(n_blocks)) == block))
            found = _against(docs, own, k, least)
            out = found if out is None else out.unionAll(found)
    if out is None:
        out = docs.sparkSession.createDataFrame([], f"doc_id {dict(docs.dtypes)['doc_id']}, item_id {dict(benchmark.dtypes)['item_id']}, start_word int, n_words int, similarity double")
    # the bound comes last: before the aggregate it would be moved below the shingles and cut them for every element
    best = F.min(F.struct((-F.col("similarity")).alias("s"), F.col("start_word"), F.col("n_words"))).alias("b")
    return out.groupBy("doc_id", "item_id").agg(best).select("doc_id", "item_id", "b.start_word", "b.n_words", (-F.col("b.s")).alias("similarity")).where(F.col("similarity") >= least)


def _seeds(items: DataFrame, k: int, least: float) -> DataFrame:
    """(word, n, ahead, shingle): words that bring a document and an item together.

    A window that is similar enough lacks at most (1 - least) of an item's m shingles, so of any
    floor((1 - least) * m) + 1 of them it holds one.  Those whose longest word is longest are
    taken, as long words are rare; that word finds the shingle, which starts ``ahead`` words before it.
    """
    longest = lambda i: F.array_min(F.transform(F.sequence(i, i + (k - 1)), lambda j: F.struct((-F.length(F.get("w", j))).alias("len"), j.alias("at"))))
    ranked = F.array_sort(F.transform(F.sequence(F.lit(0), F.size("w") - k), lambda i: F.struct(longest(i).alias("best"), i.alias("from"))))
    take = F.floor((F.size("w") - (k - 1)) * (1 - least) + 1e-9).cast("int") + 1
    picked = items.select("n", "w", F.explode(F.slice(ranked, 1, take)).alias("r"))
    at, begin = F.col("r.best.at"), F.col("r.from")
    return picked.select(F.get("w", at).alias("word"), "n", (at - begin).alias("ahead"), F.array_join(F.slice("w", begin + 1, k), " ").alias("shingle")).distinct()


def _against(docs: DataFrame, items: DataFrame, k: int, least: float) -> DataFrame:
    """Windows near one block of items (its size is bounded), all with shingles of k words, and their similarity."""
    seeds = _seeds(items, k, least)
    listed = sorted(r["word"] for r in seeds.select("word").distinct().collect())
    if not listed:
        listed = [""]
    cut = docs.select("doc_id", words(F.col("text")).alias("w"))
    # positions of seed words, found row by row: all other words stay where they are
    # which seed words a text has is a hash test of the whole array; only those few are then looked for one by one
    has = cut.select("doc_id", "w", F.array_intersect("w", F.array(*[F.lit(x) for x in listed])).alias("has"))
    marked = has.select("doc_id", "w", F.when(F.size("has") > 0, F.array_compact(F.transform("w", lambda x, i: F.when(F.array_contains("has", x), i)))).alias("hits"))
    # the outer form keeps the optimizer from testing hits, and so cutting words, a second time below
    hits = marked.select("doc_id", "w", F.explode_outer("hits").alias("p")).where(F.col("p").isNotNull()).withColumn("word", F.get("w", F.col("p")))
    same = (F.col("p") >= F.col("ahead")) & (F.array_join(F.slice("w", F.greatest(F.lit(1), F.col("p") - F.col("ahead") + 1), k), " ") == F.col("shingle"))
    first = F.col("p") - F.col("ahead")
    # a window's shingles are an item's at most, so one with fewer than ``least`` of their number is not similar
    enough = F.ceil((F.col("n") - (k - 1)) * least - 1e-9).cast("int") + (k - 1)
    lowest, highest = F.greatest(F.lit(0), first - F.col("n") + k), F.least(first, F.size("w") - enough)
    starts = F.when(lowest <= highest, F.sequence(lowest, highest))
    aligned = hits.join(F.broadcast(seeds), "word").where(same).select("doc_id", "w", "n", F.explode(starts).alias("start_word"))
    windows = aligned.select("doc_id", "start_word", "n", F.slice("w", F.col("start_word") + 1, F.col("n")).alias("ww")).distinct()
    # few windows are left: a table of them is the place to restart from, and spares a second evaluation
    windows = windows.withColumn("hs", F.transform(shingle_texts(F.col("ww"), k), lambda x: F.xxhash64(x))).withColumn("f", simhash(F.col("hs"))).drop("hs")
    windows = through_table(windows, "windows")
    prints = items.select("item_id", F.col("n").alias("n2"), shingle_texts(F.col("w"), k).alias("s2"))
    prints = prints.withColumn("hs", F.transform("s2", lambda x: F.xxhash64(x))).withColumn("f2", simhash(F.col("hs"))).drop("hs")
    prints = through_table(prints.withColumn("no", F.monotonically_increasing_id()), "fingerprints")
    masks = F.array(*[F.lit(m) for m in near_masks()])
    cuts = prints.select("no", "n2", "f2", F.explode(F.array(*[F.struct(F.lit(b).alias("b"), block_value(F.col("f2"), b).alias("v")) for b in range(BLOCKS)])).alias("e"))
    index = cuts.select("no", "n2", "f2", F.col("e.b").alias("b2"), F.explode(F.transform(masks, lambda m: F.col("e.v").bitwiseXOR(m))).alias("v2"))
    cut = windows.select("*", F.explode(F.array(*[F.struct(F.lit(b).alias("b"), block_value(F.col("f"), b).alias("v")) for b in range(BLOCKS)])).alias("e"))
    differing = F.bit_count(F.col("f").bitwiseXOR(F.col("f2")))
    near = cut.join(F.broadcast(index), (F.col("n") == F.col("n2")) & (F.col("e.b") == F.col("b2")) & (F.col("e.v") == F.col("v2"))).where(differing <= RADIUS)
    # a pair can meet in several blocks: it counts in the first block that is near enough
    per_block = [F.bit_count(block_value(F.col("f").bitwiseXOR(F.col("f2")), b)) <= RADIUS // BLOCKS for b in range(BLOCKS)]
    first = F.coalesce(*[F.when(per_block[b], F.lit(b)) for b in range(BLOCKS)])
    whole = near.where(F.col("e.b") == first).join(F.broadcast(prints.select("no", "item_id", "s2")), "no")
    return (
        whole.select("doc_id", "item_id", "start_word", F.col("n").alias("n_words"), shingle_texts(F.col("ww"), k).alias("s"), "s2")
        .select("doc_id", "item_id", "start_word", "n_words", weighted_jaccard(F.col("s"), F.col("s2")).alias("similarity"))
    )


def keep_uncontaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs`` that meet no benchmark item, unchanged."""
    key = F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce("text", F.lit("")))
    name = free_name(docs, "__key")
    found = contaminated(docs.select(key.alias("doc_id"), "text"), benchmark).select(F.col("doc_id").alias(name)).distinct()
    return docs.withColumn(name, key).join(found, name, "left_anti").select(docs.columns)

"""One pass over all active sections of a level, in DataFrame operations.

State rows are ``(node, pos, lo, n)``: the section [lo, lo+n) and the node's slot in it.
Halves are arithmetic on these; counts and node sums are hash aggregates; the selection
about the median ranks only where it must.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import materialise
from .gains import UNIT, feature_biases
from .graph import densify
from .kernel import threshold

#: Sections with more nodes than this are selected by counting, not by ranking all.
RANK_ALL = 100_000
#: Bins of one counting round.
BINS = 1024
#: Sections whose limits or offsets are broadcast at most; with more of them each is small enough for a window.
MAX_SECTIONS = 100_000


def numbered_within(df: DataFrame, group: list[str], keys: list) -> DataFrame:
    """``k``: place of each row in its group, from 1, without bringing a group to one task.

    All rows are numbered by range partitions in the order of group and keys; a group's places begin at its
    least number.  The groups must be few (MAX_SECTIONS): their first numbers are broadcast.
    """
    numbered = densify(df, [*[F.col(c) for c in group], *keys], "__i", "ranked")
    first = numbered.groupBy(*group).agg(F.min("__i").alias("__first"))
    return numbered.join(F.broadcast(first), group).withColumn("k", F.col("__i") - F.col("__first") + 1).drop("__i", "__first")


def ranked_within(df: DataFrame, group: list[str], keys: list, large: bool) -> DataFrame:
    """``k`` by a window, or by :func:`numbered_within` where groups are large."""
    if large:
        return numbered_within(df, group, keys)
    return df.withColumn("k", F.row_number().over(Window.partitionBy(*group).orderBy(*keys)))


def with_halves(state: DataFrame) -> DataFrame:
    """Adds side (0 left, 1 right), n1, n2; the left half has n div 2 slots."""
    n1 = F.expr("n div 2")
    return state.withColumn("n1", n1).withColumn("n2", F.col("n") - F.col("n1")).withColumn("side", F.when(F.col("pos") >= F.col("lo") + F.col("n1"), 1).otherwise(0))


def count_sides(incidence: DataFrame, halves: DataFrame) -> DataFrame:
    """(lo, feature, l, r, n1, n2)."""
    rows = incidence.select("node", "feature").join(halves.select("node", "lo", "side", "n1", "n2"), "node")
    return rows.groupBy("lo", "feature").agg(
        F.sum(F.lit(1) - F.col("side")).cast("long").alias("l"), F.sum("side").cast("long").alias("r"), F.first("n1").alias("n1"), F.first("n2").alias("n2")
    )


def node_biases(incidence: DataFrame, stats: DataFrame, halves: DataFrame) -> DataFrame:
    """``halves`` plus bias: sum over the node's features of the pull on its side; 0 without features.

    ``stats`` has l2r and r2l.  Features that pull on neither side are dropped before the join.
    """
    useful = stats.where((F.coalesce("l2r", F.lit(0)) != 0) | (F.coalesce("r2l", F.lit(0)) != 0)).select("lo", "feature", "l2r", "r2l")
    rows = incidence.select("node", "feature").join(halves.select("node", "lo", "side"), "node").join(useful, ["lo", "feature"])
    sums = rows.groupBy("node").agg(F.sum(F.when(F.col("side") == 0, F.col("l2r")).otherwise(F.col("r2l"))).alias("bias"))
    return halves.join(sums, "node", "left").withColumn("bias", F.coalesce("bias", F.lit(0).cast("long")))


def with_key(biased: DataFrame, raised: float) -> DataFrame:
    """Cooling: right biases rise by ``raised`` before anything is compared."""
    shift = int(round(raised * UNIT))
    return biased.withColumn("key", F.col("bias") + F.when(F.col("side") == 1, F.lit(shift)).otherwise(F.lit(0)))


def select_by_rank(keyed: DataFrame) -> DataFrame:
    """new_side by ranking each section (key, then side, then slot)."""
    w = Window.partitionBy("lo").orderBy("key", "side", "pos")
    return keyed.withColumn("new_side", F.when(F.row_number().over(w) <= F.col("n1"), 0).otherwise(1))


def select_by_counting(keyed: DataFrame, bins: int = BINS, band: int = RANK_ALL) -> DataFrame:
    """The same without ranking whole sections, for any size.

    Every section keeps an interval of keys that holds its median.  A counting pass over
    equal bins narrows the interval to one bin; the next pass works inside that.  Once the
    interval holds few rows, or one key value, only its rows are ranked, by key, side and slot.
    """
    limits = keyed.groupBy("lo").agg(F.min("key").alias("a"), F.max("key").alias("z"), F.first("n1").alias("want"), F.count(F.lit(1)).alias("inside"))
    while True:
        wide = limits.where((F.col("inside") > band) & (F.col("z") > F.col("a"))).limit(1).count()
        if not wide:
            break
        step = F.greatest(F.lit(1), F.ceil((F.col("z") - F.col("a") + 1) / bins)).cast("long")
        binned = keyed.join(F.broadcast(limits.withColumn("step", step)), "lo").where((F.col("key") >= F.col("a")) & (F.col("key") <= F.col("z")))
        counts = binned.groupBy("lo", F.expr("(key - a) div step").alias("b")).agg(F.count(F.lit(1)).alias("c"), F.first("a").alias("a"), F.first("z").alias("z"), F.first("step").alias("step"), F.first("want").alias("want"))
        w = Window.partitionBy("lo").orderBy("b")
        cum = counts.withColumn("before", F.coalesce(F.sum("c").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        hit = cum.where((F.col("want") > F.col("before")) & (F.col("want") <= F.col("before") + F.col("c")))
        rows = hit.select("lo", (F.col("a") + F.col("b") * F.col("step")).alias("a"), F.least(F.col("z"), F.col("a") + (F.col("b") + 1) * F.col("step") - 1).alias("z"), (F.col("want") - F.col("before")).alias("want"), F.col("c").alias("inside")).collect()
        limits = keyed.sparkSession.createDataFrame([tuple(r) for r in rows], "lo long, a long, z long, want long, inside long")
    marked = keyed.join(F.broadcast(limits), "lo").withColumn("zone", F.when(F.col("key") < F.col("a"), 0).when(F.col("key") > F.col("z"), 2).otherwise(1))
    w = Window.partitionBy("lo", "zone").orderBy("key", "side", "pos")
    ranked = marked.where("zone = 1").withColumn("new_side", F.when(F.row_number().over(w) <= F.col("want"), 0).otherwise(1))
    sure = marked.where("zone <> 1").withColumn("new_side", F.when(F.col("zone") == 0, 0).otherwise(1))
    return ranked.unionByName(sure).drop("a", "z", "want", "inside", "zone")


def pairs_sorted(keyed: DataFrame, large: bool = False) -> DataFrame:
    """Sort-pairing: k-th strongest leaver and k-th strongest enterer of each section that gain by trading."""
    left = ranked_within(keyed.where("side = 0"), ["lo"], [F.desc("key"), F.desc("pos")], large)
    right = ranked_within(keyed.where("side = 1"), ["lo"], [F.col("key"), F.col("pos")], large)
    a = left.select("lo", "k", F.col("node").alias("left_node"), F.col("pos").alias("left_pos"), F.col("key").alias("left_key"))
    b = right.select("lo", "k", F.col("node").alias("right_node"), F.col("pos").alias("right_pos"), F.col("key").alias("right_key"))
    return a.join(b, ["lo", "k"]).where("left_key > right_key").withColumn("pair_gain", F.col("left_key") - F.col("right_key"))


def select_sorted(keyed: DataFrame, large: bool = False) -> DataFrame:
    """new_side by sort-pairing."""
    p = pairs_sorted(keyed, large)
    gone = p.select(F.col("left_node").alias("node"), F.lit(1).alias("t")).unionAll(p.select(F.col("right_node").alias("node"), F.lit(0).alias("t")))
    return keyed.join(gone, "node", "left").withColumn("new_side", F.coalesce("t", "side")).drop("t")


def apply_exchange(selected: DataFrame, placement: str = "slot", large: bool = False) -> DataFrame:
    """k-th mover to the right and k-th mover to the left of a section trade slots."""
    movers = selected.where("new_side <> side")
    if placement == "strength":
        rank = F.when(F.col("side") == 0, -F.col("key")).otherwise(F.col("key"))
        keys = [rank, F.when(F.col("side") == 0, -F.col("pos")).otherwise(F.col("pos"))]
    else:
        keys = [F.col("pos")]
    ranked = ranked_within(movers, ["lo", "side"], keys, large).select("node", "lo", "side", "pos", "k")
    other = ranked.select("lo", (F.lit(1) - F.col("side")).alias("side"), "k", F.col("pos").alias("new_pos"))
    traded = ranked.join(other, ["lo", "side", "k"]).select("node", "new_pos")
    return selected.join(traded, "node", "left").withColumn("moved", F.col("new_pos").isNotNull()).withColumn("pos", F.coalesce("new_pos", "pos")).drop("new_pos")


def biased_keys(incidence: DataFrame, state: DataFrame, estimator: str, raised: float) -> DataFrame:
    halves = with_halves(state)
    stats = feature_biases(count_sides(incidence, halves), estimator)
    return with_key(node_biases(incidence, stats, halves), raised)


def run_pass(incidence: DataFrame, state: DataFrame, number: int, o, largest: int = 0, sections: int = 1) -> DataFrame:
    """State after one pass, with ``moved``; ``largest`` section and number of ``sections`` choose how movers are found."""
    keyed = biased_keys(incidence, state, o.estimator, threshold(o, number))
    large = largest > RANK_ALL and sections <= MAX_SECTIONS
    if large:  # biases are used several times below
        keyed = materialise(keyed, "keyed")
    if o.pairing == "sort":
        selected = select_sorted(keyed, large)
    elif large:
        selected = materialise(select_by_counting(keyed), "selected")
    else:
        selected = select_by_rank(keyed)
    return apply_exchange(selected, o.placement, large).select("node", "pos", "lo", "n", "moved")


def descend(state: DataFrame) -> DataFrame:
    """Sections one level down."""
    n1 = F.expr("n div 2")
    right = F.col("pos") >= F.col("lo") + n1
    return state.select("node", "pos", F.when(right, F.col("lo") + n1).otherwise(F.col("lo")).alias("lo"), F.when(right, F.col("n") - n1).otherwise(n1).alias("n"))

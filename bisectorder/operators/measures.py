"""Cost and accuracy measures of orders, and of runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .gains import list_bits
from .graph import CHUNK, BipartiteGraph, feature_table, gap_sums, log_sums


def loggap(g: BipartiteGraph, ordering: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """One row: incidences, bits, loggap (mean binary logarithm of all gaps)."""
    bits, m = F.sum("b"), F.sum("m")
    sums = gap_sums(g, ordering, F.log2, chunk) if g.forward is None else log_sums(g, ordering)
    return sums.agg(F.coalesce(m, F.lit(0)).alias("incidences"), F.round(bits, 3).alias("bits"), F.round(bits / m, 6).alias("loggap"))


def loggap_by(g: BipartiteGraph, ordering: DataFrame, by: str = "feature", chunk: int = CHUNK) -> DataFrame:
    """loggap per feature, or per power-of-two class of list lengths."""
    per = gap_sums(g, ordering, F.log2, chunk).groupBy("feature").agg(F.sum("m").alias("df"), F.sum("b").alias("b"))
    if by == "feature":
        return per.select("feature", "df", F.round(F.col("b") / F.col("df"), 6).alias("loggap"))
    return per.groupBy(F.floor(F.log2("df")).alias("bucket")).agg(F.sum("df").alias("incidences"), F.round(F.sum("b") / F.sum("df"), 6).alias("loggap"))


def _sizes(g: BipartiteGraph) -> DataFrame:
    return feature_table(g).crossJoin(F.broadcast(g.nodes.agg(F.count(F.lit(1)).alias("n"))))  # one row


def random_bound_bits(g: BipartiteGraph) -> DataFrame:
    """Least size of lists whose nodes are chosen at random."""
    return _sizes(g).agg(F.round(F.sum(F.col("df") * (F.log2(F.col("n") / F.col("df")) + 1.5)), 4).alias("bound_bits"))


def model_bits(g: BipartiteGraph) -> DataFrame:
    return _sizes(g).agg(F.round(F.sum(list_bits(F.col("df"), F.col("n"))), 4).alias("model_bits"))


def section_cost(stats: DataFrame) -> DataFrame:
    """Model size of both halves of every section; a diagnostic that need not fall each pass."""
    both = list_bits(F.col("l"), F.col("n1")) + list_bits(F.col("r"), F.col("n2"))
    return stats.groupBy("lo").agg(F.round(F.sum(both), 4).alias("bits"))


def moves_by_level(telemetry: DataFrame, total: int) -> DataFrame:
    """Nodes moved at each level, as % of all nodes (passes add up)."""
    return telemetry.groupBy("level").agg(F.round(F.sum("moved") * 100.0 / total, 6).alias("moved_pct"))


def passes_by_level(telemetry: DataFrame) -> DataFrame:
    per = telemetry.groupBy("level", "lo").agg(F.count(F.lit(1)).alias("passes"))
    return per.groupBy("level").agg(F.round(F.avg("passes"), 6).alias("mean_passes"), F.count(F.lit(1)).alias("sections"))


def work(telemetry: DataFrame) -> DataFrame:
    """Depth-adjusted passes: each counts for its section's share of the nodes."""
    return telemetry.agg(F.sum(F.pow(F.lit(0.5), F.col("level") - 1)).alias("work"))


def work_fraction(telemetry: DataFrame, reference: DataFrame) -> DataFrame:
    a, b = work(telemetry), work(reference).withColumnRenamed("work", "ref_work")
    return a.crossJoin(b).select(F.round(F.col("work") * 100 / F.col("ref_work"), 6).alias("work_pct"))  # one row each


def progress(telemetry: DataFrame) -> DataFrame:
    """Share of a level's passes done by the time each ended."""
    w = Window.partitionBy("level").orderBy("ended")
    total = F.count(F.lit(1)).over(Window.partitionBy("level"))
    start = telemetry.agg(F.min("started").alias("t0"))
    return telemetry.crossJoin(F.broadcast(start)).select("level", (F.col("ended") - F.col("t0")).alias("at"), (F.row_number().over(w) / total).alias("done"))  # one row


def cumulative_time(telemetry: DataFrame) -> DataFrame:
    """Share of the elapsed time at the end of each level (a row a level)."""
    per = telemetry.groupBy("level").agg(F.max("ended").alias("e"), F.min("started").alias("s"))
    w = Window.partitionBy(F.lit(1))
    t0, t1 = F.min("s").over(w), F.max("e").over(w)
    return per.select("level", F.when(t1 > t0, (F.col("e") - t0) / (t1 - t0)).otherwise(1.0).alias("share"))


def elapsed(telemetry: DataFrame) -> DataFrame:
    return telemetry.agg((F.max("ended") - F.min("started")).alias("seconds"))


def flip_flops(trace: DataFrame) -> DataFrame:
    """``trace(node, pass, side)``: times that a node stood on the same side two passes before, and on the other in between."""
    w = Window.partitionBy("node").orderBy("pass")
    seen = trace.withColumn("a", F.lag("side", 2).over(w)).withColumn("b", F.lag("side", 1).over(w))
    return seen.agg(F.sum(F.when((F.col("a") == F.col("side")) & (F.col("b") != F.col("side")), 1).otherwise(0)).cast("long").alias("flip_flops"))


def order_scatter(a: DataFrame, b: DataFrame, total: int, bins: int = 10) -> DataFrame:
    """Two-dimensional histogram of the nodes' positions in two orders."""
    j = a.join(b.select("node", F.col("pos").alias("pos_b")), "node")
    cell = lambda c: F.expr(f"{c} * {bins} div {max(1, total)}")
    return j.groupBy(cell("pos").alias("bin_a"), cell("pos_b").alias("bin_b")).agg(F.count(F.lit(1)).alias("nodes"))


def spearman(a: DataFrame, b: DataFrame) -> DataFrame:
    j = a.join(b.select("node", F.col("pos").alias("pos_b")), "node")
    return j.agg(F.round(F.corr("pos", "pos_b"), 6).alias("rho"))


def calibration(points: DataFrame, by: tuple[str, ...] = ("codec",)) -> DataFrame:
    """Fit of codec bits on loggap: points(*by, loggap, bits) -> r, line, and 95 % band half-width of the residuals."""
    y, x = F.col("bits"), F.col("loggap")
    n, sxy, sxx, syy = F.regr_count(y, x), F.regr_sxy(y, x), F.regr_sxx(y, x), F.regr_syy(y, x)
    # a codec whose bits are the same under every order has no correlation: null, not an error
    slope = F.try_divide(sxy, sxx)
    return points.groupBy(*by).agg(
        n.alias("points"), F.round(F.try_divide(sxy, F.sqrt(sxx * syy)), 6).alias("r"), F.round(slope, 6).alias("slope"), F.round(F.avg(y) - slope * F.avg(x), 6).alias("intercept"),
        F.round(F.lit(1.96) * F.sqrt(F.greatest(syy - F.coalesce(slope * sxy, F.lit(0.0)), F.lit(0.0)) / F.greatest(n - 2, F.lit(1))), 4).alias("band"),
    )


def relative(run_loggap: float, ref_loggap: float, run_seconds: float, ref_seconds: float) -> dict:
    """Relative effectiveness and time in %, and the speed-up."""
    return {"loggap_pct": 100 * run_loggap / ref_loggap if ref_loggap else 100.0, "time_pct": 100 * run_seconds / ref_seconds if ref_seconds else 100.0, "speed_up": ref_seconds / run_seconds if run_seconds else float("inf")}


def capacity_model(spark, m: float = 1e8, workers=(1, 2, 4, 8, 16, 32), min_sizes=(1, 16)) -> DataFrame:
    """Nominal duration of balanced halving with p workers, and the shares used and wasted.

    A level's sections use at most one worker each until there are p of them; the time units
    are incidences handled by one worker.
    """
    rows = spark.createDataFrame([(float(m), int(p), int(s)) for s in min_sizes for p in workers], "m double, p int, min_size int")
    p, levels = F.col("p").cast("double"), F.log2(F.col("m") / F.col("min_size"))
    useful = F.col("m") * levels
    wasted = 2 * F.col("m") * (p - 1) - F.col("m") * F.log2(p)
    duration = (useful + wasted) / p
    return rows.select("m", "p", "min_size", F.round(duration, 0).alias("duration"), F.round(100 * useful / (useful + wasted), 4).alias("useful_pct"), F.round(100 * wasted / (useful + wasted), 4).alias("wasted_pct"))

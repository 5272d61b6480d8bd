"""Queries of the methods, measures and experiments, with their SQL."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import codecs, engine, gains, graph, level_pass, measures, orders
from ..operators.kernel import Options
from ..session import materialise
from ..sources.tables import WORKLOADS, held, load
from . import sqlgen as sg

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

SMALL = ("page_links", "part_supp")
MEASURED = ("doc_terms", "page_terms", "page_links", "part_supp", "vec_knn", "hour_users", "conv_terms", "cust_parts")


def register(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def _with(w: str, *more: str) -> str:
    return "WITH " + ", ".join([sg.graph_ctes(w), *more])


def _total(g: graph.BipartiteGraph) -> int:
    return g.nodes.count()


def _top_state(g, ordering) -> DataFrame:
    return engine.sections_at(ordering, _total(g), 1)


_S0 = "s0 AS (SELECT node, pos, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM o) AS n FROM o)"


# --- graphs and views ------------------------------------------------------------

for _w in WORKLOADS:
    register(f"graph_{_w}", lambda s, d, w=_w: WORKLOADS[w](s, d).incidence.select("node", "feature"), _with(_w) + " SELECT node, feature FROM inc")


def _graph_stats_all(s, d):
    return reduce(DataFrame.unionAll, [graph.graph_stats(WORKLOADS[w](s, d)).select(F.lit(w).alias("workload"), "n", "v", "m", F.round(F.col("m") / F.col("n"), 4).alias("m_per_n")) for w in MEASURED])


register(
    "graph_stats_all", _graph_stats_all,
    " UNION ALL ".join(f"SELECT * FROM ({_with(w)} SELECT '{w}' AS workload, (SELECT count(*) FROM nodes) AS n, count(DISTINCT feature) AS v, count(*) AS m, round(count(*) / (SELECT count(*) FROM nodes), 4) AS m_per_n FROM inc)" for w in MEASURED),
)

_BAND = "band AS (SELECT feature FROM inc GROUP BY 1 HAVING count(*) >= 4 AND count(*) <= 0.1 * (SELECT count(*) FROM nodes))"
register("graph_filtered_doc_terms", lambda s, d: graph.filter_features(WORKLOADS["doc_terms"](s, d), 4).incidence.select("node", "feature"), _with("doc_terms", _BAND) + " SELECT node, feature FROM inc WHERE feature IN (SELECT feature FROM band)")
register("graph_filtered_page_terms", lambda s, d: graph.filter_features(WORKLOADS["page_terms"](s, d), 4).incidence.select("node", "feature"), _with("page_terms", _BAND) + " SELECT node, feature FROM inc WHERE feature IN (SELECT feature FROM band)")
register("graph_dropped_features", lambda s, d: graph.filter_features(WORKLOADS["doc_terms"](s, d), 4, keep_filtered=False).incidence.select("feature").distinct(), _with("doc_terms", _BAND) + " SELECT DISTINCT feature FROM inc WHERE feature NOT IN (SELECT feature FROM band)")
register("graph_transposed_page_links", lambda s, d: WORKLOADS["page_links"](s, d).transpose().incidence.select("node", "feature"), _with("page_links") + " SELECT feature AS node, node AS feature FROM inc")
register("graph_weights_doc_terms", lambda s, d: WORKLOADS["doc_terms"](s, d).incidence.groupBy("tf").agg(F.count(F.lit(1)).alias("incidences")), f"SELECT tf, count(*) AS incidences FROM (SELECT doc_id, t, CAST(count(*) AS INTEGER) AS tf FROM (SELECT doc_id, {sg.TOKENS.format('text')} AS t FROM documents) GROUP BY 1, 2) GROUP BY 1")
register("forward_part_supp", lambda s, d: graph.to_forward(WORKLOADS["part_supp"](s, d)).select("node", F.array_join(F.transform("feats", lambda x: x.cast("string")), ",").alias("feats")), _with("part_supp") + " SELECT node, string_agg(CAST(feature AS VARCHAR), ',' ORDER BY feature) AS feats FROM inc GROUP BY 1")


def _inverted(s, d):
    g = WORKLOADS["part_supp"](s, d)
    inv = graph.to_inverted(g, orders.identity_order(g))
    return inv.select("feature", "df", F.array_join(F.transform("list", lambda x: x["pos"].cast("string")), ",").alias("list"))


register("inverted_part_supp", _inverted, _with("part_supp", f"o AS ({sg.order_sql('identity')})") + " SELECT feature, count(*) AS df, string_agg(CAST(pos AS VARCHAR), ',' ORDER BY pos) AS list FROM inc JOIN o USING (node) GROUP BY 1")


def _gaps(w, chunk=None):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        return graph.gaps(g, orders.identity_order(g), chunk)

    return q


for _w in SMALL:
    register(f"gaps_{_w}", _gaps(_w), _with(_w, f"o AS ({sg.order_sql('identity')})") + " " + sg.gap_sql("inc", "o"))
    register(f"gaps_chunked_{_w}", _gaps(_w, 64), _with(_w, f"o AS ({sg.order_sql('identity')})") + " " + sg.gap_sql("inc", "o"))


# --- orders and their measures --------------------------------------------------------


def _order(w, kind):
    return lambda s, d: orders.ORDERS[kind](WORKLOADS[w](s, d))


for _w, _kinds in (("page_links", ("random", "length", "identity", "key")), ("part_supp", ("random", "length", "identity", "key")), ("doc_terms", ("random", "length", "key")), ("page_terms", ("length",))):
    for _k in _kinds:
        _n = {"key": "url" if _w == "page_links" else "source" if _w == "doc_terms" else "key"}.get(_k, _k)
        register(f"order_{_n}_{_w}", _order(_w, _k), _with(_w) + " " + sg.order_sql(_k))


def _loggap_orders(w):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        inc = materialise(g.incidence, "incidence")
        g = graph.BipartiteGraph(inc, g.nodes)
        rows = [measures.loggap(g, orders.ORDERS[k](g)).withColumn("ordering", F.lit(k)) for k in ("random", "identity", "length", "key")]
        return reduce(DataFrame.unionByName, rows)

    return q


for _w in MEASURED:
    _parts = " UNION ALL ".join(f"SELECT '{k}' AS ordering, count(*) AS incidences, round(sum(log2(gap)), 3) AS bits, round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({sg.gap_sql('inc', f'({sg.order_sql(k)}) o')})" for k in ("random", "identity", "length", "key"))
    register(f"loggap_orders_{_w}", _loggap_orders(_w), _with(_w) + " " + _parts)
    register(f"random_bound_{_w}", lambda s, d, w=_w: measures.random_bound_bits(WORKLOADS[w](s, d)), _with(_w) + " SELECT round(sum(df * (log2((SELECT count(*) FROM nodes) / df) + 1.5)), 4) AS bound_bits FROM (SELECT count(*) AS df FROM inc GROUP BY feature)")
    register(f"model_bits_{_w}", lambda s, d, w=_w: measures.model_bits(WORKLOADS[w](s, d)), _with(_w) + " SELECT round(sum(df * (log2((SELECT count(*) FROM nodes)) - log2(df + 1))), 4) AS model_bits FROM (SELECT count(*) AS df FROM inc GROUP BY feature)")

for _by in ("feature", "bucket"):
    _per = f"SELECT feature, count(*) AS df, sum(log2(gap)) AS b FROM ({sg.gap_sql('inc', 'o')}) GROUP BY 1"
    _tail = f"SELECT feature, df, round(b / df, 6) AS loggap FROM ({_per})" if _by == "feature" else f"SELECT CAST(floor(log2(df)) AS BIGINT) AS bucket, CAST(sum(df) AS BIGINT) AS incidences, round(sum(b) / sum(df), 6) AS loggap FROM ({_per}) GROUP BY 1"

    def _by_query(s, d, by=_by):
        g = WORKLOADS["page_links"](s, d)
        return measures.loggap_by(g, orders.identity_order(g), by)

    register(f"loggap_by_{_by}_page_links", _by_query, _with("page_links", f"o AS ({sg.order_sql('identity')})") + " " + _tail)


# --- estimators, biases, selection, passes ---------------------------------------------

def _stats(w, e):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        halves = level_pass.with_halves(_top_state(g, orders.identity_order(g)))
        return gains.feature_biases(level_pass.count_sides(g.incidence, halves), e)

    return q


#: Distinct pairs of counts that the suppliers have in the two halves of the parts, in the order of their numbers.
HALVES_SQL = _with("part_supp", f"o AS ({sg.order_sql('identity')})", _S0, f"h AS (SELECT DISTINCT l, r, n1, n2 FROM ({sg.stats_sql('s0', 'face')}))")


def halves_counts(s, d):
    return _stats("part_supp", "face")(s, d).select("l", "r", "n1", "n2").distinct()


def estimator_table(s, d):
    """The estimators side by side on the counts that occur."""
    l, r, n1, n2 = F.col("l"), F.col("r"), F.col("n1"), F.col("n2")
    # a negative zero counts as zero
    return halves_counts(s, d).select("l", "r", *[(F.round(gains.gain(e, l, n1, r, n2), 4) + F.lit(0.0)).alias(e) for e in gains.ESTIMATORS])


register("estimator_table", estimator_table, HALVES_SQL + " SELECT l, r, " + ", ".join(f"round({sg.gain_sql(e, 'l', 'n1', 'r', 'n2')}, 4) + CAST(0 AS DOUBLE) AS {e}" for e in gains.ESTIMATORS) + " FROM h")


def _keyed(w, e, threshold):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        return level_pass.biased_keys(g.incidence, _top_state(g, orders.identity_order(g)), e, threshold)

    return q


for _w in ("part_supp", "page_links", "doc_terms"):
    _base = _with(_w, f"o AS ({sg.order_sql('identity')})", _S0)
    register(f"halves_counts_{_w}", lambda s, d, w=_w: _stats(w, "face")(s, d).select("feature", "l", "r"), _base + f" SELECT feature, l, r FROM ({sg.stats_sql('s0', 'face')})")
for _w in SMALL:
    _base = _with(_w, f"o AS ({sg.order_sql('identity')})", _S0)
    for _e in gains.ESTIMATORS:
        register(f"feature_bias_{_w}_{_e}", lambda s, d, w=_w, e=_e: _stats(w, e)(s, d).select("feature", "l2r", "r2l"), _base + f" SELECT feature, l2r, r2l FROM ({sg.stats_sql('s0', _e)})")
        register(f"node_bias_{_w}_{_e}", lambda s, d, w=_w, e=_e: _keyed(w, e, 0.0)(s, d).select("node", "side", "bias"), _base + f", t AS ({sg.stats_sql('s0', _e)}) SELECT node, side, bias FROM ({sg.bias_sql('s0', 't')})")
    for _c, _label in ((0.0, ""), (1.0, "_cooled")):
        _bias = _base + f", t AS ({sg.stats_sql('s0', 'exact')}), b AS ({sg.bias_sql('s0', 't', _c)})"

        def _pairs(s, d, w=_w, c=_c):
            return level_pass.pairs_sorted(_keyed(w, "exact", c)(s, d)).select("left_node", "right_node", "pair_gain")

        def _median(s, d, w=_w, c=_c):
            return level_pass.select_by_rank(_keyed(w, "exact", c)(s, d)).select("node", "side", "new_side")

        def _counted(s, d, w=_w, c=_c):
            return level_pass.select_by_counting(_keyed(w, "exact", c)(s, d), bins=16, band=8).select("node", "side", "new_side")

        def _sorted(s, d, w=_w, c=_c):
            return level_pass.select_sorted(_keyed(w, "exact", c)(s, d)).select("node", "side", "new_side")

        register(
            f"pairs_sort{_label}_{_w}", _pairs,
            _bias + """ SELECT a.node AS left_node, z.node AS right_node, a.key - z.key AS pair_gain
FROM (SELECT *, row_number() OVER (ORDER BY key DESC, pos DESC) AS k FROM b WHERE side = 0) a
JOIN (SELECT *, row_number() OVER (ORDER BY key, pos) AS k FROM b WHERE side = 1) z ON a.k = z.k WHERE a.key > z.key""",
        )
        _chosen = _bias + " SELECT node, side, CASE WHEN row_number() OVER (ORDER BY key, side, pos) <= n1 THEN 0 ELSE 1 END AS new_side FROM b"
        register(f"select_median{_label}_{_w}", _median, _chosen)
        register(f"select_counted{_label}_{_w}", _counted, _chosen)
        register(f"select_sorted{_label}_{_w}", _sorted, _chosen)

    def _unrolled(s, d, w=_w, levels=1, passes=1, cooling=0.0, e="face"):
        g = WORKLOADS[w](s, d)
        o = Options(estimator=e, cooling=cooling, min_size=1)
        state = _top_state(g, orders.identity_order(g))
        for level in range(levels):
            state = level_pass.descend(state) if level else state
            for number in range(passes):
                state = materialise(level_pass.run_pass(g.incidence, state, number, o).drop("moved"), "pass")
        return state.select("node", "pos")

    register(f"one_pass_{_w}", _unrolled, sg.unrolled(_w, "identity", "face", 0.0, 1, 1))
    register(f"one_pass_exact_{_w}", lambda s, d, f=_unrolled: f(s, d, e="exact"), sg.unrolled(_w, "identity", "exact", 0.0, 1, 1))
    register(f"levels2_passes2_{_w}", lambda s, d, f=_unrolled: f(s, d, levels=2, passes=2, cooling=1.0), sg.unrolled(_w, "identity", "face", 1.0, 2, 2))


def fig_selection_example(s, d):
    """Selection about the median by a given number: the customers' balances in cents stand for biases."""
    rows = load(s, d, "customer").select(F.col("c_custkey").alias("node"), F.round(F.col("c_acctbal").cast("double") * 100).cast("long").alias("key"))
    placed = graph.densify(rows, [F.col("node")], "pos")
    n = placed.count()
    keyed = level_pass.with_halves(placed.withColumn("lo", F.lit(0).cast("long")).withColumn("n", F.lit(n).cast("long")))
    select = level_pass.select_by_rank if n <= level_pass.RANK_ALL else level_pass.select_by_counting
    return select(keyed).select("node", "side", "new_side")


register("fig_selection_example", fig_selection_example, "SELECT node, side, CASE WHEN row_number() OVER (ORDER BY key, side, pos) <= n // 2 THEN 0 ELSE 1 END AS new_side FROM (SELECT *, CASE WHEN pos >= n // 2 THEN 1 ELSE 0 END AS side FROM (SELECT c_custkey AS node, CAST(round(CAST(c_acctbal AS DOUBLE) * 100) AS BIGINT) AS key, row_number() OVER (ORDER BY c_custkey) - 1 AS pos, count(*) OVER () AS n FROM customer))")


def section_cost(s, d):
    return measures.section_cost(_stats("part_supp", "face")(s, d))


register("section_cost_part_supp", section_cost, _with("part_supp", f"o AS ({sg.order_sql('identity')})", _S0) + f" SELECT lo, round(sum(l * (log2(n1) - log2(l + 1)) + r * (log2(n2) - log2(r + 1))), 4) AS bits FROM ({sg.stats_sql('s0', 'face')}) GROUP BY 1")


# --- whole runs ------------------------------------------------------------------------


def _start(g, kind):
    return orders.default_order(g, kind)


_KIND = {"doc_terms": "index", "page_terms": "index", "conv_terms": "index"}


#: Lists of text graphs that take part in reordering: at least 4 nodes, a tenth of all nodes at most.  All lists are measured.
TEXT_FILTER = {"min_df": 4, "max_df_ratio": 0.1}


def _simple_orders(g, kinds):
    """Simple orders, written side by side: each is a chain of small jobs that leave most slots idle."""
    with ThreadPoolExecutor(len(kinds)) as pool:
        return dict(zip(kinds, pool.map(lambda k: materialise(orders.ORDERS[k](g), "order"), kinds), strict=True))


def _filter(w, name=None):
    if _KIND.get(w) != "index":
        return {}
    return {"max_df_ratio": 0.1} if name == "quality" else TEXT_FILTER


def _used(g, w, name=None):
    """The lists of a held graph that take part in reordering, once for all runs of a query."""
    used = _filter(w, name)
    return graph.filter_features(g, used.get("min_df", 0), used["max_df_ratio"]) if used else g


def _preset(g, name, **changes):
    """A preset's run; sections go to single tasks from the engine's hand-over level on, for every driver."""
    if engine.PRESETS[name]["driver"] == "recursive" and "local_from_level" not in changes:
        # the recursive driver takes "auto" as never
        changes["local_from_level"] = engine.hand_over_level(g.size, g.nodes.sparkSession.sparkContext.defaultParallelism, 1)
    return engine.reorder_preset(g, name, **changes)


def _reorder(w, name, **changes):
    def q(s, d):
        g = held(s, d, w)
        return _preset(_used(g, w, name), name, initial=materialise(_start(g, _KIND.get(w, "graph")), "start"), **changes).ordering

    return q


for _w in MEASURED:
    register(f"reorder_final_{_w}", _reorder(_w, "final"))
    register(f"reorder_index_{_w}", _reorder(_w, "index"))
    register(f"reorder_graph_{_w}", _reorder(_w, "graph"))
    register(f"reorder_reference_{_w}", _reorder(_w, "reference"))
register("reorder_quality_page_terms", _reorder("page_terms", "quality"))
register("reorder_distributed_page_links", _reorder("page_links", "final", local_from_level=99, min_size=64, max_passes=4))
register("reorder_partial_page_links", _reorder("page_links", "final", local_from_level=2))

#: The grid of estimators and cooling, in the order of the published table.
GRID = (("exact", 0.0), ("exact", 1.0), ("linear", 0.0), ("linear", 1.0), ("face", 0.0), ("face", 1.0))


def _grid(w):
    """Simple orders and six configurations: loggap, seconds, depth-adjusted work against the first."""

    def q(s, d):
        g = held(s, d, w)
        simple = _simple_orders(g, ("random", "key", "length"))
        start = simple["key" if _KIND.get(w, "graph") == "index" else "length"]
        rows = [measures.loggap(g, o).select(F.lit(k).alias("config"), "loggap", F.lit(0.0).alias("seconds"), F.lit(0.0).alias("work_pct")) for k, o in simple.items()]
        reference = None
        used = _used(g, w)
        for e, c in GRID:
            r = engine.reorder(used, initial=start, estimator=e, cooling=c, pairing="sort")
            reference = r if reference is None else reference
            cost = measures.elapsed(r.telemetry).crossJoin(measures.work_fraction(r.telemetry, reference.telemetry))  # one row each
            rows.append(measures.loggap(g, r.ordering).crossJoin(cost).select(F.lit(f"{e}{'+cool' if c else ''}").alias("config"), "loggap", "seconds", "work_pct"))
        return reduce(DataFrame.unionByName, rows)

    return q


for _w in MEASURED:
    register(f"reorder_loggap_grid_{_w}", _grid(_w))


def _start_levels(w):
    def q(s, d):
        g = held(s, d, w)
        used = _used(g, w)
        rows = []
        for kind in ("random", "key", "length"):
            start = materialise(orders.ORDERS[kind](g), "start")
            for level in range(1, 7):
                r = engine.reorder(used, initial=start, start_level=level)
                rows.append(measures.loggap(g, r.ordering).crossJoin(measures.elapsed(r.telemetry)).select(F.lit(kind).alias("start"), F.lit(level).alias("start_level"), "loggap", "seconds"))  # one row each
        return reduce(DataFrame.unionByName, rows)

    return q


register("start_level_curve_page_links", _start_levels("page_links"))
register("start_level_curve_page_terms", _start_levels("page_terms"))


def _quality(w):
    def q(s, d):
        g = held(s, d, w)
        start = materialise(_start(g, "index"), "start")
        rows = []
        # both rows pair by selection: what differs is the lower bound of lists and the smallest section
        for name in ("final", "quality"):
            r = _preset(_used(g, w, name), name, initial=start)
            rows.append(measures.loggap(g, r.ordering).crossJoin(measures.elapsed(r.telemetry)).select(F.lit(name).alias("preset"), "loggap", "seconds"))  # one row each
        return reduce(DataFrame.unionByName, rows)

    return q


for _w in ("doc_terms", "page_terms", "conv_terms"):
    register(f"quality_preset_{_w}", _quality(_w))


def _final_vs_reference(w):
    def q(s, d):
        g = held(s, d, w)
        used = _used(g, w)
        start = materialise(_start(g, _KIND.get(w, "graph")), "start")
        rows = []
        for name in ("reference", "final"):
            r = _preset(used, name, initial=start)
            rows.append((name, measures.loggap(g, r.ordering).first()["loggap"], measures.elapsed(r.telemetry).first()["seconds"]))
        (_, l0, t0), (_, l1, t1) = rows
        x = measures.relative(l1, l0, t1, t0)
        return s.createDataFrame([(w, float(l0), float(l1), x["loggap_pct"], x["time_pct"], x["speed_up"])], "workload string, reference double, final double, loggap_pct double, time_pct double, speed_up double")

    return q


for _w in MEASURED:
    register(f"final_vs_reference_{_w}", _final_vs_reference(_w))


def _telemetry(measure):
    def q(s, d):
        g = held(s, d, "page_terms")
        used = _used(g, "page_terms")
        start = materialise(_start(g, "index"), "start")
        a = engine.reorder(used, initial=start, estimator="exact", cooling=0.0).telemetry
        b = engine.reorder(used, initial=start).telemetry
        return measure(a, b, start.count())

    return q


register("work_fraction", _telemetry(lambda a, b, n: measures.work_fraction(b, a)))
register("moves_by_level", _telemetry(lambda a, b, n: measures.moves_by_level(a, n).withColumn("cooling", F.lit(False)).unionByName(measures.moves_by_level(b, n).withColumn("cooling", F.lit(True)))))
register("passes_by_level", _telemetry(lambda a, b, n: measures.passes_by_level(a).withColumn("cooling", F.lit(False)).unionByName(measures.passes_by_level(b).withColumn("cooling", F.lit(True)))))
register("cumulative_time", _telemetry(lambda a, b, n: measures.cumulative_time(b)))
register("level_progress", _telemetry(lambda a, b, n: measures.progress(b)))


# --- whole runs of two levels and two passes each, with their SQL --------------------------

RUNS = ("page_links", "part_supp", "hour_users", "cust_parts")
SHORT = {"levels": 2, "passes": 2}


def _short(g, levels=2, passes=2, order="identity", **options):
    """A run that stops after ``levels`` levels of ``passes`` passes: sections of the next level are small enough."""
    o = orders.ORDERS[order](g) if order != "identity" else orders.identity_order(g)
    return engine.reorder(g, initial=o, max_passes=passes, min_size=max(1, -(-_total(g) // 2 ** (levels + options.get("start_level", 1) - 1))), **options)


def _short_run(w, **options):
    return lambda s, d: _short(WORKLOADS[w](s, d), **options).ordering


def _short_moves(w, **options):
    def q(s, d):
        tele = _short(WORKLOADS[w](s, d), **options).telemetry
        return tele.where("moved > 0").groupBy("level", "pass").agg(F.sum("moved").cast("long").alias("moved"))

    return q


def _short_loggap(w, **options):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        o = materialise(_short(g, **options).ordering, "order")
        return measures.loggap(g, orders.identity_order(g)).select(F.lit("start").alias("ordering"), "loggap").unionAll(measures.loggap(g, o).select(F.lit("run").alias("ordering"), "loggap"))

    return q


for _w in RUNS:
    for _p, _o in engine.PRESETS.items():
        _o = {k: v for k, v in _o.items() if k not in ("min_df", "min_size")}
        if _p != "quality":
            register(f"run_{_p}_{_w}", _short_run(_w, **_o), sg.unrolled(_w, "identity", _o["estimator"], _o["cooling"], **SHORT))
    for _e, _c in (("linear", 0.0), ("linear", 1.0), ("face", 0.0)):
        register(f"run_{_e}{'_cooled' if _c else ''}_{_w}", _short_run(_w, estimator=_e, cooling=_c), sg.unrolled(_w, "identity", _e, _c, **SHORT))
    register(f"run_moves_{_w}", _short_moves(_w), sg.unrolled_moves(_w, "identity", "face", 1.0, **SHORT))
    register(f"run_moves_uncooled_{_w}", _short_moves(_w, estimator="exact", cooling=0.0), sg.unrolled_moves(_w, "identity", "exact", 0.0, **SHORT))
    register(f"run_loggap_{_w}", _short_loggap(_w), sg.unrolled_loggap(_w, "identity", "face", 1.0, **SHORT))
    register(f"run_start_level_{_w}", _short_run(_w, start_level=2, levels=1), sg.unrolled(_w, "identity", "face", 1.0, 1, 2, start=2))
    register(f"run_from_length_{_w}", _short_run(_w, order="length"), sg.unrolled(_w, "length", "face", 1.0, **SHORT))
for _w in ("page_links", "hour_users"):
    register(f"run_distributed_{_w}", _short_run(_w, local_from_level=99), sg.unrolled(_w, "identity", "face", 1.0, **SHORT))
    register(f"run_partial_{_w}", _short_run(_w, local_from_level=2), sg.unrolled(_w, "identity", "face", 1.0, **SHORT))


#: A threshold that rises faster with every pass.
_RISING = lambda number: 0.25 * number * number

for _w in ("page_links", "part_supp"):
    _once = {"levels": 1, "passes": 4}
    register(f"run_cooling_function_{_w}", _short_run(_w, cooling=_RISING, **_once), sg.unrolled(_w, "identity", "face", _RISING, **_once))
    register(f"run_sampled_{_w}", _short_run(_w, pairing="sampled"), sg.unrolled(_w, "identity", "face", 1.0, **SHORT))


def _flip_flops(w, passes=4):
    """Returns to a side left one pass before, in the passes of the first level, without and with cooling."""

    def q(s, d):
        g = WORKLOADS[w](s, d)
        incidence = materialise(g.incidence.select("node", "feature"), "incidence")
        start = materialise(engine.sections_at(orders.identity_order(g), _total(g), 1), "start")
        rows = []
        for cooling in (0.0, 1.0):
            o = engine.Options(estimator="exact", cooling=cooling)
            states = [start]
            for number in range(passes):
                states.append(materialise(level_pass.run_pass(incidence, states[-1], number, o).drop("moved"), "pass"))
            trace = reduce(DataFrame.unionByName, [level_pass.with_halves(t).select("node", F.lit(i).alias("pass"), "side") for i, t in enumerate(states)])
            rows.append(measures.flip_flops(trace).select(F.lit(cooling > 0).alias("cooling"), "flip_flops"))
        return reduce(DataFrame.unionByName, rows)

    return q


for _w in ("page_links", "part_supp"):
    _one = [f"SELECT {str(c > 0).lower()} AS cooling, flip_flops FROM ({sg.flip_flops_sql(_w, 'exact', c, 4)})" for c in (0.0, 1.0)]
    register(f"flip_flops_{_w}", _flip_flops(_w), " UNION ALL ".join(_one))


def _pairing_times(s, d):
    """Sorting against selection, in tasks and distributed: seconds and equal results."""
    g = WORKLOADS["page_links"](s, d)
    start = materialise(orders.length_order(g), "start")
    rows = []
    for label, pairing, local in (("sort_in_task", "sort", 1), ("select_in_task", "median", 1), ("select_sampled_in_task", "sampled", 1), ("sort_distributed", "sort", 2), ("select_distributed", "median", 2)):
        r = engine.reorder(g, initial=start, pairing=pairing, local_from_level=local, max_passes=4)
        rows.append(measures.loggap(g, r.ordering).crossJoin(measures.elapsed(r.telemetry)).select(F.lit(label).alias("method"), "loggap", "seconds"))  # one row each
    return reduce(DataFrame.unionByName, rows)


register("pairing_times_page_links", _pairing_times)


def _driver_times(s, d):
    """The four drivers: seconds and the same loggap."""
    g = WORKLOADS["page_links"](s, d)
    start = materialise(orders.length_order(g), "start")
    rows = []
    for label, driver, local in (("recursive", "recursive", 99), ("recursive_partial", "recursive", 2), ("levels", "levels", 99), ("levels_partial", "levels", 2)):
        r = engine.reorder(g, initial=start, driver=driver, local_from_level=local, max_passes=2, min_size=100)
        rows.append(measures.loggap(g, r.ordering).crossJoin(measures.elapsed(r.telemetry)).select(F.lit(label).alias("driver"), "loggap", "seconds"))  # one row each
    return reduce(DataFrame.unionByName, rows)


register("driver_times_page_links", _driver_times)


def _thread_scaling(s, d):
    """The four drivers with 1, 2, 4 and 8 tasks at a time: seconds, and the speed-up over one."""
    g = held(s, d, "hour_users")
    start = materialise(orders.length_order(g), "start")
    n = _total(g)
    names = ("spark.sql.shuffle.partitions", "spark.sql.adaptive.enabled")
    before = {k: s.conf.get(k) for k in names}
    rows = []
    try:
        s.conf.set("spark.sql.adaptive.enabled", "false")  # as many tasks as partitions: the number of threads that can work
        for threads in (1, 2, 4, 8):
            s.conf.set("spark.sql.shuffle.partitions", str(threads))
            for label, driver, local in (("recursive", "recursive", 99), ("recursive_partial", "recursive", 2), ("levels", "levels", 99), ("levels_partial", "levels", 2)):
                t0 = time.time()
                engine.reorder(g, initial=start, driver=driver, local_from_level=local, max_passes=1, min_size=-(-n // 4)).ordering.count()
                rows.append((label, threads, time.time() - t0))
    finally:
        for k, v in before.items():
            s.conf.set(k, v)
    one = {label: t for label, threads, t in rows if threads == 1}
    return s.createDataFrame([(a, b, t, one[a] / t) for a, b, t in rows], "driver string, threads int, seconds double, speed_up double")


register("thread_scaling_hour_users", _thread_scaling)


# --- codecs ---------------------------------------------------------------------------

_LEN = lambda x: f"(CASE WHEN {x} > 0 THEN length(bin({x})) ELSE 0 END)"
_VB = f"8 * greatest(1, CAST(ceil({_LEN('gap - 1')} / 7) AS BIGINT))"
_FL = f"({_LEN('gap')} - 1)"
_CODEC_SQL = {
    "gamma": f"SELECT count(*) AS m, sum(2 * {_FL} + 1) AS b FROM gp",
    "delta": f"SELECT count(*) AS m, sum({_FL} + 2 * ({_LEN(f'({_FL} + 1)')} - 1) + 1) AS b FROM gp",
    "vbyte": f"SELECT count(*) AS m, sum({_VB}) AS b FROM gp",
    "fixed32": "SELECT count(*) AS m, 32 * count(*) AS b FROM gp",
    "bytestream": "SELECT sum(m) AS m, sum(8 * (bytes + (m + 3) // 4)) AS b FROM (SELECT feature, count(*) AS m, sum(CASE WHEN gap - 1 >= 16777216 THEN 4 WHEN gap - 1 >= 65536 THEN 3 WHEN gap - 1 >= 256 THEN 2 ELSE 1 END) AS bytes FROM gp GROUP BY 1)",
    "block128": f"SELECT sum(m) AS m, sum(CASE WHEN m = 128 THEN 8 + 128 * w ELSE tail END) AS b FROM (SELECT feature, r, count(*) AS m, max({_LEN('gap - 1')}) AS w, sum({_VB}) AS tail FROM (SELECT *, (row_number() OVER (PARTITION BY feature ORDER BY pos) - 1) // 128 AS r FROM gp) GROUP BY 1, 2)",
}


def _codec(w, c):
    def q(s, d):
        g = WORKLOADS[w](s, d)
        return codecs.codec_bits(g, orders.identity_order(g), c)

    return q


for _w in ("page_links", "part_supp", "page_terms"):
    for _c, _sql in _CODEC_SQL.items():
        register(f"codec_{_c}_{_w}", _codec(_w, _c), _with(_w, f"o AS ({sg.order_sql('identity')})", f"gp AS ({sg.gap_sql('inc', 'o')})") + f" SELECT CAST(m AS BIGINT) AS incidences, CAST(b AS BIGINT) AS bits, round(CAST(b AS BIGINT) / CAST(m AS BIGINT), 6) AS bits_per_id FROM ({_sql})")
    for _c in ("interpolative", "pef"):
        register(f"codec_{_c}_{_w}", _codec(_w, _c))
register("codec_reference_page_links", _codec("page_links", "reference"))

_FIT_W, _FIT_O, _FIT_C = ("page_links", "part_supp"), ("random", "identity", "length"), ("gamma", "delta", "vbyte", "bytestream")


def _calibration(s, d):
    points = None
    for w in _FIT_W:
        g = WORKLOADS[w](s, d)
        for k in _FIT_O:
            o = orders.ORDERS[k](g)
            lg = measures.loggap(g, o).select("loggap")
            for c in _FIT_C:
                p = codecs.codec_bits(g, o, c).crossJoin(lg).select(F.lit(c).alias("codec"), "loggap", F.col("bits_per_id").alias("bits"))  # one row each
                points = p if points is None else points.unionAll(p)
    return measures.calibration(points)


def _calibration_sql() -> str:
    parts = []
    for w in _FIT_W:
        for k in _FIT_O:
            head = _with(w, f"o AS ({sg.order_sql(k)})", f"gp AS ({sg.gap_sql('inc', 'o')})")
            lg = "(SELECT round(sum(log2(gap)) / count(*), 6) FROM gp)"
            parts += [f"SELECT * FROM ({head} SELECT '{c}' AS codec, {lg} AS loggap, round(CAST(b AS BIGINT) / CAST(m AS BIGINT), 6) AS bits FROM ({_CODEC_SQL[c]}))" for c in _FIT_C]
    fit = "count(*) AS points, round(corr(bits, loggap), 6) AS r, round(regr_slope(bits, loggap), 6) AS slope, round(regr_intercept(bits, loggap), 6) AS intercept, round(1.96 * sqrt(greatest(regr_syy(bits, loggap) * (1 - regr_r2(bits, loggap)), 0) / greatest(count(*) - 2, 1)), 4) AS band"
    return f"SELECT codec, {fit} FROM ({' UNION ALL '.join(parts)}) GROUP BY codec"


register("calibration_fit", _calibration, _calibration_sql())


def _calibration_all(s, d):
    """Four codecs under four orders, the last of them reordered: one fit a collection and codec."""
    points = None
    for w in ("page_links", "part_supp", "hour_users"):
        g = held(s, d, w)
        for k in ("random", "key", "length", "final"):
            o = orders.ORDERS[k](g) if k != "final" else _preset(g, "final").ordering
            o = materialise(o, "order")
            lg = measures.loggap(g, o).select("loggap")
            for c in ("interpolative", "pef", "block128", "bytestream"):
                p = codecs.codec_bits(g, o, c).crossJoin(lg).select(F.lit(w).alias("workload"), F.lit(c).alias("codec"), "loggap", F.col("bits_per_id").alias("bits"))  # one row each
                points = p if points is None else points.unionAll(p)
    return measures.calibration(points, ("workload", "codec"))


register("calibration_all_codecs", _calibration_all)


# --- comparing orders, capacity -----------------------------------------------------------


def _scatter(s, d):
    g = WORKLOADS["doc_terms"](s, d)
    return measures.order_scatter(orders.random_order(g), orders.length_order(g), _total(g))


register(
    "order_scatter_docs", _scatter,
    _with("doc_terms", f"a AS ({sg.order_sql('random')})", f"b AS ({sg.order_sql('length')})") + " SELECT a.pos * 10 // (SELECT count(*) FROM nodes) AS bin_a, b.pos * 10 // (SELECT count(*) FROM nodes) AS bin_b, count(*) AS nodes FROM a JOIN b USING (node) GROUP BY 1, 2",
)


def _spearman(s, d):
    g = WORKLOADS["doc_terms"](s, d)
    return measures.spearman(orders.identity_order(g), orders.length_order(g))


register("order_spearman_docs", _spearman, _with("doc_terms", f"a AS ({sg.order_sql('identity')})", f"b AS ({sg.order_sql('length')})") + " SELECT round(corr(a.pos, b.pos), 6) AS rho FROM a JOIN b USING (node)")


def _estimator_scatter(s, d):
    """Rank correlation of the orders that the three estimators end in."""
    g = held(s, d, "page_terms")
    used = _used(g, "page_terms")
    start = materialise(_start(g, "index"), "start")
    made = {e: engine.reorder(used, initial=start, estimator=e, cooling=0.0).ordering for e in gains.ESTIMATORS}
    pairs = (("exact", "linear"), ("exact", "face"), ("linear", "face"))
    return reduce(DataFrame.unionByName, [measures.spearman(made[a], made[b]).withColumn("pair", F.lit(f"{a}/{b}")) for a, b in pairs])


register("order_scatter_estimators", _estimator_scatter)
_CAP = "VALUES " + ", ".join(f"({p}, {k})" for k in (1, 16) for p in (1, 2, 4, 8, 16, 32))


def _capacity(s, d):
    """The model for the incidences of the part graph."""
    return measures.capacity_model(s, WORKLOADS["part_supp"](s, d).incidence.count())


register(
    "capacity_model", _capacity,
    _with("part_supp") + f" SELECT CAST(m AS DOUBLE) AS m, CAST(p AS INTEGER) AS p, CAST(k AS INTEGER) AS min_size, round((u + w) / p, 0) AS duration, round(100 * u / (u + w), 4) AS useful_pct, round(100 * w / (u + w), 4) AS wasted_pct FROM (SELECT *, m * log2(m / k) AS u, 2 * m * (p - 1) - m * log2(p) AS w FROM (SELECT CAST((SELECT count(*) FROM inc) AS DOUBLE) AS m, p, k FROM ({_CAP}) t(p, k)))",
)


def _mapping_invert(s, d):
    g = WORKLOADS["page_links"](s, d)
    o = orders.random_order(g)
    return orders.invert(o)


register("mapping_invert", _mapping_invert, _with("page_links") + f" SELECT pos AS node, node AS pos FROM ({sg.order_sql('random')})")


def _mapping_compose(s, d):
    g = WORKLOADS["page_links"](s, d)
    o = orders.random_order(g)
    return orders.compose(orders.length_order(g), o)


register("mapping_compose", _mapping_compose, _with("page_links", f"a AS ({sg.order_sql('length')})", f"b AS ({sg.order_sql('random')})") + " SELECT a.node, b.pos FROM a JOIN b ON a.pos = b.node")


def _check(s, d):
    g = WORKLOADS["page_links"](s, d)
    return orders.check_permutation(orders.random_order(g))


register("permutation_check", _check, "SELECT count(*) AS n, true AS ok FROM (SELECT DISTINCT page_id FROM pages)")


def flagship(s, d):
    """loggap of the page index before and after the final configuration."""
    g = held(s, d, "page_terms")
    used = _used(g, "page_terms")
    made = _simple_orders(g, ("random", "key", "length"))
    made["final"] = _preset(used, "final", initial=made["length"]).ordering
    made["final_from_key"] = _preset(used, "final", initial=made["key"]).ordering
    return reduce(DataFrame.unionByName, [measures.loggap(g, o).select(F.lit(k).alias("ordering"), "incidences", "loggap") for k, o in made.items()])


register("flagship", flagship)

"""Queries of the operators around the methods: scans, joins, aggregates, windows, functions, SQL.

Bodies that both engines read alike are written once: Spark sees the graph, its order and its gaps as
views made by the engine's own operators, the oracle sees them as CTEs.
"""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import frames
from ..operators import engine, gains, graph, level_pass, measures, meetings, orders, skew
from ..session import shared_folder
from ..sources import artifacts, edges
from ..sources.tables import WORKLOADS, load
from . import sqlgen as sg
from .workloads import HALVES_SQL, halves_counts, register

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def views(s, d) -> None:
    """Temp views: the tables, and inc(node, feature), o(node, pos), gp(feature, pos, gap) of the part graph."""
    for t in TABLES:
        load(s, d, t).createOrReplaceTempView(t)
    g = WORKLOADS["part_supp"](s, d)
    o = orders.identity_order(g)
    g.incidence.select("node", "feature").createOrReplaceTempView("inc")
    o.createOrReplaceTempView("o")
    graph.gaps(g, o).createOrReplaceTempView("gp")


PREFIX = "WITH " + ", ".join([f"inc AS ({sg.GRAPHS['part_supp'][0]})", "nodes AS (SELECT DISTINCT node FROM inc)", f"o AS ({sg.order_sql('identity')})", f"gp AS ({sg.gap_sql('inc', 'o')})"]) + " "


def both(name: str, body: str, duck: str | None = None) -> None:
    """A body that is the same SQL for both, or nearly (``duck`` then has the oracle's)."""

    def q(s, d):
        views(s, d)
        return s.sql(sg.for_spark(body))

    register(name, q, PREFIX + (duck or body))


# --- sources and sinks ------------------------------------------------------------------


def _roundtrip(fmt):
    def q(s, d):
        g = WORKLOADS["page_links"](s, d)
        path = f"{shared_folder(s)}/rt-{fmt}-{id(g)}"
        if fmt == "csv":
            edges.write_edges(g.incidence.select("node", "feature"), path)
            return edges.read_edges(s, path, types="node BIGINT, feature STRING")
        artifacts.sink(g.incidence.select("node", "feature"), fmt, path)
        return artifacts.load_artifact(s, path, "node BIGINT, feature STRING", fmt)

    return q


for _f in ("csv", "parquet", "json", "orc"):
    register(f"src_{_f}_roundtrip", _roundtrip(_f), f"WITH {sg.graph_ctes('page_links')} SELECT node, feature FROM inc")


def _rewrite(s, d):
    g = WORKLOADS["part_supp"](s, d)
    path = f"{shared_folder(s)}/sorted-{id(g)}"
    o = orders.random_order(g)
    artifacts.rewrite_sorted(load(s, d, "part"), "p_partkey", o, path)
    return s.read.parquet(path).select("p_partkey", "pos")


register("rewrite_sorted_part_supp", _rewrite, f"WITH {sg.graph_ctes('part_supp')} SELECT p_partkey, pos FROM part JOIN ({sg.order_sql('random')}) ON p_partkey = node")

# --- filters ---------------------------------------------------------------------------

both("filter_lang_en", "SELECT doc_id, source, n_chars FROM documents WHERE lang = 'en' AND n_chars > 100")
both("filter_predicates", "SELECT page_id, CASE WHEN length(url) > 30 THEN 'long' ELSE 'short' END AS kind, length(trim(url)) AS n FROM pages WHERE url IS NOT NULL AND url LIKE 'http%' AND length(html) BETWEEN 100 AND 100000 AND length(url) NOT IN (0, 1)", "SELECT page_id, CASE WHEN length(url) > 30 THEN 'long' ELSE 'short' END AS kind, CAST(length(trim(url)) AS INTEGER) AS n FROM pages WHERE url IS NOT NULL AND url LIKE 'http%' AND length(html) BETWEEN 100 AND 100000 AND length(url) NOT IN (0, 1)")

# --- joins -------------------------------------------------------------------------------


def _hinted(hint):
    def q(s, d):
        g = WORKLOADS["part_supp"](s, d)
        return g.incidence.select("node", "feature").join(orders.identity_order(g).hint(hint), "node").select("feature", "pos")

    return q


register("join_shuffle_hash", _hinted("shuffle_hash"), PREFIX + "SELECT feature, pos FROM inc JOIN o USING (node)")
register("join_merge_relabel", _hinted("merge"), PREFIX + "SELECT feature, pos FROM inc JOIN o USING (node)")


def _zero_bias(s, d):
    g = WORKLOADS["page_terms"](s, d)
    used = graph.filter_features(g, 4)
    halves = level_pass.with_halves(engine.sections_at(orders.identity_order(g), g.nodes.count(), 1))
    stats = gains.feature_biases(level_pass.count_sides(used.incidence, halves), "face")
    return level_pass.node_biases(used.incidence, stats, halves).select("node", "bias")


_BANDED = sg.graph_ctes("page_terms").replace("inc AS (", "inc0 AS (", 1) + ", inc AS (SELECT * FROM inc0 WHERE feature IN (SELECT feature FROM inc0 GROUP BY 1 HAVING count(*) >= 4 AND count(*) <= 0.1 * (SELECT count(*) FROM nodes)))"
register("join_left_zero_bias", _zero_bias, f"WITH {_BANDED}, o AS ({sg.order_sql('identity')}), s0 AS (SELECT node, pos, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM o) AS n FROM o), t AS ({sg.stats_sql('s0', 'face')}) SELECT node, bias FROM ({sg.bias_sql('s0', 't')})")
both("join_full_orders", "SELECT coalesce(a.node, b.node) AS node, a.pos AS pos_a, b.pos AS pos_b FROM (SELECT o.node, o.pos FROM o JOIN (SELECT node FROM inc GROUP BY node HAVING count(*) > 25) t ON o.node = t.node) a FULL OUTER JOIN (SELECT o.node, o.pos FROM o JOIN (SELECT node FROM inc GROUP BY node HAVING count(*) < 28) t ON o.node = t.node) b ON a.node = b.node")
both("join_right_orders", "SELECT b.node, a.pos AS pos_a, b.pos AS pos_b FROM (SELECT o.node, o.pos FROM o JOIN (SELECT node FROM inc GROUP BY node HAVING count(*) > 26) t ON o.node = t.node) a RIGHT JOIN o b ON a.node = b.node")
both("join_semi_labels", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
both("join_anti_labels", "SELECT doc_id, lang FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
both("join_range_sections", "SELECT t.lo, count(*) AS nodes FROM o JOIN (SELECT * FROM (VALUES (0, 250), (250, 250), (500, 500), (1000, 1000)) v(lo, n)) t ON o.pos >= t.lo AND o.pos < t.lo + t.n GROUP BY t.lo")


def _asof(s, d):
    """Last purchase before every event of another kind, per user: union and a running last value."""
    ev = load(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return ev.withColumn("last_purchase", last).where("event_type <> 'purchase'").select("event_id", "last_purchase")


register("join_asof_events", _asof, "SELECT event_id, last_purchase FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events) WHERE event_type <> 'purchase'")


def _interval(s, d):
    """Users active within ten minutes of each other."""
    ev = load(s, d, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    return meetings.meetings(ev, 600 * 1_000_000).select("u", "v", "meetings")


register("join_interval_events", _interval, "SELECT a.user_id AS u, b.user_id AS v, count(*) AS meetings FROM events a JOIN events b ON a.user_id < b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 GROUP BY 1, 2")


def _copart(s, d):
    g = WORKLOADS["cust_parts"](s, d)
    band = graph.filter_features(g, 2, 0.02).incidence.select("node", "feature")
    a, b = band, band.withColumnRenamed("node", "other")
    return a.join(b, "feature").where("node < other").groupBy("node", "other").agg(F.count(F.lit(1)).alias("shared")).where("shared >= 2")


register("join_self_copart", _copart, f"WITH {sg.graph_ctes('cust_parts')}, band AS (SELECT * FROM inc WHERE feature IN (SELECT feature FROM inc GROUP BY 1 HAVING count(*) >= 2 AND count(*) <= 0.02 * (SELECT count(*) FROM nodes))) SELECT a.node, b.node AS other, count(*) AS shared FROM band a JOIN band b ON a.feature = b.feature AND a.node < b.node GROUP BY 1, 2 HAVING count(*) >= 2")


def _salted_events(s, d):
    """Events with the size of their type: a handful of types hold all rows."""
    ev = load(s, d, "events")
    sizes = ev.groupBy("event_type").agg(F.count(F.lit(1)).alias("of_type"))
    return skew.salted_join(ev.select("event_id", "event_type"), sizes, "event_type", ["event_id"])


register("join_salted_events", _salted_events, "SELECT event_id, event_type, count(*) OVER (PARTITION BY event_type) AS of_type FROM events WHERE event_type IS NOT NULL")


def _salted_hubs(s, d):
    """Hub features with the filter off: every incidence with its feature's length, hubs spread over tasks."""
    g = WORKLOADS["page_links"](s, d)
    return skew.salted_join(g.incidence.select("node", "feature"), graph.feature_table(g).select("feature", "df"), "feature", ["node"], share=0.001)


register("join_salted_hubs", _salted_hubs, f"WITH {sg.graph_ctes('page_links')} SELECT node, feature, count(*) OVER (PARTITION BY feature) AS df FROM inc")


def _relabel_both(s, d):
    """Parts and the parts on the next line of an order: both sides get positions."""
    li = load(s, d, "lineitem")
    after = li.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("l_partkey").alias("feature"))
    g = graph.build_graph(li.select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("node")).join(after, ["l_orderkey", "l_linenumber"]).select("node", "feature"))
    return graph.relabel_both(g, orders.random_order(g)).select("node", "feature")


register("relabel_both_next_parts", _relabel_both, f"WITH inc AS (SELECT DISTINCT a.l_partkey AS node, b.l_partkey AS feature FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1), nodes AS (SELECT DISTINCT node FROM inc), o AS ({sg.order_sql('random')}) SELECT o.pos AS node, p.pos AS feature FROM inc JOIN o ON o.node = inc.node JOIN o p ON p.node = inc.feature")


def _udaf(s, d):
    g = WORKLOADS["part_supp"](s, d)
    return graph.relabel(g, orders.identity_order(g)).groupBy("feature").agg(F.round(frames.loggap_udaf("pos"), 6).alias("loggap"))


register("udaf_loggap", _udaf, PREFIX + "SELECT feature, round(sum(log2(gap)) / count(*), 6) AS loggap FROM gp GROUP BY 1")


def _arrow_rank(s, d):
    return frames.densify_by_arrow(load(s, d, "pages").select("page_id", "url"), [F.col("url"), F.col("page_id")], "place").select("page_id", "place")


register("arrow_local_rank", _arrow_rank, "SELECT page_id, row_number() OVER (ORDER BY url NULLS FIRST, page_id NULLS FIRST) - 1 AS place FROM pages")

# --- aggregates --------------------------------------------------------------------------

_CUBE = "SELECT {keys} count(*) AS incidences, round(sum(log2(gap)), 3) AS bits FROM (SELECT CAST(feature % 3 AS INTEGER) AS a, CASE WHEN pos < 1000 THEN 0 ELSE 1 END AS b, gap FROM gp) t GROUP BY "
both("grid_rollup", _CUBE.format(keys="a, b,") + "ROLLUP (a, b)")
both("grid_cube", _CUBE.format(keys="a, b,") + "CUBE (a, b)")
both("grid_sets", _CUBE.format(keys="a, b, CAST(grouping(a) AS INTEGER) AS ga,") + "GROUPING SETS ((a, b), (a), ())")


def _pivot(s, d):
    rows = None
    for w in ("page_links", "part_supp"):
        g = WORKLOADS[w](s, d)
        for k in ("random", "length"):
            r = measures.loggap(g, orders.ORDERS[k](g)).select(F.lit(w).alias("workload"), F.lit(k).alias("o"), "loggap")
            rows = r if rows is None else rows.unionAll(r)
    return rows


_POINTS = " UNION ALL ".join(f"SELECT * FROM (WITH {sg.graph_ctes(w)} SELECT '{w}' AS workload, '{k}' AS o, round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({sg.gap_sql('inc', f'({sg.order_sql(k)}) o')}))" for w in ("page_links", "part_supp") for k in ("random", "length"))
register("grid_pivot", lambda s, d: _pivot(s, d).groupBy("workload").pivot("o", ["random", "length"]).agg(F.first("loggap")), f"SELECT workload, max(CASE WHEN o = 'random' THEN loggap END) AS random, max(CASE WHEN o = 'length' THEN loggap END) AS length FROM ({_POINTS}) GROUP BY 1")
register("grid_unpivot", lambda s, d: _pivot(s, d).groupBy("workload").pivot("o", ["random", "length"]).agg(F.first("loggap")).unpivot(["workload"], ["random", "length"], "o", "loggap"), f"SELECT workload, o, loggap FROM ({_POINTS})")
register("grid_best", lambda s, d: _pivot(s, d).groupBy("workload").agg(F.min_by("o", "loggap").alias("best"), F.max_by("o", "loggap").alias("worst")), f"SELECT workload, arg_min(o, loggap) AS best, arg_max(o, loggap) AS worst FROM ({_POINTS}) GROUP BY 1")
both("gap_percentiles", "SELECT feature, percentile(gap, 0.5) AS p50, percentile(gap, 0.9) AS p90, median(gap) AS med FROM gp GROUP BY feature", "SELECT feature, quantile_cont(gap, 0.5) AS p50, quantile_cont(gap, 0.9) AS p90, median(gap) AS med FROM gp GROUP BY feature")
both("gap_histogram", "SELECT CAST(floor(log2(gap)) AS BIGINT) AS bucket, count(*) AS gaps FROM gp GROUP BY 1")
both("gap_width_bucket", "SELECT width_bucket(gap, 0, 100, 10) AS bucket, count(*) AS gaps FROM gp GROUP BY 1", "SELECT CAST(CASE WHEN gap >= 100 THEN 11 ELSE floor(gap / 10.0) + 1 END AS BIGINT) AS bucket, count(*) AS gaps FROM gp GROUP BY 1")
both("select_counts", "SELECT count(*) FILTER (WHERE gap < 5) AS below, count(*) FILTER (WHERE gap BETWEEN 5 AND 20) AS band, count(*) FILTER (WHERE gap > 20) AS above FROM gp")
both("agg_having", "SELECT feature, count(*) AS df FROM inc GROUP BY feature HAVING count(*) > 520")
both("agg_count_distinct", "SELECT count(DISTINCT node) AS n, count(DISTINCT feature) AS v, count(*) AS m FROM inc")
both("agg_bitmap", "SELECT feature, CAST(sum(c) AS BIGINT) AS present FROM (SELECT feature, bitmap_count(bitmap_construct_agg(bitmap_bit_position(pos))) AS c FROM gp GROUP BY feature, bitmap_bucket_number(pos)) t GROUP BY feature", "SELECT feature, count(DISTINCT pos) AS present FROM gp GROUP BY feature")


def _approx(s, d):
    views(s, d)
    return s.sql("SELECT approx_count_distinct(node) AS n, approx_count_distinct(feature) AS v, hll_sketch_estimate(hll_sketch_agg(node)) AS sketch FROM inc")


register("agg_approx", _approx)

# --- windows -----------------------------------------------------------------------------

_DEG = "(SELECT node, count(*) AS deg FROM inc GROUP BY node) t"
both("window_ranks", f"SELECT node, CAST(rank() OVER (PARTITION BY node % 7 ORDER BY deg) AS BIGINT) AS rnk, CAST(dense_rank() OVER (PARTITION BY node % 7 ORDER BY deg) AS BIGINT) AS dense, round(percent_rank() OVER (PARTITION BY node % 7 ORDER BY deg), 6) AS pct, round(cume_dist() OVER (PARTITION BY node % 7 ORDER BY deg), 6) AS cume FROM {_DEG}")
both("window_ntile_sections", "SELECT node, CAST(ntile(4) OVER (PARTITION BY CASE WHEN pos < 1000 THEN 0 ELSE 1 END ORDER BY pos) AS BIGINT) AS section FROM o")
both("window_running", "SELECT feature, pos, CAST(sum(gap) OVER (PARTITION BY feature ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS so_far FROM gp")
both("window_sliding_rows", "SELECT feature, pos, max(gap) OVER (PARTITION BY feature ORDER BY pos ROWS BETWEEN 127 PRECEDING AND CURRENT ROW) AS widest FROM gp")
both("window_range", "SELECT feature, pos, count(*) OVER (PARTITION BY feature ORDER BY pos RANGE BETWEEN 16 PRECEDING AND 16 FOLLOWING) AS near FROM gp")
both("window_first_last", "SELECT DISTINCT feature, first_value(pos) OVER w AS lo, last_value(pos) OVER w AS hi, nth_value(pos, 2) OVER w AS second FROM gp WINDOW w AS (PARTITION BY feature ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
both("window_side_counts", "SELECT feature, pos, CAST(sum(CASE WHEN pos < 1000 THEN 1 ELSE 0 END) OVER (PARTITION BY feature) AS BIGINT) AS l, count(*) OVER (PARTITION BY feature) AS df FROM gp")
both("window_lead", "SELECT feature, pos, lead(gap) OVER (PARTITION BY feature ORDER BY pos) AS next_gap FROM gp")

# --- sorting, limits, sets -----------------------------------------------------------------

both("sort_pos", "SELECT node, pos FROM o ORDER BY pos DESC")
both("limit_offset", "SELECT node, pos FROM o ORDER BY pos LIMIT 20 OFFSET 40")
both("topk_costly_lists", "SELECT feature, round(sum(log2(gap)), 3) AS bits FROM gp GROUP BY feature ORDER BY sum(log2(gap)) DESC, feature LIMIT 10")


def _topk_movers(s, d):
    g = WORKLOADS["part_supp"](s, d)
    keyed = level_pass.biased_keys(g.incidence, engine.sections_at(orders.identity_order(g), g.nodes.count(), 3), "face", 0.0)
    w = Window.partitionBy("lo").orderBy(F.desc(F.abs("bias")), "node")
    return keyed.withColumn("r", F.row_number().over(w).cast("long")).where("r <= 3").select("lo", "r", "node", "bias")


_S3 = ", ".join(["s0 AS (SELECT node, pos, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM o) AS n FROM o)", sg.descend_cte("d1", "s0"), sg.descend_cte("d2", "d1")])
register("topk_movers", _topk_movers, f"WITH {sg.graph_ctes('part_supp')}, o AS ({sg.order_sql('identity')}), {_S3}, t AS ({sg.stats_sql('d2', 'face')}) SELECT lo, r, node, bias FROM (SELECT *, row_number() OVER (PARTITION BY lo ORDER BY abs(bias) DESC, node) AS r FROM ({sg.bias_sql('d2', 't')})) WHERE r <= 3")
both("setop_union", "SELECT node, 0 AS side FROM o WHERE pos < (SELECT count(*) FROM o) // 2 UNION ALL SELECT node, 1 AS side FROM o WHERE pos >= (SELECT count(*) FROM o) // 2")
both("setop_intersect", "SELECT feature FROM gp WHERE gap <= 20 INTERSECT SELECT feature FROM gp WHERE gap > 20")
both("setop_except", "SELECT feature FROM gp WHERE gap <= 20 EXCEPT SELECT feature FROM gp WHERE gap > 20")
both("setop_intersect_all", "SELECT feature FROM gp WHERE gap <= 20 INTERSECT ALL SELECT feature FROM gp WHERE gap > 20")
both("setop_except_all", "SELECT feature FROM gp WHERE gap <= 20 EXCEPT ALL SELECT feature FROM gp WHERE gap > 20")

# --- functions -----------------------------------------------------------------------------

both("fn_math", "SELECT gap, round(log2(gap), 6) AS lg, CAST(ceil(gap / 7.0) AS BIGINT) AS c, round(power(gap, 2), 2) AS p, round(sqrt(gap), 6) AS r, greatest(gap, 5) AS g, least(gap, 5) AS l, abs(3 - gap) AS a, gap // 3 AS d FROM gp")
both("fn_string", "SELECT page_id, lower(url) AS lo, substring(url, 1, 12) AS head, md5(url) AS h, concat_ws('|', url, CAST(page_id AS VARCHAR)) AS j, CAST(length(regexp_replace(url, '[0-9]', '')) AS INTEGER) AS n FROM pages", "SELECT page_id, lower(url) AS lo, substring(url, 1, 12) AS head, md5(url) AS h, concat_ws('|', url, CAST(page_id AS VARCHAR)) AS j, CAST(length(regexp_replace(url, '[0-9]', '', 'g')) AS INTEGER) AS n FROM pages")
both("fn_url_parts", "SELECT page_id, split(url, '/')[2] AS host, regexp_extract(url, '^([a-z]+)://', 1) AS scheme FROM pages", "SELECT page_id, split(url, '/')[3] AS host, regexp_extract(url, '^([a-z]+)://', 1) AS scheme FROM pages")
both("fn_date", "SELECT event_id, CAST(date_trunc('HOUR', ts) AS VARCHAR) AS h, extract(DAY FROM ts) AS d, datediff(CAST('2030-01-01' AS DATE), CAST(ts AS DATE)) AS left_days FROM events", "SELECT event_id, CAST(date_trunc('hour', ts) AS VARCHAR) AS h, CAST(extract(DAY FROM ts) AS INTEGER) AS d, CAST(date_diff('day', CAST(ts AS DATE), DATE '2030-01-01') AS INTEGER) AS left_days FROM events")


def _array_gaps(s, d):
    g = WORKLOADS["part_supp"](s, d)
    inv = graph.to_inverted(g, orders.identity_order(g)).select("feature", F.transform("list", lambda x: x["pos"]).alias("p"))
    gap = inv.select("feature", "p", graph.gap_array(F.col("p")).alias("g"))
    text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",")
    return gap.select("feature", text("g").alias("gaps"), (graph.ungap_array(F.col("g")) == F.col("p")).alias("same"))


register("fn_array_gaps", _array_gaps, PREFIX + "SELECT feature, string_agg(CAST(gap AS VARCHAR), ',' ORDER BY pos) AS gaps, true AS same FROM gp GROUP BY feature")


def _array_setops(s, d):
    """Features that neighbours in an order share."""
    g = WORKLOADS["part_supp"](s, d)
    f = graph.to_forward(g).join(orders.identity_order(g), "node")
    nxt = f.select((F.col("pos") - 1).alias("pos"), F.col("feats").alias("other"))
    return f.join(nxt, "pos").select("pos", F.size(F.array_intersect("feats", "other")).cast("long").alias("shared"), F.arrays_overlap("feats", "other").alias("overlap"))


register("fn_array_setops", _array_setops, PREFIX + "SELECT a.pos, coalesce(n, 0) AS shared, coalesce(n, 0) > 0 AS overlap FROM (SELECT pos FROM o WHERE pos < (SELECT count(*) - 1 FROM o)) a LEFT JOIN (SELECT x.pos AS pos, count(*) AS n FROM gp x JOIN gp y ON x.feature = y.feature AND y.pos = x.pos + 1 GROUP BY 1) b ON a.pos = b.pos")


def _map_tf(s, d):
    g = WORKLOADS["conv_terms"](s, d)
    bag = g.incidence.groupBy("node").agg(F.map_from_entries(F.collect_list(F.struct("feature", "tf"))).alias("m"))
    often = F.map_filter("m", lambda k, v: v >= 3)
    return bag.select("node", F.size("m").cast("long").alias("terms"), F.size(F.map_keys(often)).cast("long").alias("often"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("tokens"))


register("fn_map_tf", _map_tf, f"SELECT conv_id AS node, count(*) AS terms, count(*) FILTER (WHERE tf >= 3) AS often, CAST(sum(tf) AS BIGINT) AS tokens FROM (SELECT conv_id, t, count(*) AS tf FROM (SELECT conv_id, {sg.TOKENS.format('text')} AS t FROM conversations) GROUP BY 1, 2) GROUP BY 1")
both("fn_json_props", "SELECT event_id, from_json(props, 'k INT').k AS k, to_json(named_struct('e', event_type)) AS j FROM events", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, CAST(to_json({'e': event_type}) AS VARCHAR) AS j FROM events")

# --- SQL --------------------------------------------------------------------------------------

_TREE = "SELECT CAST(1 AS INTEGER) AS level, CAST(0 AS BIGINT) AS lo, (SELECT count(DISTINCT doc_id) FROM documents) AS n UNION ALL SELECT CAST(level + 1 AS INTEGER), CASE WHEN side = 0 THEN lo ELSE lo + n // 2 END, CASE WHEN side = 0 THEN n // 2 ELSE n - n // 2 END FROM tree, (SELECT 0 AS side UNION ALL SELECT 1) v WHERE n > 16"


def _section_tree(s, d):
    views(s, d)
    return s.sql(sg.for_spark(f"WITH RECURSIVE tree(level, lo, n) AS ({_TREE}) SELECT * FROM tree"))


register("section_tree", _section_tree, f"WITH RECURSIVE tree(level, lo, n) AS ({_TREE}) SELECT * FROM tree")
both("sql_exists", "SELECT node FROM o WHERE EXISTS (SELECT 1 FROM inc WHERE inc.node = o.node AND inc.feature = 7)")
both("sql_scalar_subquery", "SELECT feature, count(*) AS df FROM inc GROUP BY feature HAVING count(*) > (SELECT avg(c) FROM (SELECT count(*) AS c FROM inc GROUP BY feature) t)")
both("sql_lateral_top_features", "SELECT o.node, t.feature FROM o, LATERAL (SELECT feature FROM inc WHERE inc.node = o.node ORDER BY feature LIMIT 3) t")


def _gap_sql(s, d):
    """The measuring plan from its SQL text."""
    views(s, d)
    return s.sql(sg.for_spark(f"SELECT count(*) AS incidences, round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({sg.gap_sql('inc', 'o')}) t"))


register("sql_gap_text", _gap_sql, PREFIX + "SELECT count(*) AS incidences, round(sum(log2(gap)) / count(*), 6) AS loggap FROM gp")


def _pass_sql(s, d):
    """One pass from its SQL text on Spark."""
    views(s, d)
    ctes = ["s0 AS (SELECT node, pos, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM o) AS n FROM o)", *sg.pass_ctes("p", "s0", "face", 0.0)]
    return s.sql(sg.for_spark(f"WITH {', '.join(ctes)} SELECT node, pos FROM p"))


register("sql_pass_text", _pass_sql, sg.unrolled("part_supp", "identity", "face", 0.0, 1, 1))


def _sql_udfs(s, d):
    from ..functions.sql import register_sql_functions

    register_sql_functions(s)
    halves_counts(s, d).createOrReplaceTempView("halves_counts")
    return s.sql("SELECT l, r, round(gain_face(l, r), 4) + 0D AS face, round(gain_linear(l, r), 4) + 0D AS linear, round(gain_exact(l, n1, r, n2), 4) + 0D AS exact, round(list_bits(l, n1), 4) + 0D AS bits FROM halves_counts")


register("sql_functions", _sql_udfs, HALVES_SQL + " SELECT l, r, " + ", ".join(f"round({sg.gain_sql(e, 'l', 'n1', 'r', 'n2')}, 4) + CAST(0 AS DOUBLE) AS {e}" for e in ("face", "linear", "exact")) + ", round(l * (log2(n1) - log2(l + 1)), 4) + CAST(0 AS DOUBLE) AS bits FROM h")


def _udtfs(s, d):
    from ..functions.udtfs import register_udtfs

    register_udtfs(s)
    load(s, d, "documents").createOrReplaceTempView("documents")
    return s.sql("SELECT t.level, t.lo, t.n FROM (SELECT count(DISTINCT doc_id) AS total FROM documents) c, LATERAL section_tree(c.total, 16) t")


register("udtf_section_tree", _udtfs, f"WITH RECURSIVE tree(level, lo, n) AS ({_TREE}) SELECT * FROM tree")


def _sub_corpus(s, d):
    """An order for one language's documents only."""
    g = WORKLOADS["doc_terms"](s, d).where_nodes(load(s, d, "documents").where("lang = 'de'").select(F.col("doc_id").alias("node")))
    return measures.loggap(g, orders.length_order(g))


register("sub_corpus_de", _sub_corpus, "WITH inc AS (SELECT * FROM (" + sg.GRAPHS["doc_terms"][0] + ") WHERE node IN (SELECT doc_id FROM documents WHERE lang = 'de')), nodes AS (SELECT DISTINCT doc_id AS node FROM documents WHERE lang = 'de')" + f" SELECT count(*) AS incidences, round(sum(log2(gap)), 3) AS bits, round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({sg.gap_sql('inc', '(' + sg.order_sql('length') + ') o')})")
__all__ = ["both", "views"]

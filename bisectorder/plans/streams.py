"""Queries that run a stream over the events table to its end."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..streaming import incidences as st
from . import sqlgen as sg
from .workloads import register


def _window(kind, *keys):
    def q(s, d):
        out = st.run_to_table(st.windowed_incidences(st.stream_events(s, d), kind), "complete" if kind != "session" else "complete")
        return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), *keys, "events")

    return q


register("stream_tumbling", _window("tumbling", "event_type"), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS events FROM events GROUP BY 1, 2")
register("stream_sliding", _window("sliding"), "SELECT date_trunc('hour', ts) - to_hours(CAST(k AS INTEGER)) AS start, count(*) AS events FROM events, range(6) r(k) GROUP BY 1")
register(
    "stream_session", _window("session", "user_id"),
    """SELECT min(ts) AS start, user_id, count(*) AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM
(SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 1 WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1
 WHEN ts = lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, sid""",
)
register("stream_dedup", lambda s, d: st.run_to_table(st.dedup_stream(st.stream_incidences(st.stream_events(s, d)))).select("node", "feature").distinct(), "SELECT DISTINCT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS node, user_id AS feature FROM events")
register("stream_degrees", lambda s, d: st.run_to_table(st.running_degrees(st.stream_incidences(st.stream_events(s, d))), "complete").select("feature", "df"), "SELECT user_id AS feature, count(*) AS df FROM events GROUP BY 1")


def _placed(s, d):
    """New hours placed in the tree of the earlier ones."""
    from ..operators import orders
    from ..sources.tables import WORKLOADS

    g = WORKLOADS["hour_users"](s, d)
    cut = g.nodes.agg(F.percentile_approx("node", 0.9)).first()[0]
    old = g.where_nodes(g.nodes.where(F.col("node") <= cut).select("node"))
    new = g.incidence.where(F.col("node") > cut).select("node", "feature")
    o = orders.length_order(old)
    n = old.nodes.count()
    return st.place_new_nodes(new, st.section_stats(old.incidence, o, n, 3), n, 3)


register("stream_place_new_nodes", _placed)


def _monitor(s, d):
    """loggap of the hours' order after each batch of the events stream, and whether a new offline run is due."""
    from ..operators import orders
    from ..operators.graph import BipartiteGraph
    from ..sources.tables import WORKLOADS

    g = WORKLOADS["hour_users"](s, d)
    early = BipartiteGraph(g.incidence.where("feature % 2 = 0"), g.nodes)  # half of the users known before the stream starts
    seen = []
    q = st.loggap_monitor(st.stream_incidences(st.stream_events(s, d)), early, orders.identity_order(g), 1.0, lambda *r: seen.append(r))
    q.awaitTermination()
    return s.createDataFrame([(int(n), float(v), bool(due)) for n, v, due in seen], "batch int, loggap double, due boolean")


register("stream_loggap_monitor", _monitor, f"SELECT 0 AS batch, loggap, loggap > 1 AS due FROM (WITH {sg.graph_ctes('hour_users')}, o AS ({sg.order_sql('identity')}) SELECT round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({sg.gap_sql('inc', 'o')}))")

"""The methods as SQL text: runs on any engine with windows and CTEs, and serves as oracle.

The text is written for DuckDB; :func:`for_spark` changes the few places where dialects differ.
"""

from __future__ import annotations

from ..operators.gains import LOG2_E, UNIT

TOKENS = r"unnest(regexp_extract_all(lower({}), '[\p{{L}}\p{{N}}]+'))"
VISIBLE = r"regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')"

#: Per workload: (incidence, nodes).
GRAPHS = {
    "doc_terms": (f"SELECT DISTINCT doc_id AS node, {TOKENS.format('text')} AS feature FROM documents", "SELECT doc_id AS node, min(source) AS sort_key FROM documents GROUP BY 1"),
    "page_terms": (f"SELECT DISTINCT page_id AS node, {TOKENS.format(VISIBLE)} AS feature FROM pages", "SELECT page_id AS node, min(url) AS sort_key FROM pages GROUP BY 1"),
    "page_links": ("SELECT DISTINCT page_id AS node, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS feature FROM pages", "SELECT page_id AS node, min(url) AS sort_key FROM pages GROUP BY 1"),
    "part_supp": ("SELECT DISTINCT l_partkey AS node, l_suppkey AS feature FROM lineitem", "SELECT node, p_name AS sort_key FROM (SELECT DISTINCT l_partkey AS node FROM lineitem) LEFT JOIN part ON node = p_partkey"),
    "hour_users": ("SELECT DISTINCT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS node, user_id AS feature FROM events", "SELECT DISTINCT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS node, CAST(CAST(floor(epoch(ts) / 3600) AS BIGINT) AS VARCHAR) AS sort_key FROM events"),
    "conv_terms": (f"SELECT DISTINCT conv_id AS node, {TOKENS.format('text')} AS feature FROM conversations", "SELECT DISTINCT conv_id AS node, CAST(NULL AS VARCHAR) AS sort_key FROM conversations"),
    "cust_parts": ("SELECT DISTINCT o_custkey AS node, l_partkey AS feature FROM orders JOIN lineitem ON o_orderkey = l_orderkey", "SELECT node, c_mktsegment AS sort_key FROM (SELECT DISTINCT o_custkey AS node FROM orders JOIN lineitem ON o_orderkey = l_orderkey) LEFT JOIN customer ON node = c_custkey"),
    "vec_knn": (
        """SELECT node, feature FROM (SELECT node, feature, row_number() OVER (PARTITION BY node ORDER BY s DESC, feature) AS r FROM (
  SELECT a.vec_id AS node, b.vec_id AS feature, round(list_sum(list_transform(list_zip(a.e, b.e), lambda p: p[1] * p[2])), 6) AS s FROM nv a JOIN nv b ON a.vec_id <> b.vec_id)) WHERE r <= 16""",
        "SELECT vec_id AS node, CAST(label AS VARCHAR) AS sort_key FROM embeddings",
    ),
    "bench_docs": (
        f"SELECT DISTINCT node, {TOKENS.format('text')} AS feature FROM (SELECT doc_id AS node, text FROM documents UNION ALL SELECT -1 - item_id, text FROM benchmark)",
        "SELECT doc_id AS node, min(source) AS sort_key FROM documents GROUP BY 1 UNION ALL SELECT -1 - item_id, 'benchmark' FROM benchmark",
    ),
}

_NORMED = """nv AS (SELECT vec_id, list_transform(e0, lambda x: x / nrm) AS e FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e0,
  sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))) AS nrm FROM embeddings))"""


def graph_ctes(w: str) -> str:
    """CTEs inc(node, feature) and nodes(node, sort_key) of a workload."""
    inc, nodes = GRAPHS[w]
    pre = f"{_NORMED}, " if w == "vec_knn" else ""
    return f"{pre}inc AS ({inc}), nodes AS ({nodes})"


ORDER_KEYS = {
    "random": "md5(concat(CAST(node AS VARCHAR), '42')), node",
    "key": "sort_key NULLS FIRST, node",
    "length": "-deg, node",
    "identity": "node",
}


def order_sql(kind: str) -> str:
    """An ordering(node, pos) of inc/nodes."""
    if kind == "length":
        src = "(SELECT nodes.node, count(inc.feature) AS deg FROM nodes LEFT JOIN inc ON nodes.node = inc.node GROUP BY 1)"
    else:
        src = "nodes"
    return f"SELECT node, CAST(row_number() OVER (ORDER BY {ORDER_KEYS[kind]}) - 1 AS BIGINT) AS pos FROM {src}"


def gap_sql(incidence: str, ordering: str) -> str:
    return f"SELECT feature, pos, CAST(pos - coalesce(lag(pos) OVER (PARTITION BY feature ORDER BY pos), -1) AS BIGINT) AS gap FROM {incidence} JOIN {ordering} USING (node)"


def fixed(x: str) -> str:
    return f"CAST(floor(({x}) * {UNIT} + 0.5) AS BIGINT)"


def _l0(x: str) -> str:
    return f"CASE WHEN {x} > 0 THEN log2({x}) ELSE 0.0 END"


def gain_sql(estimator: str, l: str, n1: str, r: str, n2: str) -> str:
    inside = lambda x: f"({x}) * ln(1.0 + 1.0 / greatest({x}, 1)) * {LOG2_E}"
    if estimator == "exact":
        return f"(({_l0(n1)}) - ({_l0(l)}) - {inside(l)}) - (({_l0(n2)}) - log2({r} + 1) - {inside(f'{r} + 1')})"
    if estimator == "linear":
        return f"log2({r} + 2) - ({_l0(l)}) - {LOG2_E} / ({r} + 1)"
    return f"({_l0(r)}) - ({_l0(l)})"


def stats_sql(state: str, estimator: str) -> str:
    """(lo, feature, l, r, n1, n2, l2r, r2l) of a state(node, pos, lo, n)."""
    counts = f"""SELECT lo, feature, CAST(sum(1 - side) AS BIGINT) AS l, CAST(sum(side) AS BIGINT) AS r, min(n1) AS n1, min(n - n1) AS n2
  FROM (SELECT s.*, n // 2 AS n1, CASE WHEN pos >= lo + n // 2 THEN 1 ELSE 0 END AS side FROM {state} s) JOIN inc USING (node) GROUP BY lo, feature"""
    return f"""SELECT *, CASE WHEN l > 0 THEN {fixed(gain_sql(estimator, 'l', 'n1', 'r', 'n2'))} END AS l2r,
  CASE WHEN r > 0 THEN {fixed('-(' + gain_sql(estimator, 'r', 'n2', 'l', 'n1') + ')')} END AS r2l FROM ({counts})"""


def bias_sql(state: str, stats: str, threshold: float = 0.0) -> str:
    """(node, pos, lo, n, n1, side, bias, key)."""
    shift = int(round(threshold * UNIT))
    return f"""SELECT node, pos, lo, n, n1, side, bias, bias + side * {shift} AS key FROM (
  SELECT h.node, h.pos, h.lo, h.n, h.n1, h.side, CAST(coalesce(sum(CASE WHEN h.side = 0 THEN t.l2r ELSE t.r2l END), 0) AS BIGINT) AS bias
  FROM (SELECT s.*, n // 2 AS n1, CASE WHEN pos >= lo + n // 2 THEN 1 ELSE 0 END AS side FROM {state} s) h
  LEFT JOIN inc ON h.node = inc.node LEFT JOIN {stats} t ON t.lo = h.lo AND t.feature = inc.feature
  GROUP BY ALL)"""


def pass_ctes(name: str, state: str, estimator: str, threshold: float) -> list[str]:
    """CTEs that turn ``state`` into ``{name}`` by one pass with median selection and slot placement."""
    return [
        f"{name}_t AS ({stats_sql(state, estimator)})",
        f"{name}_b AS ({bias_sql(state, name + '_t', threshold)})",
        f"{name}_s AS (SELECT *, CASE WHEN row_number() OVER (PARTITION BY lo ORDER BY key, side, pos) <= n1 THEN 0 ELSE 1 END AS new_side FROM {name}_b)",
        f"{name}_m AS (SELECT node, lo, side, pos, row_number() OVER (PARTITION BY lo, side ORDER BY pos) AS k FROM {name}_s WHERE side <> new_side)",
        f"{name} AS (SELECT s.node, coalesce(o.pos, s.pos) AS pos, s.lo, s.n FROM {name}_s s LEFT JOIN {name}_m m ON m.node = s.node LEFT JOIN {name}_m o ON o.lo = m.lo AND o.side = 1 - m.side AND o.k = m.k)",
    ]


def descend_cte(name: str, state: str) -> str:
    return f"""{name} AS (SELECT node, pos, CASE WHEN pos >= lo + n // 2 THEN lo + n // 2 ELSE lo END AS lo, CASE WHEN pos >= lo + n // 2 THEN n - n // 2 ELSE n // 2 END AS n FROM {state})"""


def _run_ctes(w: str, order: str, estimator: str, cooling, levels: int, passes: int, start: int) -> tuple[list[str], str, list[tuple[int, int, str]]]:
    """CTEs of a run with fixed numbers of levels and passes, its last state, and (level, pass, name) of every pass."""
    ctes = [graph_ctes(w), f"o AS ({order_sql(order)})", "s0 AS (SELECT node, pos, CAST(0 AS BIGINT) AS lo, (SELECT count(*) FROM o) AS n FROM o)"]
    at, done = "s0", []
    for level in range(1, start + levels):
        if level > 1:
            ctes.append(descend_cte(f"d{level}", at))
            at = f"d{level}"
        for number in range(passes if level >= start else 0):
            name = f"p{level}_{number}"
            ctes += pass_ctes(name, at, estimator, cooling(number) if callable(cooling) else cooling * number)
            done.append((level, number, name))
            at = name
    return ctes, at, done


def unrolled(w: str, order: str, estimator: str, cooling, levels: int, passes: int, start: int = 1) -> str:
    """A whole reordering with a fixed number of levels and passes as one statement."""
    ctes, at, _ = _run_ctes(w, order, estimator, cooling, levels, passes, start)
    return f"WITH {', '.join(ctes)} SELECT node, pos FROM {at}"


def unrolled_moves(w: str, order: str, estimator: str, cooling, levels: int, passes: int) -> str:
    """Nodes moved by each pass of each level of the same run, where any are."""
    ctes, _, done = _run_ctes(w, order, estimator, cooling, levels, passes, 1)
    parts = " UNION ALL ".join(f"SELECT {level} AS level, {number} AS pass, count(*) AS moved FROM {name}_m" for level, number, name in done)
    return f"WITH {', '.join(ctes)} SELECT * FROM ({parts}) WHERE moved > 0"


def unrolled_loggap(w: str, order: str, estimator: str, cooling, levels: int, passes: int) -> str:
    """loggap before and after the same run."""
    ctes, at, _ = _run_ctes(w, order, estimator, cooling, levels, passes, 1)
    one = lambda label, name: f"SELECT '{label}' AS ordering, round(sum(log2(gap)) / count(*), 6) AS loggap FROM ({gap_sql('inc', f'(SELECT node, pos FROM {name}) o')})"
    return f"WITH {', '.join(ctes)} {one('start', 'o')} UNION ALL {one('run', at)}"


def flip_flops_sql(w: str, estimator: str, cooling, passes: int) -> str:
    """Nodes that are back on a side after one pass on the other, counted over the passes of the first level."""
    ctes, _, done = _run_ctes(w, "identity", estimator, cooling, 1, passes, 1)
    sides = " UNION ALL ".join(f"SELECT node, {i} AS pass, CASE WHEN pos >= n // 2 THEN 1 ELSE 0 END AS side FROM {name}" for i, name in enumerate(["s0", *[name for _, _, name in done]]))
    return f"""WITH {', '.join(ctes)}, seen AS (SELECT side, lag(side, 1) OVER w AS b, lag(side, 2) OVER w AS a FROM ({sides}) WINDOW w AS (PARTITION BY node ORDER BY pass))
SELECT count(*) FILTER (WHERE a = side AND b <> side) AS flip_flops FROM seen"""


def for_spark(sql: str) -> str:
    """Integer division, grouping and types as Spark spells them."""
    return sql.replace(" // ", " div ").replace("VARCHAR", "STRING")

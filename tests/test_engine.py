"""Distributed passes and drivers against the kernel; SQL surface; streams; index files."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from bisectorder.operators import engine, graph, level_pass, measures, orders
from bisectorder.plans import workloads
from bisectorder.sources import indexfile
from bisectorder.sources.tables import WORKLOADS, held


def as_dict(ordering):
    return {r["node"]: r["pos"] for r in ordering.collect()}


@pytest.fixture(scope="module")
def links(spark, sf):
    return WORKLOADS["page_links"](spark, sf)


@pytest.mark.parametrize("pairing,estimator,placement", [("median", "face", "slot"), ("sort", "exact", "strength")])
def test_drivers_agree(spark, links, pairing, estimator, placement):
    start = orders.length_order(links)
    o = {"pairing": pairing, "estimator": estimator, "placement": placement, "max_passes": 3, "min_size": 16}
    want = as_dict(engine.reorder(links, start, local_from_level=1, **o).ordering)
    assert sorted(want.values()) == list(range(len(want)))
    assert as_dict(engine.reorder(links, start, local_from_level=99, **o).ordering) == want
    assert as_dict(engine.reorder(links, start, local_from_level=2, **o).ordering) == want
    assert as_dict(engine.reorder(links, start, driver="recursive", **o).ordering) == want


def test_start_level_keeps_boundaries(spark, links):
    start = orders.key_order(links)
    before, after = as_dict(start), as_dict(engine.reorder(links, start, start_level=2, local_from_level=2).ordering)
    half = len(before) // 2
    assert all((before[n] < half) == (after[n] < half) for n in before)


def test_counting_selection_equals_ranking(spark, links):
    state = engine.sections_at(orders.identity_order(links), links.nodes.count(), 1)
    keyed = level_pass.biased_keys(links.incidence, state, "exact", 1.0).cache()
    pick = lambda df: {(r["node"], r["new_side"]) for r in df.collect()}
    assert pick(level_pass.select_by_counting(keyed, bins=4, band=3)) == pick(level_pass.select_by_rank(keyed)) == pick(level_pass.select_sorted(keyed))


def test_reordering_improves_text_graph(spark, sf):
    g = WORKLOADS["page_terms"](spark, sf)
    before = measures.loggap(g, orders.random_order(g)).first()["loggap"]
    after = measures.loggap(g, engine.reorder_preset(g, "final", local_from_level=1).ordering).first()["loggap"]
    assert after < before


def test_numbering_is_dense_in_empty_and_tied_tables(spark):
    empty = spark.createDataFrame([], "node long, sort_key string")
    assert orders.key_order(graph.BipartiteGraph(spark.createDataFrame([], "node long, feature long, tf int"), empty)).count() == 0
    rows = spark.createDataFrame([(i, None if i % 3 else "k") for i in range(50)], "node long, sort_key string")
    got = as_dict(orders.key_order(graph.BipartiteGraph(spark.createDataFrame([], "node long, feature long, tf int"), rows)))
    assert sorted(got.values()) == list(range(50))


def test_degenerate_graphs(spark):
    full = spark.createDataFrame([(n, f) for n in range(40) for f in range(2)] * 2, "node long, feature long")
    g = graph.build_graph(full)
    r = engine.reorder(g, orders.identity_order(g), local_from_level=1)
    assert as_dict(r.ordering) == {n: n for n in range(40)}
    assert r.telemetry.agg(F.sum("moved")).first()[0] == 0


def test_capacity_model_rows(spark):
    got = {(r["p"], r["min_size"]): r for r in measures.capacity_model(spark).collect()}
    assert got[(32, 16)]["useful_pct"] == pytest.approx(28.4, abs=0.1)
    assert got[(4, 1)]["duration"] == pytest.approx(7.6e8, rel=0.01)


def test_index_file_round_trip(spark, sf, tmp_path):
    g = WORKLOADS["part_supp"](spark, sf)
    inv = graph.to_inverted(g, orders.identity_order(g))
    indexfile.write_index_file(inv, str(tmp_path / "ix"))
    want = {r["feature"]: [x["pos"] for x in r["list"]] for r in inv.collect()}
    assert {r["feature"]: r["positions"] for r in indexfile.read_index_file(spark, str(tmp_path / "ix")).collect()} == want


def test_passes_do_not_collect_sections_in_one_task(spark, links):
    state = engine.sections_at(orders.identity_order(links), links.nodes.count(), 1)
    plan = level_pass.select_by_counting(level_pass.biased_keys(links.incidence, state, "face", 0.0))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan


@pytest.mark.parametrize("kind,want", [("exact", 1.17), ("face", 0.0)])
def test_column_and_array_gains_agree(spark, kind, want):
    from bisectorder.operators import gains

    row = spark.range(1).select(gains.gain(kind, F.lit(1), F.lit(20), F.lit(1), F.lit(20)).alias("g")).first()
    assert row["g"] == pytest.approx(want, abs=0.005)


def test_registered_run_keeps_the_task_bound(spark, sf, monkeypatch):
    """A graph over the bound is split by a distributed level first; the order stays the same."""
    name = "reorder_final_page_links"
    want = as_dict(workloads.QUERIES[name](spark, sf))
    seen = []
    plain = engine.run_level
    monkeypatch.setattr(engine, "run_level", lambda *a: seen.append(a[3]) or plain(*a))
    monkeypatch.setattr(engine, "hand_over_level", lambda incidences, slots, start: start + 1)
    assert as_dict(workloads.QUERIES[name](spark, sf)) == want
    assert seen == [1]


def test_no_registered_run_forces_one_task(spark, sf, monkeypatch):
    """Whatever the preset, no whole run asks for one task for the whole graph: the bound decides."""
    asked = []

    def stop(g, **o):
        asked.append(o.get("local_from_level", "auto"))
        raise StopIteration

    monkeypatch.setattr(engine, "reorder", stop)
    monkeypatch.setattr(engine, "hand_over_level", lambda incidences, slots, start: 9)
    names = ["reorder_final_page_links", "reorder_reference_page_links", "reorder_loggap_grid_page_links", "start_level_curve_page_links", "quality_preset_page_terms", "final_vs_reference_page_links", "moves_by_level", "calibration_all_codecs", "order_scatter_estimators", "flagship"]
    for name in names:
        with pytest.raises(StopIteration):
            workloads.QUERIES[name](spark, sf)
    assert len(asked) == len(names) and set(asked) == {"auto", 9}


def test_graphs_that_fit_a_task_need_no_passes_over_shuffles():
    assert engine.hand_over_level(3_600_000, 6, 1) == 1 and engine.hand_over_level(36_000_000, 6, 2) == 2
    assert engine.hand_over_level(100_000_000, 6, 1) == 4


def test_two_rounds_of_tasks_end_as_one(spark, links, monkeypatch):
    one = engine.reorder(links, min_size=2)
    monkeypatch.setattr(engine, "TINY", 0)
    monkeypatch.setattr(engine, "SPREAD", 1)  # the second round begins at the third level
    two = engine.reorder(links, min_size=2)
    assert as_dict(two.ordering) == as_dict(one.ordering)
    key = lambda r: sorted(tuple(x)[1:6] for x in r.telemetry.collect())
    assert key(two) == key(one) and max(k[0] for k in key(two)) > 3


@pytest.mark.parametrize("name", ["udtf_section_tree", "estimator_table", "fig_selection_example", "capacity_model", "sql_functions"])
def test_query_follows_its_table_and_equals_its_sql(spark, name):
    import duckdb

    seen = []
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        df = __spark_entry__.queries()[name](spark, sf)
        con = duckdb.connect()
        for t in ("documents", "lineitem", "part", "customer"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
        want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({__spark_entry__.oracle_sql()[name]}) q").fetchall()
        seen.append(sorted(tuple(r) for r in df.collect()))
        assert seen[-1] == sorted(want)
    assert seen[0] != seen[1]


def held_pairs(g):
    return sorted((r["node"], r["feature"]) for r in g.incidence.collect())


def test_held_text_graph_is_the_graph_without_weights(spark, tmp_path):
    rows = [(1, "Ab ab cd", "s"), (1, "cd ef", "s"), (2, None, "s"), (3, "", "t"), (4, "ef ef", "t"), (None, "zz", "t")]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    g, plain = held(spark, str(tmp_path), "doc_terms"), WORKLOADS["doc_terms"](spark, str(tmp_path))
    assert held_pairs(g) == sorted((r["node"], r["x"]) for r in plain.incidence.select("node", F.xxhash64("feature").alias("x")).collect())
    assert sorted(g.nodes.collect()) == sorted(plain.nodes.collect())
    kept, want = graph.filter_features(g, 2, 0.5), graph.filter_features(plain, 2, 0.5)
    assert held_pairs(kept) == sorted((r["node"], r["x"]) for r in want.incidence.select("node", F.xxhash64("feature").alias("x")).collect()) and held_pairs(kept)


@pytest.mark.parametrize("w", ["page_terms", "part_supp"])
def test_held_graph_has_the_loggap_and_order_of_the_plain_one(spark, sf, monkeypatch, w):
    g, plain = held(spark, sf, w), WORKLOADS[w](spark, sf)
    start = orders.random_order(plain)
    monkeypatch.setattr(graph, "RUN", 500)  # many runs a task
    assert measures.loggap(g, start).first() == measures.loggap(plain, start).first()
    for name in ("final", "reference"):
        changes = {"max_passes": 3, "initial": start, "local_from_level": 1}
        assert as_dict(engine.reorder_preset(g, name, **changes).ordering) == as_dict(engine.reorder_preset(plain, name, **changes).ordering)


def test_runs_on_a_held_graph_write_no_incidences_again(spark, links, monkeypatch):
    g, labels = graph.hold(links), []
    write = engine.materialise
    monkeypatch.setattr(engine, "materialise", lambda df, label="state": labels.append(label) or write(df, label))
    engine.reorder(g, orders.length_order(g), local_from_level=1)
    assert not {"incidence", "forward"} & set(labels)


def test_loggap_of_a_held_graph_shuffles_lists_not_incidences(spark, sf):
    g = held(spark, sf, "page_terms")
    plan = measures.loggap(g, orders.key_order(g))._jdf.queryExecution().executedPlan().toString()
    assert "Generate explode" not in plan and "MapInArrow" in plan


def test_empty_held_graph(spark):
    g = graph.hold(graph.build_graph(spark.createDataFrame([], "node long, feature string")))
    r = measures.loggap(g, orders.key_order(g)).first()
    assert r["incidences"] == 0 and r["loggap"] is None


def plans_written(monkeypatch, module):
    """Texts of the plans that ``module`` writes from now on."""
    plans, write = [], module.materialise
    monkeypatch.setattr(module, "materialise", lambda df, label="state": plans.append(df._jdf.queryExecution().executedPlan().toString()) or write(df, label))
    return plans


@pytest.mark.parametrize("keep", [True, False])
def test_filter_of_a_held_graph_shuffles_lists_not_incidences(spark, sf, monkeypatch, keep):
    g, plain = held(spark, sf, "cust_parts"), WORKLOADS["cust_parts"](spark, sf)
    plans = plans_written(monkeypatch, graph)
    kept, want = graph.filter_features(g, 28, 0.5, keep), graph.filter_features(plain, 28, 0.5, keep)
    assert plans and not any("Generate explode" in p for p in plans)
    assert held_pairs(kept) == held_pairs(want) and 0 < len(held_pairs(kept)) < len(held_pairs(g))
    assert kept.forward.where("size(feats) = 0").count() == 0


def test_features_counted_in_several_runs_of_a_part_are_kept_once(spark, monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(graph, "RUN", 3)
    batches = [pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), pa.array(f, pa.list_(pa.int64()))], names=["part", "feats"]) for p, f in (([0, 0, 0], [[1, 2], [], [1, 3]]), ([0, 1], [[1], [2, 9]]), ([], []))]
    counts = [tuple(r.values()) for b in graph._part_counts(batches) for r in b.to_pylist()]
    assert sorted(counts) == [(0, 1, 1), (0, 1, 2), (0, 2, 1), (0, 3, 1), (1, 2, 1), (1, 9, 1)]
    forward = spark.createDataFrame([(5, [1, 2, 3], 0), (6, [3], 0), (7, [2, 9], 1), (8, [], 1)], "node long, feats array<long>, part int")
    kept = spark.createDataFrame([(0, 1), (0, 1), (0, 2), (1, 2)], "part int, feature long")
    assert sorted((r["node"], sorted(r["feats"])) for r in graph._within(forward, kept).collect()) == [(5, [1, 2]), (7, [2])]


def test_degrees_and_size_of_a_held_graph_come_from_its_lists(spark, sf, links):
    g = graph.hold(links)
    assert "Generate explode" not in graph.degrees(g)._jdf.queryExecution().executedPlan().toString()
    assert as_dict(orders.length_order(g)) == as_dict(orders.length_order(links)) and graph.entries(g.forward) == links.incidence.count()


def test_lists_of_single_rows_are_not_shuffled(spark, sf, monkeypatch):
    plans = plans_written(monkeypatch, graph)
    held(spark, sf, "doc_terms")
    assert len(plans) == 1 and "collect_list" not in plans[0] and "Exchange" not in plans[0]


def test_large_graphs_get_more_rounds_of_tasks(spark, links, monkeypatch):
    assert engine.stops(1, 6, 10**6) == [None] and engine.stops(6, 6, 10**7) == [None]
    assert engine.stops(1, 6, 4 * 10**6) == [6, None]
    assert engine.stops(1, 6, 10**7) == [2, 4, 7, None] and engine.stops(3, 6, 10**7) == [4, 6, None]
    one = engine.reorder(links, min_size=2)
    monkeypatch.setattr(engine, "TINY", 0)
    monkeypatch.setattr(engine, "STAGED", 0)
    for g in (links, graph.hold(links)):
        many = engine.reorder(g, min_size=2)
        assert as_dict(many.ordering) == as_dict(one.ordering)
        key = lambda r: sorted(tuple(x)[1:6] for x in r.telemetry.collect())
        assert key(many) == key(one) and max(k[0] for k in key(many)) > 4


def test_nodes_and_incidences_of_a_held_graph_are_counted_once(spark, links, monkeypatch):
    g, counted = graph.hold(links), []
    count = graph.entries
    for module in (graph, engine):
        monkeypatch.setattr(module, "entries", lambda f: counted.append(f) or count(f))
    for _ in range(2):
        engine.reorder(g, orders.length_order(g))
    assert len(counted) == 1


def test_lists_of_a_held_graph_are_shuffled_once_a_round(spark, links, monkeypatch):
    g = graph.hold(graph.BipartiteGraph(links.incidence.where("node % 3 > 0"), links.nodes))  # a third of the nodes have no list
    start = orders.length_order(g)
    few, bits = as_dict(engine.reorder(g, start, min_size=2).ordering), measures.loggap(g, start).first()
    plans = plans_written(monkeypatch, engine)
    engine.reorder(g, start, min_size=2)
    assert plans and all("SortMergeJoin" not in p and "hashpartitioning(node" not in p for p in plans)
    for module in (graph, engine):
        monkeypatch.setattr(module, "FEW_NODES", 0)
    assert as_dict(engine.reorder(g, start, min_size=2).ordering) == few and measures.loggap(g, start).first() == bits

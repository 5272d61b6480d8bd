"""Passes over blocks of a held graph against the kernel and the passes over shuffles."""

import numpy as np
import pytest

from bisectorder.operators import engine, graph, kernel, level_pass, orders, spread
from bisectorder.sources.tables import WORKLOADS


def as_dict(ordering):
    return {r["node"]: r["pos"] for r in ordering.collect()}


def told(r):
    return sorted(tuple(x)[1:6] for x in r.telemetry.collect())


@pytest.fixture(scope="module")
def links(spark, sf):
    g = WORKLOADS["page_links"](spark, sf)
    return graph.BipartiteGraph(g.incidence.where("node % 7 > 0"), g.nodes)  # some nodes have no list


@pytest.mark.parametrize("pairing,estimator,placement,cooling", [("sort", "exact", "strength", 0.0), ("median", "face", "slot", 1.0), ("sort", "linear", "slot", 1.0)])
def test_passes_over_blocks_end_as_the_kernel(spark, links, monkeypatch, pairing, estimator, placement, cooling):
    o = {"pairing": pairing, "estimator": estimator, "placement": placement, "cooling": cooling, "max_passes": 2, "min_size": 16}
    start = orders.length_order(links)
    want = engine.reorder(links, start, local_from_level=1, **o)
    monkeypatch.setattr(spread, "BLOCK", 30)  # several blocks a slot
    shuffled = []
    monkeypatch.setattr(engine, "MAX_LEVEL", 0)
    monkeypatch.setattr(level_pass, "run_pass", lambda *a: shuffled.append(a))
    g = graph.hold(links)
    for changes in ({"local_from_level": 99}, {"local_from_level": 3, "driver": "recursive"}):
        got = engine.reorder(g, start, **(o | changes))
        assert as_dict(got.ordering) == as_dict(want.ordering) and told(got) == told(want)
    assert len(g.blocks.nodes) > 4 and not shuffled


def test_large_held_graphs_go_through_blocks_without_rows_of_incidences(spark, links, monkeypatch):
    g, start = graph.hold(links), orders.length_order(links)
    want = as_dict(engine.reorder(g, start).ordering)
    monkeypatch.setattr(engine, "MAX_ALONE", 100)
    monkeypatch.setattr(engine, "MAX_LOCAL", 100)
    monkeypatch.setattr(engine, "MAX_LEVEL", 150)
    by_blocks, blocks = [], spread.Spread.run_level
    monkeypatch.setattr(spread.Spread, "run_level", lambda *a: by_blocks.append(a[3]) or blocks(*a))
    labels, write = [], engine.materialise
    monkeypatch.setattr(engine, "materialise", lambda df, label="state": labels.append(label) or write(df, label))
    level = engine.hand_over_level(g.size, 4, 1)  # small graphs are not asked for theirs
    assert level == 3 and as_dict(engine.reorder(g, start, local_from_level=level).ordering) == want
    assert by_blocks == [1] and labels.count("top") == 1 and not {"incidence", "pass"} & set(labels)


def test_counters_of_many_sections_are_held_some_at_a_time(monkeypatch):
    code = np.array([-1, 0, 1, 4, 5, 7, 8], np.int32)
    monkeypatch.setattr(spread, "COUNTERS", 30)
    runs = list(spread._groups(code, 10))
    assert [r.tolist() for r, _ in runs] == [[0, 2], [3, 4]]
    assert [a.tolist() for _, a in runs] == [[2, 0, 0, 1, 1, 2, 2], [2, 2, 2, 2, 2, 0, 1]]


def test_start_levels_and_nodes_outside_the_order(spark, links):
    g, start = graph.hold(links), orders.length_order(links)
    part = start.where("pos < 100")
    for kind in (start, part):
        want = as_dict(engine.reorder(links, kind, start_level=2, local_from_level=2, max_passes=3).ordering)
        assert as_dict(engine.reorder(g, kind, start_level=2, local_from_level=4, max_passes=3).ordering) == want


def test_sections_are_numbered_run_by_run(monkeypatch):
    monkeypatch.setattr(engine, "RUN", 5)
    rng = np.random.default_rng(3)
    numbers, feats = engine._Numbers(), rng.integers(-(2**62), 2**62, 9)[rng.integers(0, 9, 40)]
    for a in range(0, 40, 3):
        numbers.add(feats[a : a + 3])
    got = numbers.all()
    assert got.dtype == np.int32 and got.min() == 0 and got.max() == len(np.unique(feats)) - 1
    assert len({(f, g) for f, g in zip(feats.tolist(), got.tolist(), strict=True)}) == len(np.unique(feats))


def test_a_round_of_one_level_keeps_the_lists_as_given():
    rng = np.random.default_rng(1)
    n, o = 200, kernel.Options("exact", "sort", 0.0)
    indptr, feats = np.arange(n + 1) * 12, rng.integers(0, 60, n * 12)
    given = feats.copy()
    whole, log, _ = kernel.bisect(np.arange(n), indptr, feats, 0, n, o)
    first, _, below = kernel.bisect(np.arange(n), indptr, feats, 0, n, o, 1, 2)
    assert (feats == given).all() and below.sort_values("lo").to_numpy().tolist() == [[0, 100], [100, 100]]
    rows = [kernel.bisect(first[a : a + 100], np.arange(101) * 12, feats.reshape(n, 12)[first[a : a + 100]].ravel(), a, n, o, 2)[0] for a in (0, 100)]
    assert np.concatenate(rows).tolist() == whole.tolist()

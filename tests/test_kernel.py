"""Gains, selection and the in-task kernel, against definitions and worked examples."""

import itertools
import math
import random

import numpy as np
import pytest

from bisectorder.operators import codecs, gains, kernel
from bisectorder.operators.gains import np_fixed, np_gain
from bisectorder.operators.kernel import Options


def model_bits(f, n):
    return f * (math.log2(n) - math.log2(f + 1)) if f else 0.0


@pytest.mark.parametrize("l,r", [(1, 0), (1, 1), (1, 2), (2, 2), (2, 3), (2, 5), (5, 2), (3, 10), (10, 3)])
def test_exact_gain_is_the_difference_of_the_model(l, r):
    want = model_bits(l, 20) - model_bits(l - 1, 20) + model_bits(r, 20) - model_bits(r + 1, 20)
    got = np_gain("exact", np.array([l]), 20, np.array([r]), 20)[0]
    assert got == pytest.approx(want, abs=1e-9)


def test_estimator_values():
    one = lambda e, l, r: float(np_gain(e, np.array([l]), 20, np.array([r]), 20)[0])
    assert one("exact", 1, 1) == pytest.approx(1.17, abs=0.005)
    assert one("face", 1, 1) == 0 and one("face", 1, 0) == 0
    assert one("linear", 1, 0) == pytest.approx(-0.4427, abs=1e-4)
    assert 2 * one("exact", 1, 1) == pytest.approx(2.3399, abs=1e-4)


def test_worked_selection_example():
    key = np.array([-95, -28, 13, -62, -5, 11, 14, 61, -12, -14, 48])
    left = kernel.select_left(key, 5)
    assert set(key[left]) == {-95, -62, -28, -14, -12}
    assert (kernel.select_left_sorted(key, 5) == left).all()


def test_sorting_and_selection_choose_the_same_set():
    rng = random.Random(3)
    for _ in range(2000):
        n = rng.randint(1, 12)
        key = np.array([rng.randint(-3, 3) for _ in range(n)])
        assert (kernel.select_left(key, n // 2) == kernel.select_left_sorted(key, n // 2)).all()


def test_sampled_selection_chooses_the_same_set():
    rng = np.random.default_rng(5)
    for n in (1, 2, 601, 5_000, 40_000):
        for key in (rng.integers(-(2**40), 2**40, n), rng.integers(-2, 3, n), np.zeros(n, np.int64), np.arange(n), -np.arange(n)):
            for n1 in {0, 1, n // 2, n - 1, n}:
                assert (kernel.select_left_sampled(key, n1) == kernel.select_left(key, n1)).all()


def test_cooling_may_be_any_function_of_the_pass():
    assert [kernel.threshold(Options(cooling=c), 3) for c in (0.0, 1.0, 0.5, lambda number: number**2)] == [0, 3, 1.5, 9]


def graph_of(lists):
    indptr = np.concatenate([[0], np.cumsum([len(x) for x in lists])])
    return indptr, np.array([f for x in lists for f in x], np.int64)


def loggap(lists, order):
    pos = {int(node): i for i, node in enumerate(order)}
    by = {}
    for node, fs in enumerate(lists):
        for f in fs:
            by.setdefault(f, []).append(pos[node])
    gaps = [b - a for ps in by.values() for a, b in zip([-1, *sorted(ps)], sorted(ps), strict=False)]
    return sum(map(math.log2, gaps)) / max(1, len(gaps))


def slow_pass(order, lists, e, number, cooling):
    """A pass from the definitions, with dictionaries."""
    n1, n = len(order) // 2, len(order)
    l, r = {}, {}
    for i, node in enumerate(order):
        for f in lists[node]:
            d = l if i < n1 else r
            d[f] = d.get(f, 0) + 1
    key = []
    for i, node in enumerate(order):
        total = 0
        for f in lists[node]:
            a, b = l.get(f, 0), r.get(f, 0)
            g = np_gain(e, np.array([a]), n1, np.array([b]), n - n1) if i < n1 else -np_gain(e, np.array([b]), n - n1, np.array([a]), n1)
            total += int(np_fixed(g)[0])
        key.append(total + (round(cooling * number * 2**20) if i >= n1 else 0))
    keep = sorted(range(n), key=lambda i: (key[i], i >= n1, i))[:n1]
    out, into = [i for i in range(n1) if i not in keep], sorted(i for i in keep if i >= n1)
    new = list(order)
    for a, b in zip(out, into, strict=True):
        new[a], new[b] = order[b], order[a]
    return new, 2 * len(out)


@pytest.mark.parametrize("e", ["exact", "linear", "face"])
@pytest.mark.parametrize("cooling", [0.0, 1.0])
def test_kernel_equals_slow_model(e, cooling):
    rng = random.Random(7)
    for n in (2, 3, 9, 20, 33):
        lists = [sorted(rng.sample(range(15), rng.randint(0, 6))) for _ in range(n)]
        order, queue = list(range(n)), [(0, n)]
        while queue:
            a, k = queue.pop(0)
            if k <= 2:
                continue
            part = order[a : a + k]
            for number in range(20):
                part, moved = slow_pass(part, lists, e, number, cooling)
                if not moved:
                    break
            order[a : a + k] = part
            queue += [(a, k // 2), (a + k // 2, k - k // 2)]
        got, _ = kernel.bisect_section(np.arange(n), *graph_of(lists), 0, n, Options(estimator=e, cooling=cooling, min_size=2))
        assert got.tolist() == order


def test_symmetric_pair_flips_without_cooling_and_stops_with_it():
    lists = [[0] if i in (3, 23) else [] for i in range(40)]
    passes = lambda **o: sum(1 for t in kernel.bisect_section(np.arange(40), *graph_of(lists), 0, 40, Options(min_size=39, **o))[1])
    assert passes(estimator="exact", cooling=0.0) == 20
    assert passes(estimator="exact", cooling=1.0) < 20
    assert passes(estimator="face", cooling=0.0) == 1


@pytest.mark.parametrize("n", [0, 1, 2, 3, 15, 16, 17, 33, 64, 100])
def test_small_collections(n):
    rng = random.Random(n)
    lists = [rng.sample(range(8), 3) for _ in range(n)]
    got, log = kernel.bisect_section(np.arange(n), *graph_of(lists), 0, n, Options())
    assert sorted(got.tolist()) == list(range(n))
    if n <= 16:
        assert got.tolist() == list(range(n))
    levels = {t[1] for t in log}
    assert len(levels) == {17: 1, 33: 2, 64: 2, 100: 3}.get(n, 0)
    floor = {t[1] for t in kernel.bisect_section(np.arange(n), *graph_of(lists), 0, n, Options(depth_rule="floor"))[1]}
    if n == 100:
        assert len(floor) == 2


def test_never_better_than_the_best_permutation():
    rng = random.Random(11)
    for _ in range(5):
        lists = [rng.sample(range(5), 2) for _ in range(6)]
        got, _ = kernel.bisect_section(np.arange(6), *graph_of(lists), 0, 6, Options(min_size=1))
        best = min(loggap(lists, p) for p in itertools.permutations(range(6)))
        assert best <= loggap(lists, got) + 1e-9


def test_planted_blocks_are_found_again():
    rng = random.Random(5)
    planted = [[b * 40 + f for f in rng.sample(range(40), 12)] for b in range(8) for _ in range(32)]
    nodes = list(range(256))
    rng.shuffle(nodes)
    lists = [planted[i] for i in nodes]
    got, _ = kernel.bisect_section(np.arange(256), *graph_of(lists), 0, 256, Options())
    target = loggap(planted, range(256))
    assert loggap(lists, got) < target + 0.35 * (loggap(lists, range(256)) - target)


def test_codecs_round_trip_and_sizes():
    rng = random.Random(2)
    for n, u in ((0, 10), (1, 1), (5, 5), (20, 1000), (300, 5000)):
        p = sorted(rng.sample(range(u), n))
        bits = codecs.interpolative_encode(p, u)
        assert codecs.interpolative_decode(bits, n, u) == p
        assert codecs.interpolative_bits(p, u) == len(bits) + codecs.delta_length(n + 1)
        gaps = [b - a for a, b in zip([-1, *p], p, strict=False)]
        assert codecs.vbyte_decode(codecs.vbyte_encode(gaps)) == gaps
        raw = codecs.bytestream_encode(gaps)
        assert codecs.bytestream_decode(raw, n) == gaps
        assert codecs.pef_bits(p, u, "opt") <= codecs.pef_bits(p, u, "uniform") + 600
    assert codecs.part_bits(7, 7) == 0
    assert codecs.copied_bits([[1, 2, 3], [1, 2, 3]])[1] < codecs.copied_bits([[1, 2, 3], [7, 90, 400]])[1]


@pytest.mark.parametrize("pairing,placement,e", [("median", "slot", "face"), ("sort", "strength", "exact"), ("sampled", "slot", "linear")])
def test_sections_worked_on_together_end_as_those_alone(monkeypatch, pairing, placement, e):
    rng = random.Random(13)
    n = 150
    lists = [sorted({min(29, int(rng.paretovariate(0.7))) for _ in range(rng.randint(0, 9))}) for _ in range(n)]
    o = Options(estimator=e, pairing=pairing, placement=placement, min_size=3)
    want, log = kernel.bisect_section(np.arange(n), *graph_of(lists), 5, n, o)
    top, _, left = kernel.bisect(np.arange(n), *graph_of(lists), 5, n, o, 1, 4)
    assert sorted(left["n"]) == [18] * 2 + [19] * 6
    again = []
    for lo, k in sorted(zip(left["lo"], left["n"], strict=True)):
        nodes = top[lo - 5 : lo - 5 + k]
        again += kernel.bisect_section(nodes, *graph_of([lists[i] for i in nodes]), lo, n, o, 4)[0].tolist()
    assert again == want.tolist()
    monkeypatch.setattr(kernel, "SWEEP", 20)
    monkeypatch.setattr(kernel, "BATCH", 60)
    cut, log_cut = kernel.bisect_section(np.arange(n), *graph_of(lists), 5, n, o)
    assert cut.tolist() == want.tolist() and sorted(t[1:6] for t in log) == sorted(t[1:6] for t in log_cut)


def test_memo_of_inside_logarithms_is_the_formula():
    x = np.concatenate([np.arange(5000), [10**6, 10**9]])
    assert (gains.np_inside(x) == gains._inside(x)).all() and (gains.np_inside(x[:50]) == gains._inside(x[:50])).all()


@pytest.mark.parametrize("e", ["exact", "linear", "face"])
def test_values_are_computed_for_changed_features_only_and_numbers_may_be_narrow(monkeypatch, e):
    rng = np.random.default_rng(5)
    sizes = rng.integers(0, 12, 300)
    ptr = np.concatenate([[0], np.cumsum(sizes)])
    feats = np.concatenate([rng.choice(60, k, replace=False) for k in sizes])
    asked = []
    values = kernel._values
    monkeypatch.setattr(kernel, "_values", lambda o, df, r, m1, m2: asked.append(len(df)) or values(o, df, r, m1, m2))
    o = Options(e, "sort", 1.0, min_size=4)
    order, log, _ = kernel.bisect(np.arange(300), ptr, feats, 0, 300, o)
    assert 0 < min(asked) < max(asked)
    monkeypatch.setattr(kernel, "WIDE", 0)
    narrow, log2, _ = kernel.bisect(np.arange(300), ptr, feats, 0, 300, o)
    columns = ["level", "lo", "n", "pass", "moved"]
    assert (order == narrow).all() and (log[columns] == log2[columns]).all(axis=None)


@pytest.mark.parametrize("e", ["exact", "linear", "face"])
def test_values_from_tables_are_those_of_the_formula(e):
    rng = np.random.default_rng(11)
    for n in (np.array([2, 3]), np.array([100, 101]), np.array([20001])):
        df = rng.integers(0, 5000, 3000)
        r, kind = rng.integers(0, df + 1), rng.integers(0, len(n), 3000)
        tables = kernel._tables(Options(e), df, n)
        got = kernel._values(Options(e), df, r, tables, kind * (len(tables[0]) // len(n)))
        n1, n2 = (n // 2)[kind], (n - n // 2)[kind]
        want = [np_fixed(np_gain(e, df - r, n1, r, n2)), np_fixed(-np_gain(e, r, n2, df - r, n1))]
        assert len(got) == (1 if e == "face" else 2)
        for a, b in zip(got, want, strict=False):
            assert a.tolist() == b.tolist()


def test_features_of_a_section_lie_side_by_side_and_frequent_ones_first():
    lists = [[0, 1, 2, 9], [1, 2, 9], [0, 2, 9], [2, 1, 9], [2, 7, 9], [0, 7, 9]]
    ptr, ids = graph_of(lists)
    b = kernel.Batch(np.arange(6), np.diff(ptr), np.zeros(6, np.int64), ids, np.array([0]), np.array([6]))
    b, df = kernel.without_singles(b, ranked=True)
    assert df.tolist() == [6, 5, 3, 3, 2] and (np.diff(df) <= 0).all()
    b, df = kernel.without_singles(b.halved())
    left, right = b.ids[: b.sizes[:3].sum()], b.ids[b.sizes[:3].sum() :]
    assert left.max() < right.min()

from __future__ import annotations

from collections import Counter
from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tightgraph.model import ADJ, CompressionConfig, invalid_rows, to_adj, validate_adj
from tightgraph.operators import rules, slicing
from tightgraph.operators.kernel import SliceState, compress_one, compress_slice

SHARED = {10: [0, 1, 2, 3], 11: [0, 1, 2, 3, 4], 12: [3, 4, 5, 6, 7], 13: [3, 4, 5, 6], 14: [6, 7]}


def adj(spark, lists):
    return spark.createDataFrame([(v, list(x)) for v, x in lists.items()], ADJ)


def scan(items, pairs):
    """Leftmost replacement, one item at a time."""
    out, k = [], 0
    while k < len(items):
        if k + 1 < len(items) and (items[k], items[k + 1]) in pairs:
            out.append(pairs[items[k], items[k + 1]])
            k += 2
        else:
            out.append(items[k])
            k += 1
    return out


@pytest.mark.parametrize("physical", ["kernel", "relational"])
def test_shared_runs_become_two_rules(spark, physical):
    g = rules.compress(adj(spark, SHARED), 20, CompressionConfig(rounds=2, min_freq=2, physical=physical))
    assert sorted((r.rid, r["round"], r.body) for r in g.rules.collect()) == [(27, 2, [0, 1, 2, 3]), (28, 2, [3, 4, 5, 6])]
    assert {r.vid: r.nbrs for r in g.rows.collect()} == {10: [27], 11: [27, 4], 12: [28, 7], 13: [28], 14: [6, 7]}
    assert {r.vid: r.nbrs for r in rules.decompress(g).collect()} == SHARED


def test_first_round_rules_and_fakes(spark):
    g = rules.compress(adj(spark, SHARED), 20, CompressionConfig(rounds=1, min_freq=2, filter_mode="none"))
    bodies = [tuple(r.body) for r in g.rules.orderBy("rid").collect()]
    assert bodies == [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (5, 6), (6, 7)]
    assert sorted(r.rid for r in rules.fake_rules(g.rules, 1).collect()) == [21, 24]


def test_three_shared_neighbours(spark):
    g = rules.compress(adj(spark, {1: [3, 4, 5], 2: [3, 4, 5]}), 6, CompressionConfig(rounds=2, min_freq=2))
    assert [r.body for r in g.rules.collect()] == [[3, 4, 5]]


@pytest.mark.parametrize("config", [CompressionConfig(), CompressionConfig(n_slices=3, filter_mode="cascade"), CompressionConfig(budget_words=400, min_freq=3), CompressionConfig(filter_mode="none", min_freq=2)])
def test_both_plans_agree_and_lose_nothing(spark, config):
    rng = np.random.default_rng(3)
    lists = {v: sorted(set(rng.integers(0, 30, rng.integers(0, 14)).tolist())) for v in range(40)}
    lists = {v: x for v, x in lists.items() if x}
    frame = adj(spark, lists)
    got = []
    for physical in ("kernel", "relational"):
        g = rules.compress(frame, 60, replace(config, physical=physical))
        got.append((sorted(map(tuple, ((r.slice, r.vid, tuple(r.nbrs)) for r in g.rows.collect()))), sorted((r.slice, r.rid, r["round"], tuple(r.body), r.freq, r.replaced) for r in g.rules.collect())))
        assert {r.vid: r.nbrs for r in rules.decompress(g).collect()} == lists
    assert got[0] == got[1]


def test_same_rules_for_any_partitioning(spark):
    rng = np.random.default_rng(5)
    edges = spark.createDataFrame([(int(a), int(b)) for a, b in rng.integers(0, 25, (300, 2))], "src long, dst long").distinct()
    got = []
    for parts in (1, 4, 60):
        g = rules.compress(to_adj(edges.repartition(parts)), 25, CompressionConfig(min_freq=2, physical="relational"))
        got.append(sorted((r.rid, tuple(r.body), r.freq, r.replaced) for r in g.rules.collect()))
    assert got[0] == got[1] == got[2] and got[0]


def test_equal_bodies_of_slices_become_one(spark):
    lists = {v: [50, 51, 52, 53] for v in range(40)}
    g = rules.compress(adj(spark, lists), 54, CompressionConfig(n_slices=4))
    assert g.rules.count() > 1
    one = rules.dedup_bodies(g)
    assert one.rules.select("body").distinct().count() == one.rules.count()
    assert {r.vid: r.nbrs for r in rules.decompress(one).collect()} == lists


@pytest.mark.parametrize("physical", ["kernel", "relational"])
def test_empty_graph(spark, physical):
    g = rules.compress(adj(spark, {}), 5, CompressionConfig(physical=physical))
    assert g.rows.count() == g.rules.count() == rules.decompress(g).count() == 0


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(0, 9), max_size=12, unique=True).map(sorted), min_size=1, max_size=12), st.integers(2, 4))
def test_islands_are_a_scan_from_the_left(lists, min_freq):
    state = SliceState(np.arange(len(lists)), np.array([x for y in lists for x in y], np.int64), np.array([len(y) for y in lists]))
    at, number, a, b, freq = state.mine(min_freq)
    if not len(a):
        return
    pairs = {(int(x), int(y)): 100 + k for k, (x, y) in enumerate(zip(a, b))}
    state.rewrite(at, number, 100 + np.arange(len(a)))
    assert [x.tolist() for x in state.lists()] == [scan(y, pairs) for y in lists]
    replaced = sum(int((state.items == 100 + k).sum()) for k in range(len(a)))
    assert 2 * replaced >= freq.sum()


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(0, 7), max_size=8, unique=True).map(sorted), min_size=1, max_size=30))
def test_threshold_six_never_grows_a_graph(lists):
    before = sum(map(len, lists)) + len(lists)
    out, made = compress_one(0, np.arange(len(lists)), np.array([x for y in lists for x in y], np.int64), np.array([len(y) for y in lists]), 8, 1, CompressionConfig(min_freq=6, filter_mode="none"))
    assert sum(map(len, out)) + len(lists) + 3 * len(made) <= before


def test_bounds_and_gaps(spark):
    assert slicing.all_subset_words(20) == 10_485_740 and slicing.all_subset_words(30) == 16_106_127_330
    rows = adj(spark, {0: [1, 4, 5, 6], 1: [3]}).selectExpr("0 AS slice", "*")
    assert {r.vid: r.gaps for r in slicing.gap_totals(rows).collect()} == {0: 5, 1: 0}
    for r in slicing.explain_slices(rows, 10).collect():
        assert r.pairs <= r.bound


def test_budget_slices_fit(spark):
    frame = adj(spark, {v: list(range(100, 110)) for v in range(100)})
    got = slicing.slice_by_budget(frame, 200, 1500, stride=1).groupBy("slice").count().orderBy("slice").collect()
    assert sum(r["count"] for r in got) == 100 and len(got) > 1
    assert all(2**0.5 * r["count"] ** 0.5 * 200 + 10 * r["count"] <= 1500 for r in got)


def test_hubs_are_cut(spark):
    cut = slicing.split_hubs(adj(spark, {0: list(range(23)), 1: [5]}), 10).orderBy("vid", "seg").collect()
    assert [(r.vid, r.seg, len(r.nbrs)) for r in cut] == [(0, 0, 10), (0, 1, 10), (0, 2, 3), (1, 0, 1)]


def test_bad_lists_are_refused(spark):
    assert invalid_rows(adj(spark, {0: [1, 1], 1: [2, 1], 2: [1, 2], 3: [-1]})).count() == 3
    with pytest.raises(ValueError):
        validate_adj(adj(spark, {0: [2, 1]}))


def test_pair_counts_need_one_exchange(spark):
    plan = rules.pair_counts(adj(spark, SHARED).selectExpr("0 AS slice", "*"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "SinglePartition" not in plan


def test_budget_slices_are_not_compared_with_every_range(spark, capsys):
    adj = spark.createDataFrame([(v, [50]) for v in range(0, 40, 2)], "vid long, nbrs array<long>")
    cut = slicing.slice_by_budget(adj, 51, 150, stride=1)
    assert [r["slice"] for r in cut.orderBy("vid").collect()] == [v // 4 for v in range(0, 40, 2)]
    cut.explain()
    assert "NestedLoop" not in capsys.readouterr().out



def test_slice_without_rare_rules_expands_to_its_lists():
    """Flat arrays of one slice of two, with ids too wide to be packed into one number as well."""
    rng = np.random.default_rng(8)
    for wide in (0, 1 << 40):
        lists = [np.sort(rng.choice(14, rng.integers(5, 14), replace=False)) + wide for _ in range(40)]
        n, sizes = 30 + wide, np.array([len(x) for x in lists])
        m = compress_slice(1, np.arange(40), np.concatenate(lists), sizes, n, 2, CompressionConfig(min_freq=4))
        body = dict(zip(m.rid.tolist(), (r[2] for r in m.rules())))
        seen = Counter(int(x) for x in m.items if x >= n)
        assert len(body) > 3 and any(len(b) > 2 for b in body.values()) and all(seen[r] >= 4 for r in body)

        def opened(x):
            return [y for part in body[x] for y in opened(part)] if x in body else [x]

        assert [[y for x in items.tolist() for y in opened(x)] for items in m.lists()] == [x.tolist() for x in lists]

"""The serial baseline goes on until no pair is frequent."""

from __future__ import annotations

import random

from tightgraph import workloads
from tightgraph.baselines import engines


def test_serial_side_of_the_comparison_is_not_cut_short(spark):
    got = {r.method: r for r in workloads.QUERIES["w_serial_vs_progressive"](spark, "/root/testdata/sf0.001").collect()}
    assert got["serial"].passes == 8  # the graph has eight rules; a run of six passes leaves frequent pairs


def test_serial_rules_of_one_task_are_those_of_the_passes(spark):
    """The same lists and rules, ties and runs of one item included."""
    rng = random.Random(4)
    rows = [(v, sorted(rng.sample(range(9), rng.randrange(1, 9)))) for v in range(12)] + [(20, [3, 3, 3, 3, 3]), (21, [3, 3, 5, 3, 3, 5, 3, 3]), (22, [])]
    adj = spark.createDataFrame(rows, "vid long, nbrs array<long>")
    held, passes = (engines.serial_rules(adj, 30, 4, k) for k in (100, 0))
    for a, b, key in ((held.rules, passes.rules, "rid"), (held.rows.where("size(nbrs) > 0"), passes.rows.where("size(nbrs) > 0"), "vid")):
        assert [tuple(r) for r in a.orderBy(key).collect()] == [tuple(r) for r in b.orderBy(key).select(*a.columns).collect()]
    assert held.rules.count() == 3
    assert held.rows.count() == 15


def test_serial_side_of_the_comparison_ends_in_one_task(spark, monkeypatch):
    """At sf0.01 a pass for each rule over tables does not end within minutes."""
    monkeypatch.setattr(engines, "replace_pairs", None)
    got = {r.method: r for r in workloads.QUERIES["w_serial_vs_progressive"](spark, "/root/testdata/sf0.01").collect()}
    assert got["serial"].passes > 100

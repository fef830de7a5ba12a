"""Walks over graphs held as lists, and how large a graph may be for that."""

from __future__ import annotations

import itertools
import random

import numpy as np

from tightgraph.algos import applications as A
from tightgraph.algos.flow import Linked
from tightgraph.algos.walks import Held


def test_graphs_of_six_million_links_are_held(spark, monkeypatch):
    """Events at sixty times sf0.1 have 5,864,699 links; joined, their states fill the disk."""
    monkeypatch.setattr(A, "small_enough", lambda links, most: 5_864_699 <= most)
    monkeypatch.setattr(A, "_dependencies", None)
    edges = spark.createDataFrame([(k, k + 1) for k in range(4)], "src long, dst long")
    bc = {r["vid"]: r["bc"] for r in A.betweenness(Linked.of_edges(edges, 5)).collect()}
    assert bc == {1: 3.0, 2: 4.0, 3: 3.0, 4: 0.0}


def test_joined_blocks_of_sources_send_few_values(spark, monkeypatch):
    edges = spark.createDataFrame([(a, (a + k) % 12) for a in range(12) for k in (1, 5)], "src long, dst long")
    g = Linked.of_edges(edges, 12)
    want = {r["vid"]: r["bc"] for r in A.betweenness(g).collect()}
    seen, joined = [], A._dependencies
    monkeypatch.setattr(A, "_dependencies", lambda g, sources, depth: seen.append(sources.count()) or joined(g, sources, depth))
    monkeypatch.setattr(A, "MESSAGES", 6 * 24)
    got = {r["vid"]: r["bc"] for r in A.betweenness(g, held=0).collect()}
    assert len(seen) == 2 and sum(seen) == 12
    assert got.keys() == want.keys() and max(abs(got[v] - want[v]) for v in want) < 1e-9


def test_triangles_read_lists_of_items_alone():
    """Rules of two levels, in lists and not; the lists of vertices that nothing asks for are not valid."""
    rng = random.Random(3)
    edges = {(a, b) for a, b in itertools.combinations(range(14), 2) if rng.random() < 0.6}
    lists = {a: sorted(b for x, b in edges if x == a) for a in range(14)}
    rules = {20: [7, 9], 21: [20, 11], 22: [12, 13]}
    level = {20: 1, 21: 2, 22: 1}
    opened = {20: {7, 9}, 21: {7, 9, 11}, 22: {12, 13}}
    short = {}
    for a, items in lists.items():
        rest = set(items)
        short[a] = [r for r in (21, 20, 22) if opened[r] <= rest and not rest.difference_update(opened[r])]
        short[a] += sorted(rest)
    assert {21, 22} <= {x for items in short.values() for x in items}
    links = np.array([(a, x, 0) for a, items in short.items() for x in items] + [(r, x, level[r]) for r, body in rules.items() for x in body])
    ids, place = np.unique(links[:, :2], return_inverse=True)
    row, item = place.reshape(-1, 2).T
    g = Held.of(ids, row, item, links[:, 2])
    for a in range(14):
        want = sum((b, c) in edges for b, c in itertools.product(lists[a], repeat=2) if c in lists[a])
        assert g.triangles(np.searchsorted(ids, [a])) == want
    assert g.triangles(np.arange(13)) == sum((b, c) in edges and (a, c) in edges for a, b in edges for c in lists[b])
    assert "_laid" not in vars(g)


def test_sparse_lists_are_walked_too(spark, monkeypatch):
    """Questions of two items at a time were joined where walking over all links seemed dear."""
    monkeypatch.setattr(A, "descend", None)
    edges = spark.createDataFrame([(k, (k + d) % 300) for k in range(300) for d in (1, 2)], "src long, dst long")
    assert A.triangles(Linked.of_edges(A.orient_by_degree(edges), 300)) == 300

from __future__ import annotations

import itertools
from collections import deque

import numpy as np
import pytest

from tightgraph.algos import applications as A
from tightgraph.algos.flow import Linked, degrees, expand, has_edge, push, transpose
from tightgraph.baselines import codecs, engines
from tightgraph.functions import codes
from tightgraph.model import CompressionConfig, csr_offsets, to_adj
from tightgraph.operators import locality, rules
from tightgraph.operators.components import star_components
from tightgraph.operators.ids import dense_ids


@pytest.fixture(scope="module")
def graph(spark):
    """A directed graph with shared runs, its compressed form and its neighbour sets."""
    rng = np.random.default_rng(11)
    pairs = {(v, w) for v in range(14) for w in (15, 16, 17, 18) if rng.random() < 0.8} | {(int(a), int(b)) for a, b in rng.integers(0, 22, (60, 2)) if a != b}
    edges = spark.createDataFrame(sorted(pairs), "src long, dst long")
    g = rules.compress(to_adj(edges), 22, CompressionConfig(min_freq=3))
    assert g.rules.count()
    out = {}
    for a, b in pairs:
        out.setdefault(a, set()).add(b)
    return edges, Linked.of_rules(g), Linked.of_edges(edges, 22), out


def values(frame):
    return {r[0]: r[1] for r in frame.collect()}


def close(a, b):
    return a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)


def test_push_and_expand(graph):
    edges, small, plain, out = graph
    assert small.size() < plain.size()
    assert {tuple(r) for r in expand(small).collect()} == {tuple(r) for r in edges.collect()}
    assert values(degrees(small)) == {v: len(x) for v, x in out.items()}
    back = transpose(small)
    ones = small.vertices().selectExpr("vid AS row", "1 AS value")
    assert values(push(back, ones)) == {v: len(x) for v, x in out.items()}


def test_pagerank(graph):
    _, small, plain, out = graph
    touched = sorted(set(out) | {w for x in out.values() for w in x})
    for how in ("ignore", "spread"):
        rank = dict.fromkeys(touched, 1 / len(touched))
        for _ in range(3):
            lost = sum(r for v, r in rank.items() if v not in out) / len(touched) if how == "spread" else 0
            fresh = dict.fromkeys(touched, 0.15 / len(touched) + 0.85 * lost)
            for v, x in out.items():
                for w in x:
                    fresh[w] += 0.85 * rank[v] / len(x)
            rank = fresh
        assert close(values(A.pagerank(small, 3, dangling=how)), rank)
    assert close(values(A.pagerank(small, 2)), values(A.pagerank(plain, 2)))


def walk(out, source):
    dist, todo = {source: 0}, deque([source])
    while todo:
        v = todo.popleft()
        for w in out.get(v, ()):
            if w not in dist:
                dist[w] = dist[v] + 1
                todo.append(w)
    return dist


def test_distances(graph, spark):
    _, small, _, out = graph
    assert values(A.bfs(small, [0])) == walk(out, 0)
    weights = {v: 1 + v % 4 for v in range(22)}
    best = {0: 0.0}
    for _ in range(30):
        for v, x in out.items():
            for w in x:
                if v in best and best[v] + weights[w] < best.get(w, 1e9):
                    best[w] = best[v] + weights[w]
    frame = spark.createDataFrame([(v, float(w)) for v, w in weights.items()], "vid long, w double")
    assert values(A.sssp(small, 0, frame)) == best
    with pytest.raises(ValueError):
        A.sssp(small, 0, frame.withColumnRenamed("w", "weight"))


def test_components(graph):
    _, small, _, out = graph
    both = {}
    for v, x in out.items():
        for w in x:
            both.setdefault(v, set()).add(w)
            both.setdefault(w, set()).add(v)
    expect = {v: min(walk(both, v)) for v in both}
    assert values(A.connected_components(small)) == expect == values(A.connected_components(small, "minlabel"))


def test_betweenness_by_held_graph_equals_the_joined_form(spark, graph):
    _, compressed, plain, _ = graph
    rows = lambda df: sorted((r["vid"], round(r["bc"], 9)) for r in df.collect())
    want = rows(A.betweenness(plain, held=0))
    assert rows(A.betweenness(plain)) == want == rows(A.betweenness(compressed))
    some = rows(A.betweenness(plain, [3, 5, 99], held=0))
    assert some == rows(A.betweenness(compressed, [3, 5, 99]))


def test_held_walks_sum_over_several_groups_of_sources(spark, monkeypatch):
    from tightgraph.algos import walks

    edges = spark.createDataFrame([(a, (a + k) % 40) for a in range(40) for k in (1, 7, 11)], "src long, dst long")
    g = Linked.of_edges(edges, 40)
    want = {r["vid"]: r["bc"] for r in A.betweenness(g, held=0).collect()}
    monkeypatch.setattr(walks, "GATHERED", 360)
    got = {r["vid"]: r["bc"] for r in A.betweenness(g).collect()}
    assert got.keys() == want.keys() and max(abs(got[v] - want[v]) for v in want) < 1e-9


def test_betweenness_of_a_path(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(4)] + [(k + 1, k) for k in range(4)], "src long, dst long")
    bc = values(A.betweenness(Linked.of_edges(edges, 5), list(range(5))))
    assert values(A.betweenness(Linked.of_edges(edges, 5))) == bc == values(A.betweenness(Linked.of_edges(edges, 5), block=2))
    assert bc[2] / 2 == 4 and bc[0] == 0


def test_triangles(graph, spark):
    edges, _, _, out = graph
    near = {}
    for v, x in out.items():
        for w in x:
            near.setdefault(v, set()).add(w)
            near.setdefault(w, set()).add(v)
    expect = sum(1 for a, b, c in itertools.combinations(sorted(near), 3) if b in near[a] and c in near[a] and c in near[b])
    oriented = A.orient_by_degree(edges)
    g = rules.compress(to_adj(oriented), 22, CompressionConfig(min_freq=2))
    assert A.triangles(Linked.of_rules(g)) == expect > 0
    full = spark.createDataFrame(list(itertools.permutations(range(5), 2)), "src long, dst long")
    assert A.triangles(Linked.of_edges(A.orient_by_degree(full), 5)) == 10


def test_asked_edges(graph, spark):
    _, small, _, out = graph
    asked = spark.createDataFrame([(a, b) for a in range(5) for b in range(22)], "src long, dst long")
    assert all(r.found == (r.dst in out.get(r.src, ())) for r in has_edge(small, asked).collect())


@pytest.mark.parametrize("local", [True, False])
def test_breadth_first_numbers(spark, local):
    edges = [(0, 2), (0, 1), (1, 4), (2, 3), (7, 8), (6, 8)]
    from tightgraph.model import RULES, CompressedGraph

    g = CompressedGraph(9, to_adj(spark.createDataFrame(edges, "src long, dst long")).selectExpr("0 AS slice", "*"), spark.createDataFrame([], RULES))
    assert values(locality.bfs_order(g, local)) == {0: 0, 1: 1, 2: 2, 4: 3, 3: 4, 6: 5, 8: 6, 7: 7}


def test_components_of_paths_loops_and_nulls(spark):
    rows = [(k, k + 1) for k in range(0, 60)] + [(100, 100), (None, 3), (200, 150)]
    got = values(star_components(spark.createDataFrame(rows, "src long, dst long")))
    assert got == {**{k: 0 for k in range(61)}, 100: 100, 200: 150, 150: 150}


def test_dense_ids(spark):
    frame = spark.createDataFrame([(x,) for x in "qwertyuiopasdf"], "w string").repartition(5)
    assert values(dense_ids(frame, ["w"], "k", 10, partitions=4).select("w", "k")) == {w: 10 + k for k, w in enumerate(sorted("qwertyuiopasdf"))}


def test_codes(spark):
    from pyspark.sql import functions as F

    x = spark.createDataFrame([(v,) for v in (1, 2, 127, 128, 16383, 16384)], "x long")
    got = x.select("x", codes.varint_len(F.col("x")), codes.gamma_bits(F.col("x")), codes.delta_bits(F.col("x"))).orderBy("x").collect()
    assert [r[1] for r in got] == [1, 1, 1, 2, 2, 3]
    assert [r[2] for r in got] == [1, 3, 13, 15, 27, 29]
    assert [r[3] for r in got][:2] == [1, 4]
    lists = {5: [0, 3, 9, 1000, 2**40], 9: [9], 7: []}
    for v, items in lists.items():
        assert codes.decode_list(v, codes.encode_list(v, np.array(items, np.int64))).tolist() == items
    frame = spark.createDataFrame(list(lists.items()), "vid long, nbrs array<long>")
    assert {r.vid: r.nbrs for r in codes.decode_rows(codes.encode_rows(frame)).collect()} == lists
    gaps = frame.select(codes.delta_decode(codes.delta_encode(F.col("nbrs"))).alias("x"), "nbrs")
    assert all(r.x == r.nbrs for r in gaps.collect())
    assert codes.huffman_lengths({1: 5, 2: 2, 3: 1, 4: 1}) == {1: 1, 2: 2, 3: 3, 4: 3}


def test_offsets(spark):
    frame = spark.createDataFrame([(v, list(range(v % 4))) for v in range(50)], "vid long, nbrs array<long>")
    at = 0
    for r in csr_offsets(frame, stride=8).orderBy("vid").collect():
        assert r.offset == at
        at += r.degree


def test_reference_codec_copies_equal_lists(spark):
    frame = spark.createDataFrame([(v, [50, 61, 75, 90]) for v in range(6)], "vid long, nbrs array<long>")
    got = codecs.reference_coded(frame).orderBy("vid").collect()
    assert got[0].ref == 0 and got[1].ref > 0 and got[1].bits < got[0].bits
    assert codecs.lzw_bits(b"abab") == 27


def test_serial_rules_lose_nothing(spark):
    lists = {v: [1, 2, 3, 4] for v in range(6)}
    g = engines.serial_rules(spark.createDataFrame([(v, x) for v, x in lists.items()], "vid long, nbrs array<long>"), 10)
    assert [(r.rid, r.body, r.replaced) for r in g.rules.orderBy("rid").collect()][0] == (10, [1, 2], 6)
    assert {r.vid: r.nbrs for r in rules.decompress(g).collect()} == lists


def test_triangles_of_dense_lists_ask_no_questions(spark, monkeypatch):
    every = spark.createDataFrame(list(itertools.combinations(range(40), 2)), "src long, dst long")
    oriented = A.orient_by_degree(every)
    assert A.triangles(Linked.of_edges(oriented, 40), held=0) == 9880
    monkeypatch.setattr(A, "descend", None)
    assert A.triangles(Linked.of_edges(oriented, 40)) == 9880
    assert A.triangles(Linked.of_rules(rules.compress(to_adj(oriented), 40))) == 9880


def test_held_walks_leave_out_what_sources_do_not_reach():
    """Vertices 0 to 3 and 10 to 12 are apart; rule 20 stands for 2 and 3."""
    from tightgraph.algos.walks import Held

    links = np.array([(0, 1, 0), (1, 20, 0), (3, 0, 0), (10, 11, 0), (11, 12, 0), (20, 2, 1), (20, 3, 1)])
    ids, place = np.unique(links[:, :2], return_inverse=True)
    g = Held.of(ids, *place.reshape(-1, 2).T, links[:, 2])
    for start, steps, want in ((0, 9, [0, 1, 2, 3, 20]), (0, 1, [0, 1]), (10, 9, [10, 11, 12]), (12, 9, [12])):
        part, places = g.around(np.searchsorted(ids, [start]), steps)
        assert part.ids.tolist() == ids[places].tolist() == want
        whole, some = g.dependencies(np.searchsorted(ids, [start]), steps)
        assert (whole[places] == part.dependencies(np.searchsorted(part.ids, [start]), steps)[0]).all()
        assert set(np.flatnonzero(some)) <= set(places)

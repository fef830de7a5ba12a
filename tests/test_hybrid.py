from __future__ import annotations

import numpy as np
import pytest

from tightgraph.algos import applications as A
from tightgraph.algos.flow import Linked
from tightgraph.functions import codes
from tightgraph.hybrid import Hybrid, decode_lists, encode_lists
from tightgraph.model import CompressionConfig, to_adj

CONFIG = CompressionConfig(min_freq=3)


@pytest.fixture(scope="module")
def edges(spark):
    rng = np.random.default_rng(11)
    pairs = {(v, w) for v in range(14) for w in (15, 16, 17, 18) if rng.random() < 0.8} | {(int(a), int(b)) for a, b in rng.integers(0, 22, (60, 2)) if a != b}
    return spark.createDataFrame(sorted(pairs), "src long, dst long").cache()


def ranks(df):
    return {r["vid"]: r["rank"] for r in df.collect()}


def rows(frame):
    return sorted(tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in frame.collect())


def test_lists_of_bytes():
    rng = np.random.default_rng(2)
    lists = [np.unique(rng.integers(0, 1 << int(rng.integers(1, 50)), int(rng.integers(0, 9)))) for _ in range(300)]
    own, sizes = rng.integers(0, 1 << 40, 300), np.array([len(x) for x in lists])
    raw = encode_lists(own, sizes, np.concatenate(lists))
    assert raw == [codes.encode_list(v, x) for v, x in zip(own, lists)]
    got = decode_lists(own, raw)
    assert (got[0] == sizes).all() and (got[1] == np.concatenate(lists)).all()
    assert encode_lists(own[:2], np.zeros(2, int), np.zeros(0, int)) == [b"", b""] and len(decode_lists(own[:2], [b"", b""])[1]) == 0


@pytest.mark.parametrize("stages", [("bytes",), ("order", "bytes"), ("rules", "bytes"), ("rules", "order", "bytes")])
def test_coded_graph_computes_like_the_plain_one(spark, edges, stages, tmp_path):
    plain = Linked.of_edges(edges, 30)
    built = Hybrid.build(to_adj(edges), 30, CONFIG, stages)
    assert (built.links.rounds > 0) == ("rules" in stages)
    built.save(f"file://{tmp_path}/g")
    g = Hybrid.load(spark, f"file://{tmp_path}/g")
    assert g.stages == stages and rows(g.edges()) == rows(edges)
    assert ranks(g.pagerank(2)) == pytest.approx(ranks(A.pagerank(plain, 2)), rel=0, abs=1e-12)
    if stages != ("rules", "order", "bytes"):
        return
    assert rows(g.components()) == rows(A.connected_components(plain))
    assert rows(g.bfs([0, 29])) == rows(A.bfs(plain, [0, 29]))
    weights = plain.vertices().selectExpr("vid", "CAST(1 + vid % 3 AS DOUBLE) AS w")
    assert rows(g.sssp(3, weights)) == rows(A.sssp(plain, 3, weights))
    assert rows(g.betweenness([0, 5])) == rows(A.betweenness(plain, [0, 5]))
    g.links.close()


def test_triangles_and_an_empty_graph(spark, edges):
    oriented = A.orient_by_degree(edges)
    assert Hybrid.build(to_adj(oriented), 22, CONFIG).triangles() == A.triangles(Linked.of_edges(oriented, 22)) > 0
    empty = Hybrid.build(to_adj(edges.where("false")), 22, CONFIG)
    assert empty.edges().count() == empty.pagerank(2).count() == empty.components().count() == 0 and rows(empty.bfs([4])) == [(4, 0)]


def test_stages_are_known(edges):
    with pytest.raises(ValueError, match="stages"):
        Hybrid.build(to_adj(edges), 22, stages=("rules",))

from __future__ import annotations

import numpy as np

from tightgraph import store
from tightgraph.api import Graph
from tightgraph.model import CompressionConfig, to_adj
from tightgraph.sources.graphs import BUILDERS, vec_knn


def test_build_compress_store_compute(spark, tmp_path):
    rng = np.random.default_rng(2)
    edges = spark.createDataFrame(sorted({(int(a), int(b)) for a, b in rng.integers(0, 30, (400, 2)) if a != b}), "src long, dst long")
    plain = Graph.from_edges(edges)
    small = plain.compress(CompressionConfig(n_slices=2, min_freq=2))
    small.save(f"{tmp_path}/g")
    again = Graph.load(spark, f"{tmp_path}/g")
    assert again.compressed.config == small.compressed.config
    assert {tuple(r) for r in again.edges.collect()} == {tuple(r) for r in edges.collect()}
    assert plain.triangles() == again.triangles() > 0
    same = lambda a, b: {r[0]: round(r[1], 9) for r in a.collect()} == {r[0]: round(r[1], 9) for r in b.collect()}
    assert same(plain.pagerank(iterations=2), again.pagerank(iterations=2)) and same(plain.degrees(), again.degrees())
    assert again.stats()["edges"] == edges.count() and again.renumbered("auto").count() >= 30
    one = store.load(spark, f"{tmp_path}/g", slices=[1])
    assert {r.slice for r in one.rows.collect()} == {1}
    store.save_encoded(plain.adj, f"{tmp_path}/e")
    assert store.load_encoded(spark, f"{tmp_path}/e").exceptAll(plain.adj).isEmpty()


def test_nearest_vectors_by_blocks(spark):
    edges, n = vec_knn(spark, "/root/testdata/sf0.001", k=3, block=100)
    whole, _ = vec_knn(spark, "/root/testdata/sf0.001", k=3)
    assert {tuple(r) for r in edges.collect()} == {tuple(r) for r in whole.collect()} and edges.count() == 3 * n


def test_builders_give_valid_lists(spark):
    from tightgraph.model import validate_adj

    for name in ("part_supp", "page_link", "hierarchy", "bench_doc"):
        edges, n = BUILDERS[name](spark, "/root/testdata/sf0.001")
        validate_adj(to_adj(edges))
        assert edges.where(f"src >= {n} OR dst >= {n} OR src < 0").isEmpty()

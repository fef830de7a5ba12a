"""The block form of rules and order against the forms that it stands for."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from tightgraph import measures
from tightgraph.functions import codes
from tightgraph.model import CompressedGraph, CompressionConfig, to_adj, to_edges
from tightgraph.operators import blocks, locality, rules
from tightgraph.plans import planner
from tightgraph.sources import graphs

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return sorted(map(repr, map(tuple, df.collect())))


@pytest.fixture
def small(monkeypatch):
    """Blocks and buckets of a few keys, so that every list meets others of its kind across blocks."""
    monkeypatch.setattr(blocks, "BLOCK_ITEMS", 300)
    monkeypatch.setattr(blocks, "BUCKET_KEYS", 500)


@pytest.fixture(scope="module")
def doc_word(spark):
    adj, n = graphs.doc_word_lists(spark, SF)
    return adj.localCheckpoint(), n


@pytest.mark.parametrize("mode", ["single", "none"])
@pytest.mark.parametrize("rounds", [0, 3])
def test_blocks_give_the_rules_and_lists_of_one_task(spark, small, doc_word, mode, rounds):
    adj, n = doc_word
    made = [rules.compress(adj.repartition(5), n, CompressionConfig(filter_mode=mode, rounds=rounds, physical=p)) for p in ("kernel", "blocks")]
    assert rows_of(made[0].rows.select("slice", "vid", "nbrs")) == rows_of(made[1].rows.select("slice", "vid", "nbrs"))
    assert rows_of(made[0].rules) == rows_of(made[1].rules)


def test_one_slice_beyond_a_task_takes_blocks_and_not_joined_rows(spark, small, doc_word, monkeypatch):
    adj, n = doc_word
    want = rules.compress(adj, n)
    monkeypatch.setattr(planner, "KERNEL_ITEMS", 1000)
    monkeypatch.setattr(rules, "mine_rounds", lambda *a: pytest.fail("a row for each item"))
    got = rules.compress(adj, n)
    assert rows_of(want.rows) == rows_of(got.rows) and rows_of(want.rules) == rows_of(got.rules)


def test_more_rules_than_tasks_hold_take_the_relational_form(spark, doc_word, monkeypatch):
    adj, n = doc_word
    adj = adj.where("vid < 40").localCheckpoint()
    want = rules.compress(adj, n)
    monkeypatch.setattr(planner, "KERNEL_ITEMS", 100)
    monkeypatch.setattr(blocks, "MOST_RULES", 3)
    got = rules.compress(adj, n)
    assert rows_of(want.rows) == rows_of(got.rows) and rows_of(want.rules) == rows_of(got.rules)


def test_order_over_blocks_is_that_of_a_queue(spark, small, doc_word, monkeypatch):
    """Several components, rules that hold rules, and a component that the first walk does not reach."""
    adj, n = doc_word
    g = rules.compress(adj, n)
    pairs = [(7, 1), (7, 3), (2, 9), (9, 4), (5, 6), (5, 8), (11, 10)]
    lone = CompressedGraph(12, to_adj(spark.createDataFrame(pairs, "src long, dst long")).selectExpr("0 as slice", "vid", "nbrs"), g.rules.limit(0))
    for graph in (g, lone):
        want, gap = locality.bfs_order(graph, local=True), locality.apply_perm(locality.all_rows(graph), locality.bfs_order(graph, local=True))
        with monkeypatch.context() as m:
            m.setattr(locality, "LOCAL_LINKS", 4)
            got = locality.bfs_order(graph)
            assert rows_of(want) == rows_of(got)
        with monkeypatch.context() as m:
            m.setattr(locality, "HELD_IDS", 0)
            joined = locality.apply_perm(locality.all_rows(graph), want)
        assert rows_of(joined) == rows_of(gap)


def test_permuted_lists_lose_what_has_no_new_id(spark):
    adj = spark.createDataFrame([(0, [1, 2, 9]), (1, [3]), (2, [9]), (30, [0])], "vid long, nbrs array<long>")
    got = blocks.permuted(adj, np.array([0, 1, 2, 3]), np.array([3, 2, 1, 0]), 3)
    assert sorted(map(tuple, got.collect())) == [(2, [0]), (3, [1, 2])]


def test_lists_of_texts_are_those_of_edges_and_sql(spark, tmp_path, monkeypatch):
    """Texts in no order of ids, null, empty, without a letter, and with letters that lower-case to plain ones."""
    texts = [(9, "the cat; The dog"), (2, "dogKelvin İstanbul"), (5, None), (4, ""), (7, "1 2 3"), (1, "a cat a-b B"), (3, "9dog zebra\nthe")]
    con = duckdb.connect()
    con.sql("CREATE TABLE t (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO t VALUES (?, ?)", texts)
    con.sql(f"COPY t TO '{tmp_path}/documents.parquet'")
    monkeypatch.setattr(graphs, "TEXT_BYTES", 40)
    for folder in (str(tmp_path), SF):
        edges, n = graphs.doc_word(spark, folder)
        adj, m = graphs.doc_word_lists(spark, folder)
        assert n == m and rows_of(to_edges(adj)) == rows_of(edges) and rows_of(adj) == rows_of(to_adj(edges))
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    assert sorted(con.sql(graphs.SQL["doc_word"][0]).fetchall()) == sorted(map(tuple, to_edges(adj).collect()))


def test_ids_that_repeat_leave_lists_to_edges(spark, tmp_path):
    duckdb.sql(f"COPY (SELECT i // 2 AS doc_id, 'word' || i AS text FROM range(6) t(i)) TO '{tmp_path}/documents.parquet'")
    assert graphs.doc_word_lists(spark, str(tmp_path)) is None


@pytest.mark.parametrize("first", ["skip", "source"])
def test_gaps_and_bytes_of_arrays_are_those_of_columns(spark, first):
    """Lists out of order, with a repeated item, with large, negative and no items."""
    lists = [(5, [9, 2, 4]), (0, [7]), (1, []), (2, [3, 3, 8]), (3, [1 << 40, 1, 130]), (4, [-5, 200]), (6, None), (300, [1, 2, 20_000, 3_000_000])]
    adj = spark.createDataFrame(lists, "vid long, nbrs array<long>")
    nbrs = F.array_sort("nbrs")
    gaps = F.zip_with(F.slice(nbrs, 2, 9), F.slice(nbrs, 1, F.greatest(F.size(nbrs) - 1, F.lit(0))), lambda b, a: F.log2(b - a))
    own = F.aggregate(gaps, F.lit(0.0), lambda acc, x: acc + x)
    if first == "source":
        own = own + F.coalesce(F.log2(F.abs(F.get(nbrs, 0) - F.col("vid")) + 1), F.lit(0.0))
    want = adj.agg(F.sum(own)).first()[0]
    assert locality.log_gap(adj, first).first()[0] == pytest.approx(want, rel=1e-14)
    coded = F.aggregate(F.transform(codes.gap_values(F.col("vid"), nbrs), codes.varint_len), F.lit(0).cast("long"), lambda acc, x: acc + x)
    assert tuple(measures.varint_payload(adj).first()) == (adj.agg(F.sum(coded)).first()[0], len(lists))
    none = adj.limit(0)
    assert locality.log_gap(none, first).first()[0] == 0.0 and tuple(measures.varint_payload(none).first()) == (0, 0)

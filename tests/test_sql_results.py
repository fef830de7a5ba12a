"""Queries whose SQL differed from them on larger tables, on made tables that show it."""

from __future__ import annotations

import duckdb
import pytest

from tightgraph import workloads
from tightgraph.baselines import codecs


@pytest.fixture(scope="module")
def chain(tmp_path_factory):
    """Pages of which each shares one link with the next, so that page 0 reaches the last in 24 steps."""
    folder = tmp_path_factory.mktemp("chain")
    rows = "SELECT i AS page_id, 'http://h' || i AS url, 'href=\"l' || (100 + i) || '\" href=\"l' || (101 + i) || '\"' AS html FROM range(13) t(i)"
    duckdb.sql(f"COPY ({rows}) TO '{folder}/pages.parquet'")
    return str(folder)


@pytest.mark.parametrize("form", ["hybrid", "compressed", "rules", "coded", "raw"])
def test_distances_equal_sql_where_paths_are_long(spark, chain, form):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{chain}/pages.parquet'")
    want = con.sql(workloads.ORACLE_SQL[f"w_sssp_{form}"]).fetchall()
    got = workloads.QUERIES[f"w_sssp_{form}"](spark, chain).collect()
    assert sorted(map(tuple, got)) == sorted(want)


@pytest.mark.parametrize("form", ["hybrid", "compressed", "rules", "coded", "raw"])
def test_distances_equal_sql_where_page_ids_have_gaps(spark, tmp_path, form):
    """Page ids beyond the number of pages and links, as in tables repeated with shifted keys; some are what rules would be called."""
    links = " || ".join(f"'href=\"{x}' || i % 2 || '\"'" for x in "abc")
    rows = f"SELECT CASE WHEN i < 50 THEN i ELSE i + 165 END AS page_id, 'http://h' AS url, {links} || CASE WHEN i < 2 THEN 'href=\"d\"' ELSE '' END AS html FROM range(210) t(i)"
    duckdb.sql(f"COPY ({rows}) TO '{tmp_path}/pages.parquet'")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet'")
    want = con.sql(workloads.ORACLE_SQL[f"w_sssp_{form}"]).fetchall()
    got = workloads.QUERIES[f"w_sssp_{form}"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == sorted(want)


@pytest.mark.parametrize("form", ["hybrid", "compressed", "raw"])
def test_betweenness_equals_sql_where_paths_are_long(spark, tmp_path, form):
    """Users in a ring with a short cut; the SQL walks four steps."""
    rows = "SELECT i AS event_id, TIMESTAMP '2024-01-01' + INTERVAL (i) MINUTE AS ts, (CASE WHEN i < 24 THEN i % 12 ELSE 3 * i % 12 END)::BIGINT AS user_id FROM range(32) t(i)"
    duckdb.sql(f"COPY ({rows}) TO '{tmp_path}/events.parquet'")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = con.sql(workloads.ORACLE_SQL[f"w_bc_{form}"]).fetchall()
    got = workloads.QUERIES[f"w_bc_{form}"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == sorted(want)


def test_overlap_with_the_list_before_crosses_ranges(spark):
    lists = {0: [7, 8], 4095: [7, 9], 4096: [7, 9, 10], 20_000: [9, 10], 20_001: [1], 70_000: [1, 2]}
    adj = spark.createDataFrame(sorted(lists.items()), "vid long, nbrs array<long>")
    got = {r["vid"]: r["shared"] for r in codecs.window_one_overlap(adj).collect()}
    assert got == {0: 0, 4095: 1, 4096: 2, 20_000: 2, 20_001: 0, 70_000: 1}


@pytest.mark.parametrize("name", ["w_subset_bound", "w_pair_bound"])
def test_bounds_are_those_of_the_given_tables(spark, chain, name):
    """Other pages and events give other rows, and all equal the SQL."""
    duckdb.sql(f"COPY (SELECT i AS event_id, TIMESTAMP '2024-01-01' + INTERVAL (i) MINUTE AS ts, (i * i) % 7 AS user_id FROM range(60) t(i)) TO '{chain}/events.parquet'")
    found = []
    for folder in (chain, "/root/testdata/sf0.001"):
        con = duckdb.connect()
        for t in ("pages", "events"):
            con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
        want = con.sql(workloads.ORACLE_SQL[name])
        got = workloads.QUERIES[name](spark, folder).select(*want.columns)
        found.append(sorted(map(tuple, got.collect())))
        assert found[-1] == sorted(want.fetchall())
    assert found[0] != found[1]

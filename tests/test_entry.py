from __future__ import annotations

import duckdb
import pytest

import __spark_entry__ as entry
from tightgraph import workloads

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["gr_part_supp_stats", "w_replace_r1", "w_rounds_3_supp_supp", "w_filter_rules_part_supp", "w_roundtrip_part_supp", "w_codes", "w_pr_compressed", "w_tri_compressed", "op_join_asof", "op_join_interval", "op_udtf", "op_datasource", "st_stateful_pairs"]


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, db, name):
    got = workloads.QUERIES[name](spark, SF)
    want = db.sql(workloads.ORACLE_SQL[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    ours = sorted(repr(tuple(round(v, 4) if isinstance(v, float) else v for v in (r[c] for c in columns))) for r in got.collect())
    place = [want.columns.index(c) for c in columns]
    theirs = sorted(repr(tuple(round(v, 4) if isinstance(v, float) else v for v in (row[k] for k in place))) for row in want.fetchall())
    assert ours == theirs


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())

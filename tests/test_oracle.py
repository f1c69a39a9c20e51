"""Registered queries against their DuckDB texts on the smallest scale."""

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["nodes_pages", "nodes_conv", "nodes_geo", "nodes_sessions", "pointers_pages", "mine_occ_full_pages", "mine_doc_full_conv", "mine_doc_full_orders", "any_position_conv", "maximal_pages", "sibling_visits", "profile_pages", "json_nodes", "html_udtf", "sessions_windows", "stream_doc_patterns", "stream_state", "labels_cube", "ancestor_pairs", "xml_nodes", "match_many_pages", "optimized_patterns", "mine_occ_split_pages", "giant_document", "listing_pages", "attribute_labels", "wide_document_counts", "mine_labels_pages"]


def rows(df):
    cols = sorted(df.columns)
    show = lambda v: "~" if pd.isna(v) else f"{float(v):.9g}" if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)
    return cols, sorted(tuple(show(v) for v in r) for r in df[cols].itertuples(index=False, name=None))


@pytest.fixture(scope="module")
def duck():
    if not os.path.isdir(SF):
        pytest.skip("no test data")
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, duck, name):
    assert rows(entry.queries()[name](spark, SF).toPandas()) == rows(duck.sql(entry.oracle_sql()[name]).df())


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_catalan_numbers_of_a_given_table(spark, tmp_path):
    lines = [(1,)] * 2 + [(2,)] * 2 + [(3,)] * 35 + [(4,)] * 36 + [(None,)] * 5
    spark.createDataFrame(lines, "l_orderkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    got = entry.queries()["catalan_numbers"](spark, str(tmp_path))
    want = [(3, 2, 2), (36, 1, 3116285494907301262), (37, 1, None)]
    assert sorted(map(tuple, got.collect())) == want
    c = duckdb.connect()
    c.sql(f"create view lineitem as select * from '{tmp_path}/lineitem.parquet/*.parquet'")
    assert sorted(c.sql(entry.oracle_sql()["catalan_numbers"]).fetchall()) == want

"""Registered queries against their SQL."""

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(df):
    df = df[sorted(df.columns)].copy()
    for c in df.columns:
        df[c] = df[c].map(lambda x: "null" if x is None or x is pd.NaT or x != x else f"{x:.9g}" if isinstance(x, float) else str(x))
    return sorted(map(tuple, df.itertuples(index=False)))


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["canon_edges", "forward_degrees", "asof_rank", "range_start_lookup", "order_theta", "bucket_probs", "sample_k3_static", "growth_prob", "n4_types_copart_r", "types_cube", "stream_degrees"])
def test_query_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    assert plain(entry.queries()[name](spark, sf_dir).toPandas()) == plain(con.sql(entry.oracle_sql()[name]).df())


def test_entry(spark):
    assert entry.entry(spark).first()["bad"] == 0

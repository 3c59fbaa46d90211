"""Filters that a query sizes by the keys of its table."""

import duckdb
from conftest import SMALL

from setlens import catalogue
from setlens.operators import bloom
from setlens.plans.graph_queries import BLOOM_BITS, BLOOM_SETS


def test_code_answers_size_their_filters_by_the_table(spark, tmp_path):
    copies, orders = 30, f"read_parquet('{SMALL}/orders.parquet')"
    con = duckdb.connect()
    con.execute(f"COPY (SELECT o.* REPLACE (o_orderkey + i * 1000000 AS o_orderkey) FROM {orders} o, range({copies}) t(i)) TO '{tmp_path}/orders.parquet'")
    con.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{tmp_path}/orders.parquet')")
    (keys,) = con.execute("SELECT count(DISTINCT o_orderkey) FROM orders").fetchone()
    told = con.execute(catalogue.ORACLES["bloom_code_answers"])
    names = [c[0] for c in told.description]
    rows = catalogue.QUERIES["bloom_code_answers"](spark, str(tmp_path)).select(*names).collect()
    assert sorted(map(str, map(tuple, rows))) == sorted(map(str, told.fetchall()))
    wrong = sum(not r["correct"] for r in rows)
    # half of the filters of a key say no; filters of one size for all tables are full here
    assert len(rows) == keys == 1500 * copies and 0 < wrong < keys / 50


def test_code_shapes_in_sql_are_those_of_the_code():
    for keys in (0, 1, 2, 7, 1500, 15_000, 9_000_000, 123_456_789):
        for sets, per_key in ((BLOOM_SETS, BLOOM_BITS), (2, 5.5), (5, 9.0)):
            told = duckdb.execute(f"SELECT {bloom.sql_code_shape('m', sets, per_key)} FROM (SELECT CAST({keys} AS BIGINT) AS m) t").fetchone()
            assert told == bloom.shape("code", keys, sets, per_key)

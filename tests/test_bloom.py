"""Bloom baselines: filters of a stated size over any table, by copy and by join alike."""

import os

import duckdb
import pytest
from conftest import SMALL

from setlens import catalogue
from setlens.operators import bloom
from setlens.sources.tables import synthetic_keys

METHODS = ("set", "code", "offset")


@pytest.mark.parametrize("method", METHODS)
def test_copies_and_joins_answer_alike(spark, method):
    keyed = synthetic_keys(spark, 1200, 8)
    one, two = (bloom.answers(keyed, method, 1200, 8, 9.0, copy=c) for c in (bloom.COPY_BYTES, 0))
    assert "MapInArrow" in one._jdf.queryExecution().executedPlan().toString() and "MapInArrow" not in two._jdf.queryExecution().executedPlan().toString()
    rows = sorted(one.collect())
    assert rows == sorted(two.collect()) and 0 < sum(not r["correct"] for r in rows) < 1200
    told = bloom.packed(keyed, method, 1200, 8, 9.0).select("filter", "data").collect()
    assert sum(int.from_bytes(r["data"], "little").bit_count() for r in told) == bloom.bits(keyed, method, 1200, 8, 9.0).count()


@pytest.mark.parametrize("name", [f"bloom_{m}_{what}" for m in METHODS for what in ("bits", "answers")])
def test_queries_agree_with_sql_on_a_table_of_another_size(spark, name):
    # SQL states filters for 15,000 keys; this table has 1,500
    con = duckdb.connect()
    for f in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SMALL}/{f}')")
    mine = catalogue.QUERIES[name](spark, SMALL)
    told = con.execute(catalogue.ORACLES[name])
    names = [c[0] for c in told.description]
    assert sorted(map(str, map(tuple, mine.select(*names).collect()))) == sorted(map(str, told.fetchall()))


@pytest.mark.parametrize("block, stripe", ((bloom.BLOCK, bloom.STRIPE), (64, 1 << 10)))
def test_counts_of_errors_are_those_of_the_answers(spark, monkeypatch, block, stripe):
    monkeypatch.setattr(bloom, "BLOCK", block)
    monkeypatch.setattr(bloom, "STRIPE", stripe)
    keyed = synthetic_keys(spark, 1500, 8)
    hashed = keyed.select(bloom.hashing.base(keyed["key"], "0").cast("int").alias("a"), bloom.hashing.base(keyed["key"], "1").cast("int").alias("b"), "set_id").repartition(3)
    shapes = [(method, sets, 4.0) for sets in (8, 2) for method in METHODS]
    want = []
    for method, sets, per_key in shapes:
        mine = keyed.selectExpr("key", f"set_id % {sets} AS set_id")
        want.append(bloom.answers(mine, method, 1500, sets, per_key, copy=0).where("NOT correct").count())
    assert min(want) > 0
    # all shapes in one pass, and each in one of its own
    assert bloom.error_counts(hashed, 1500, shapes) == bloom.error_counts(hashed, 1500, shapes, copy=1) == want

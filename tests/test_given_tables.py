"""Closed forms and recursion over the given tables, and a stream whose files come out of order."""

import os

import duckdb
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from setlens import catalogue
from setlens.operators.index import PairColourIndex
from setlens.sources.tables import synthetic_keys
from setlens.streaming import streams


@pytest.mark.parametrize("name", ["theory_grid", "memory_at_error", "reads_per_query", "op_recursive"])
def test_queries_read_a_table_and_agree_with_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SMALL}/{f}')")
    told = con.execute(catalogue.ORACLES[name])
    names = [c[0] for c in told.description]
    plain = lambda rows: sorted(tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in rows)
    told = plain(told.fetchall())
    assert plain(catalogue.QUERIES[name](spark, SMALL).select(*names).collect()) == told and len(told) > 4
    with duckdb.connect() as bare, pytest.raises(duckdb.CatalogException):
        bare.execute(catalogue.ORACLES[name])


def test_upkeep_by_files_in_the_wrong_order(spark, tmp_path):
    keyed = spark.createDataFrame(sorted(map(tuple, synthetic_keys(spark, 60, 2).collect())), "key string, set_id int")
    path = str(tmp_path / "kept")
    streams.start_index(PairColourIndex.build(keyed, 2, rho=3.0).kept(), keyed, path)
    names = [r["key"] for r in keyed.collect()]
    early = [("migrate", k, 1, 1) for k in names[:10]] + [("delete", k, 0, 1) for k in names[10:20]] + [("delete", names[30], 0, 1)]
    late = [("delete", k, 0, 2) for k in names[:10]] + [("insert", k, 1, 2) for k in names[10:20]]
    schema = "op string, key string, set_id int, at int"
    for part in (late, early):
        # the file of the later operations is written, and so read, first
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(f"{path}/log")
    streams.keep_index(spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/log"), path, rho=3.0)
    last = spark.read.parquet(f"{path}/members/v=2")
    told = {k: s for k, s in map(tuple, keyed.collect()) if k not in names[:10] and k != names[30]} | {k: 1 for k in names[10:20]}
    assert dict(map(tuple, last.select("key", "set_id").collect())) == told
    asked = PairColourIndex.load(spark, path).ask(last, exact=True)
    assert asked.where(~F.col("answer").eqNullSafe(F.col("set_id"))).count() == 0

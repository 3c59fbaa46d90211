"""Indexes in Spark: layouts, shards, storage, refusals, SQL functions, upkeep, and queries against DuckDB."""

import os

import duckdb
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from setlens import catalogue
from setlens.functions import udfs
from setlens.operators import graph, keys, maintain
from setlens.operators.index import PairColourIndex
from setlens.plans import universes
from setlens.sources.tables import synthetic_keys


def errors(index, keyed, **how):
    return index.ask(keyed, **how).where(~F.col("answer").eqNullSafe(F.col("set_id"))).count()


@pytest.mark.parametrize("layout", ["planes", "interleaved", "ladder"])
@pytest.mark.parametrize("sets", [2, 5, 16])
def test_layouts_are_exact_with_the_stash(spark, layout, sets):
    keyed = synthetic_keys(spark, 3000, sets)
    index = PairColourIndex.build(keyed, sets, layout, shards=3, portable=False).kept()
    assert errors(index, keyed, exact=True) == 0 and errors(index, keyed) == errors(index, keyed, broadcast=False) <= 40
    assert index.figures().first()["keys"] == 3000 and index.cells().where("colour NOT BETWEEN 0 AND 3").count() == 0


def test_save_load_and_sql_function(spark, tmp_path):
    keyed = synthetic_keys(spark, 2000, 2, share=0.3)
    index = PairColourIndex.build(keyed, 2, shards=2).kept()
    index.save(str(tmp_path / "i"), 0)
    index.save(str(tmp_path / "i"), 1)
    again = PairColourIndex.load(spark, str(tmp_path / "i"))
    assert errors(again, keyed, exact=True) == 0
    udfs.register_set_of(spark, index)
    keyed.createOrReplaceTempView("keyed")
    wrong = spark.sql(f"SELECT count_if({udfs.set_of_key('key', 2)} != set_id) AS n FROM keyed").first()["n"]
    assert wrong == errors(index, keyed)
    spark.udtf.register("plane_edges", udfs.PlaneEdges)
    assert [r["positive"] for r in spark.sql("SELECT * FROM plane_edges(5, 3) ORDER BY plane").collect()] == [True, False, True]


def test_refusals(spark):
    with pytest.raises(ValueError):
        keys.check_universe(spark.createDataFrame([("a", 0), ("a", 1)], "key string, set_id int"))
    with pytest.raises(ValueError):
        keys.check_universe(spark.createDataFrame([(None, 0)], "key string, set_id int"))
    with pytest.raises(TypeError):
        keys.key_text(spark.createDataFrame([(1.0,)], "x double"), ["x"])


def test_upkeep(spark):
    keyed = synthetic_keys(spark, 1500, 2, share=0.5)
    before = keyed.limit(1000)
    before = spark.createDataFrame(before.collect(), before.schema)
    ops = keyed.join(before, "key", "left_anti").select("key", F.lit("insert").alias("op"), "set_id").unionAll(before.limit(50).select("key", F.lit("delete").alias("op"), "set_id"))
    ops = spark.createDataFrame(ops.collect(), ops.schema)
    index = maintain.apply_operations(PairColourIndex.build(before, 2, shards=2, rho=1.9).kept(), before, ops).kept()
    assert errors(index, maintain.next_members(before, ops), exact=True) == 0


@pytest.mark.parametrize(("layout", "sets"), [("planes", 5), ("interleaved", 4), ("ladder", 16)])
def test_upkeep_of_many_sets(spark, layout, sets):
    keyed = synthetic_keys(spark, 900, sets)
    keyed = spark.createDataFrame(sorted(map(tuple, keyed.collect())), keyed.schema)
    before, later = keyed.limit(600), keyed.join(keyed.limit(600), "key", "left_anti")
    move = before.limit(80).select("key", F.lit("migrate").alias("op"), F.expr(f"cast((set_id + 1) % {sets} as int)").alias("set_id"))
    gone = before.join(move, "key", "left_anti").limit(120).select("key", F.lit("delete").alias("op"), "set_id")
    ops = later.select("key", F.lit("insert").alias("op"), "set_id").unionAll(move).unionAll(gone)
    ops = spark.createDataFrame(ops.collect(), ops.schema)
    index = maintain.apply_operations(PairColourIndex.build(before, sets, layout, shards=2, rho=2.4).kept(), before, ops, rho=2.4).kept()
    after = maintain.next_members(before, ops)
    assert errors(index, after, exact=True) == 0 and index.rows.agg(F.sum("keys")).first()[0] == after.count() == 780


def test_upkeep_begins_and_rebuilds_shards(spark):
    keyed = synthetic_keys(spark, 33, 2, share=0.5)
    keyed = spark.createDataFrame(sorted(map(tuple, keyed.collect())), keyed.schema)
    before, ops = keyed.limit(3), keyed.join(keyed.limit(3), "key", "left_anti").select("key", F.lit("insert").alias("op"), "set_id")
    index = PairColourIndex.build(before, 2, shards=8).kept()
    # keys of shards without a row have no answer yet
    assert index.ask(keyed).count() == 33
    index = maintain.apply_operations(index, before, ops).kept()
    assert errors(index, keyed, exact=True) == 0 and index.rows.agg(F.sum("rebuilt")).first()[0] >= 5


def test_contraction_over_the_cluster_agrees_with_a_task(spark):
    edges = graph.scatter(synthetic_keys(spark, 700, 2, share=0.45), 900)
    assert sorted(graph.contract_negative(edges, fits=0).collect()) == sorted(graph.contract_negative(edges).collect())


def test_small_cores_are_coloured_over_the_cluster(spark):
    # complete graphs of four nodes hang together in one of five, which has no colouring; of six with edges missing, one that has
    ring = [(a, b) for a in range(6) for b in range(a) if a - b != 3]
    tail = [(6, 0), (6, 1), (7, 6)]
    edges = spark.createDataFrame([(f"k{i}", a, b, True) for i, (a, b) in enumerate(ring + tail)], "key string, h1 long, h2 long, positive boolean")
    cells, _, collided = graph.build_globally(edges, 10)
    assert {r["positive"]: r["violations"] for r in graph.rule_violations(edges, cells).collect()} == {True: 0} and collided.count() == 0
    full = spark.createDataFrame([(f"k{a}{b}", a, b, True) for a in range(5) for b in range(a)], "key string, h1 long, h2 long, positive boolean")
    assert graph.build_globally(full, 10) is None


def test_global_build_obeys_rules(spark):
    keyed = synthetic_keys(spark, 800, 2, share=0.4)
    edges = graph.scatter(keyed, 1300)
    cells, _, collided = graph.build_globally(edges, 1300)
    bad = {r["positive"]: r["violations"] for r in graph.rule_violations(edges, cells).collect()}
    assert bad[False] == 0 and bad[True] == collided.count()


FAST = ["set_sizes_orders", "scatter_orders", "node_degrees_orders", "member_answers_orders", "ladder_answers_customer", "peel_rounds_orders", "theory_grid", "op_rollup", "op_asof_join", "bucket_collisions_orders_2", "stream_lookup", "stream_join", "after_migrate_customer", "after_delete_documents"]


@pytest.mark.parametrize("name", FAST)
def test_queries_agree_with_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SMALL}/{f}')")
    mine = catalogue.QUERIES[name](spark, SMALL).toPandas()
    told = con.execute(catalogue.ORACLES[name]).df()
    assert sorted(mine.columns) == sorted(told.columns) and len(mine) == len(told)
    plain = lambda df: sorted(tuple(None if x is None or x != x else str(round(float(x), 6)) if not isinstance(x, (str, bool)) and str(x).replace(".", "").replace("-", "").isdigit() else str(x) for x in row) for row in df[sorted(df.columns)].itertuples(index=False))
    assert plain(mine) == plain(told)


def test_plans(spark):
    keyed = universes.pair(spark, SMALL, "orders")
    assert "Exchange" not in graph.scatter(keyed, 2000)._jdf.queryExecution().executedPlan().toString()
    index = PairColourIndex.build(keyed, 2, shards=1).kept()
    plan = index.ask(keyed, broadcast=True)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "Python" not in plan


def test_names_match():
    assert set(catalogue.ORACLES) <= set(catalogue.QUERIES) and len(catalogue.QUERIES) > 100

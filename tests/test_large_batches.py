"""A batch of many operations builds its shards anew, and leaves what repairs leave."""

from pyspark.sql import functions as F

from setlens.operators import maintain
from setlens.operators.index import PairColourIndex
from setlens.sources.tables import synthetic_keys


def test_large_batch_is_built_anew(spark):
    keyed = spark.createDataFrame(sorted(map(tuple, synthetic_keys(spark, 900, 4).collect())), "key string, set_id int")
    before, later = keyed.limit(700), keyed.join(keyed.limit(700), "key", "left_anti")
    gone = before.limit(150).select("key", F.lit("delete").alias("op"), "set_id")
    moved = before.join(gone, "key", "left_anti").limit(200).select("key", F.lit("migrate").alias("op"), F.expr("cast((set_id + 1) % 4 as int)").alias("set_id"))
    ops = gone.unionAll(moved).unionAll(later.select("key", F.lit("insert").alias("op"), "set_id"))
    ops = spark.createDataFrame(ops.collect(), ops.schema)
    start = PairColourIndex.build(before, 4, shards=2, rho=2.4).kept()
    index = maintain.apply_operations(start, before, ops, rho=2.4, rebuild_from=10).kept()
    after = maintain.next_members(before, ops)
    assert index.ask(after, exact=True).where(~F.col("answer").eqNullSafe(F.col("set_id"))).count() == 0 and after.count() == 750
    row = index.rows.agg(F.sum("keys").alias("keys"), F.min("rebuilt").alias("rebuilt"), F.sum("touched").alias("touched")).first()
    assert tuple(row) == (750, 1, 0)

"""Readers of the given tables, synthetic keys, and places to cut a lineage."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setlens.functions import hashing


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; without one a single machine takes a temporary folder, a cluster is refused."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path is None:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        path = tempfile.mkdtemp(prefix="shared-")
    return path


def cut(df: DataFrame) -> DataFrame:
    """df checkpointed in the shared folder."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return renewed(df.checkpoint(eager=True))


def renewed(df: DataFrame) -> DataFrame:
    """A checkpointed frame without the size that the planner inherits: a join's is the product of its sides', which loops square round by round until planning itself takes minutes."""
    session = df.sparkSession
    return DataFrame(session._jsparkSession.internalCreateDataFrame(df._jdf.queryExecution().toRdd(), df._jdf.schema(), False), session)


def synthetic_keys(spark: SparkSession, keys: int, sets: int = 2, share: float | None = None, salt: str = "synthetic") -> DataFrame:
    """(key, set_id): random strings; `share` is that of set 0 of two, else sets are equally likely."""
    rows = spark.range(keys).select(F.md5(F.concat(F.lit(f"{salt}|"), F.col("id").cast("string")).cast("binary")).alias("key"))
    if share is not None:
        return rows.select("key", (hashing.bucket(F.col("key"), "share", 10_000) >= int(share * 10_000)).cast("int").alias("set_id"))
    return rows.select("key", hashing.bucket(F.col("key"), "set", sets).cast("int").alias("set_id"))


def to_nowhere(df: DataFrame) -> None:
    """Runs the plan and drops its rows, for timing."""
    df.write.format("noop").mode("overwrite").save()

"""Structured Streaming over events: windows, late rows, repeats, lookups through an index, and upkeep of an index.

Each runs with availableNow into a sink that is read back, so that results can be compared with a batch."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import maintain
from setlens.operators.index import PairColourIndex
from setlens.plans import index_queries
from setlens.sources.tables import cut, shared_folder, table


def place(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream; ts is cast, since watermarks refuse times without a zone."""
    schema = table(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """The stream run over what is there, and its rows."""
    spark, path = df.sparkSession, place(df.sparkSession)
    if mode == "append":
        df.writeStream.format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{path}/rows")
    write = lambda batch, number: batch.write.mode("overwrite").parquet(f"{path}/rows")
    df.writeStream.foreachBatch(write).outputMode("complete").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/rows")


def windowed_counts(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", "1 hour").groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def first_of_each(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def asked(events: DataFrame, index: PairColourIndex) -> DataFrame:
    """Each event with its user's set, read from a static index, exactly by its stash."""
    return index.ask(events.select("event_id", F.col("user_id").cast("string").alias("key")), broadcast=True, exact=True)


def users(spark: SparkSession, sf_dir: str, sets: int = 4) -> DataFrame:
    """(key, set_id): the users of the events, dealt to sets."""
    keys = table(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("key")).where("key IS NOT NULL").distinct()
    return keys.select("key", hashing.bucket(F.col("key"), "set", sets).cast("int").alias("set_id"))


def stream_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = PairColourIndex.build(users(spark, sf_dir), 4, "ladder").kept()
    return drained(asked(event_stream(spark, sf_dir).where("user_id IS NOT NULL"), index))


def errors_after_purchases(events: DataFrame, within: str = "6 hours") -> DataFrame:
    """Two sides of the stream: each error with the user's purchases in the time before it. Both watermarks bound the state."""
    errors = events.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "1 hour")
    bought = events.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", "ts").withWatermark("ts", "1 hour")
    return errors.join(bought, F.expr(f"u = user_id AND ts <= t AND ts >= t - INTERVAL {within}")).select("error_id", "purchase_id")


def start_index(index: PairColourIndex, keyed: DataFrame, path: str) -> None:
    """Version 0 of an index and its members under path."""
    index.save(path, 0)
    keyed.write.mode("overwrite").parquet(f"{path}/members/v=0")


def newest(batch: DataFrame, path: str, number: int) -> DataFrame:
    """(key, last, at): the last operation of each key of a batch, if none applied before is later. Files of a stream come by their times of writing,
    which needn't be the order of the operations in them. What was applied stays under path/applied, deletions too."""
    last = batch.groupBy("key").agg(F.max_by(F.struct("op", "set_id"), "at").alias("last"), F.max("at").alias("at"))
    if number == 0:
        return last
    applied = batch.sparkSession.read.schema(last.select("key", F.col("at").alias("done")).schema).parquet(*(f"{path}/applied/v={k}" for k in range(1, number + 1)))
    known = applied.groupBy("key").agg(F.max("done").alias("done"))
    return last.join(known, "key", "left").where("done IS NULL OR done < at").select("key", "last", "at")


def keep_index(log: DataFrame, path: str, **how) -> None:
    """Applies a stream of operations (op, key, set_id, at) batch by batch: batch k reads version k of the index and its members from path and writes
    version k + 1 of both, so a replayed batch writes the same and a restarted stream goes on where it ended. An operation that comes after a later one
    of its key (by at) changes nothing. Begin with start_index()."""

    def apply(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        index, keyed = PairColourIndex.load(spark, path, number), spark.read.parquet(f"{path}/members/v={number}")
        last = cut(newest(batch, path, number))
        last.select("key", F.col("at").alias("done")).write.mode("overwrite").parquet(f"{path}/applied/v={number + 1}")
        ops = last.select("key", "last.op", "last.set_id")
        maintain.next_members(keyed, ops).write.mode("overwrite").parquet(f"{path}/members/v={number + 1}")
        maintain.apply_operations(index, keyed, ops, **how).kept().save(path, number + 1)

    log.writeStream.foreachBatch(apply).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()


def stream_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The log of events: what its first half leaves is indexed, the second half comes as a stream of files, one a batch."""
    log = index_queries.update_log(table(spark, sf_dir, "events")).withColumn("set_id", F.greatest("set_id", F.lit(0)))
    middle = log.agg(F.percentile_approx("event_id", 0.5)).first()[0]
    base = cut(maintain.fold_operations(log.where(F.col("event_id") <= middle)).where("op <> 'delete'").select("key", "set_id"))
    path = place(spark)
    start_index(PairColourIndex.build(base, 2, rho=2.0).kept(), base, path)
    rest = log.where(F.col("event_id") > middle).select("op", "key", "set_id", "at")
    rest.repartitionByRange(2, "at").write.parquet(f"{path}/log")
    keep_index(spark.readStream.schema(rest.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/log"), path, rho=2.0)
    last = spark.read.schema("version long, meta string").json(f"{path}/versions").agg(F.max("version")).first()[0]
    return index_queries.answered(spark.read.parquet(f"{path}/members/v={last}"), PairColourIndex.load(spark, path), exact=True)


QUERIES = {
    "stream_tumbling": lambda spark, sf: drained(windowed_counts(event_stream(spark, sf), "1 day"), "complete"),
    "stream_sliding": lambda spark, sf: drained(windowed_counts(event_stream(spark, sf), "2 days", "1 day"), "complete"),
    "stream_sessions": lambda spark, sf: drained(sessions(event_stream(spark, sf), "1 day"), "complete"),
    "stream_distinct": lambda spark, sf: drained(first_of_each(event_stream(spark, sf))),
    "stream_lookup": stream_lookup,
    "stream_join": lambda spark, sf: drained(errors_after_purchases(event_stream(spark, sf))),
    "stream_index_upkeep": stream_upkeep,
}
ORACLES = {
    "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT strftime(date_trunc('day', ts) - d * INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS d) GROUP BY 1, 2",
    "stream_sessions": "WITH a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 1 DAY THEN 1 ELSE 0 END AS cut FROM events), b AS (SELECT *, sum(coalesce(cut, 0)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM b GROUP BY user_id, s",
    "stream_distinct": "SELECT DISTINCT user_id, event_type FROM events",
    "stream_lookup": f"SELECT event_id, CAST(user_id AS VARCHAR) AS key, CAST({hashing.sql_bucket('CAST(user_id AS VARCHAR)', 'set', 4)} AS INT) AS answer FROM events WHERE user_id IS NOT NULL",
    "stream_join": "SELECT e.event_id AS error_id, p.event_id AS purchase_id FROM events e JOIN events p ON e.user_id = p.user_id AND p.ts <= e.ts AND p.ts >= e.ts - INTERVAL 6 HOUR WHERE e.event_type = 'error' AND p.event_type = 'purchase'",
    "stream_index_upkeep": index_queries.ORACLES["membership_after_log"],
}

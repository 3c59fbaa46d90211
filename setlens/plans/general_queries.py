"""General operators around the indexes: scans, joins, grouping, windows, set operations, functions, sampling, subqueries.

Most are one statement that both engines read; where the dialects differ, or the DataFrame form matters, both are given."""

from __future__ import annotations

import uuid

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from setlens.functions.hashing import bucket, sql_bucket
from setlens.sources.tables import shared_folder, table

QUERIES, ORACLES = {}, {}


def query(name, sql=None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def statement(name, sql, tables):
    """One text for both engines, over views of the named tables."""

    def run(spark, sf):
        for t in tables:
            table(spark, sf, t).createOrReplaceTempView(f"v_{t}")
        text = sql
        for t in tables:
            text = text.replace("{" + t + "}", f"v_{t}")
        return spark.sql(text)

    text = sql
    for t in tables:
        text = text.replace("{" + t + "}", t)
    query(name, text)(run)


statement("op_filter_project", "SELECT o_orderkey, o_totalprice * 2 AS doubled FROM {orders} WHERE o_orderstatus IN ('F', 'P') AND o_totalprice BETWEEN 1000 AND 90000 AND o_orderpriority LIKE '1%'", ["orders"])
statement("op_join_left", "SELECT c_custkey, count(o_orderkey) AS orders FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey GROUP BY c_custkey", ["customer", "orders"])
statement("op_join_full", "SELECT coalesce(a.o_custkey, b.o_custkey) AS custkey, coalesce(a.n, 0) AS finished, coalesce(b.n, 0) AS open_orders FROM (SELECT o_custkey, count(*) AS n FROM {orders} WHERE o_orderstatus = 'F' GROUP BY o_custkey) a FULL OUTER JOIN (SELECT o_custkey, count(*) AS n FROM {orders} WHERE o_orderstatus = 'O' GROUP BY o_custkey) b ON a.o_custkey = b.o_custkey", ["orders"])
statement("op_join_semi", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", ["customer", "orders"])
statement("op_join_anti", "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", ["customer", "orders"])
statement("op_join_theta", "SELECT r_name, n_name FROM {region} JOIN {nation} ON n_nationkey > r_regionkey * 5 AND n_regionkey <> r_regionkey", ["region", "nation"])
statement("op_join_cross", "SELECT r_regionkey, n_nationkey FROM {region} CROSS JOIN {nation}", ["region", "nation"])
statement("op_aggregates", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS quantity, min(l_discount) AS low, max(l_discount) AS high, round(avg(l_extendedprice), 4) AS price, round(stddev_samp(l_quantity), 6) AS spread, count(DISTINCT l_suppkey) AS suppliers, bool_and(l_tax >= 0) AS taxed, bit_or(l_linenumber) AS lines FROM {lineitem} GROUP BY l_returnflag", ["lineitem"])
statement("op_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {orders} GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", ["orders"])
statement("op_cube", "SELECT o_orderstatus, o_orderpriority, round(sum(o_totalprice), 2) AS total FROM {orders} GROUP BY CUBE (o_orderstatus, o_orderpriority)", ["orders"])
statement("op_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {orders} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", ["orders"])
statement("op_window_ranks", "SELECT o_orderkey, row_number() OVER w AS place, rank() OVER w AS ranked, ntile(4) OVER w AS quarter FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)", ["orders"])
statement("op_window_frames", "SELECT event_id, lag(value) OVER w AS before, lead(event_type) OVER w AS after, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS running FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", ["events"])
statement("op_top_k", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", ["orders"])
statement("op_top_k_per_group", "SELECT o_orderstatus, o_orderkey FROM (SELECT o_orderstatus, o_orderkey, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS r FROM {orders}) t WHERE r <= 3", ["orders"])
statement("op_union_all", "SELECT o_custkey AS k FROM {orders} UNION ALL SELECT c_custkey FROM {customer}", ["orders", "customer"])
statement("op_intersect", "SELECT o_custkey AS k FROM {orders} WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'O'", ["orders"])
statement("op_except_all", "SELECT o_custkey AS k FROM {orders} WHERE o_orderstatus = 'F' EXCEPT ALL SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'O'", ["orders"])
statement("op_strings", "SELECT page_id, lower(url) AS low, upper(substring(url, 1, 5)) AS scheme, length(url) AS size, md5(url) AS digest, regexp_extract(url, '^https?://([^/]+)', 1) AS host, concat_ws('-', 'p', CAST(page_id AS VARCHAR(20))) AS name FROM {pages}", ["pages"])
statement("op_dates", "SELECT event_id, year(ts) AS y, month(ts) AS m, date_trunc('hour', ts) AS hour, CAST(ts AS DATE) AS day FROM {events}", ["events"])
statement("op_scalar_subquery", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM {orders})", ["orders"])
statement("op_correlated", "SELECT o_orderkey FROM {orders} o WHERE o_totalprice = (SELECT max(i.o_totalprice) FROM {orders} i WHERE i.o_custkey = o.o_custkey)", ["orders"])
statement("op_cte", "WITH t AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey) SELECT n, count(*) AS customers FROM t GROUP BY n", ["orders"])
#: From small order keys by doubling as long as the doubled key is an order: as deep as the logarithm of the greatest key.
statement("op_recursive", "WITH RECURSIVE walk(start, node, depth) AS (SELECT o_orderkey, o_orderkey, 0 FROM {orders} WHERE o_orderkey BETWEEN 1 AND 99 UNION ALL SELECT start, o_orderkey, depth + 1 FROM walk JOIN {orders} ON o_orderkey = node * 2) SELECT start, node, depth FROM walk", ["orders"])
statement("op_interval_join", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL '6' HOUR", ["events"])

query("op_join_hints", "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")(lambda spark, sf: table(spark, sf, "lineitem").join(table(spark, sf, "orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n")))
query("op_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")(lambda spark, sf: table(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))))
query("op_unpivot", "SELECT s_suppkey, 'nation' AS what, CAST(s_nationkey AS DOUBLE) AS amount FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier")(lambda spark, sf: table(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").alias("balance")).unpivot("s_suppkey", ["nation", "balance"], "what", "amount"))
query("op_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")(lambda spark, sf: table(spark, sf, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))
query("op_arrays", "SELECT vec_id, len(embedding) AS size, list_contains(CAST(embedding AS DOUBLE[]), 0.0) AS has_zero, round(list_sum(list_transform(CAST(embedding AS DOUBLE[]), lambda x: x * x)), 6) AS square FROM embeddings")(lambda spark, sf: table(spark, sf, "embeddings").select("vec_id", F.size("embedding").alias("size"), F.array_contains(F.col("embedding").cast("array<double>"), 0.0).alias("has_zero"), F.round(F.aggregate(F.col("embedding").cast("array<double>"), F.lit(0.0), lambda a, x: a + x * x), 6).alias("square")))
query("op_bits", "SELECT o_orderkey, bit_count(o_orderkey) AS ones, o_orderkey & 255 AS low, xor(o_orderkey, o_custkey) AS mixed, o_orderkey >> 3 AS shifted FROM orders")(lambda spark, sf: table(spark, sf, "orders").select("o_orderkey", F.bit_count("o_orderkey").alias("ones"), F.col("o_orderkey").bitwiseAND(255).alias("low"), F.col("o_orderkey").bitwiseXOR(F.col("o_custkey")).alias("mixed"), F.shiftright("o_orderkey", 3).alias("shifted")))
query("op_sample_portable", f"SELECT o_orderkey FROM orders WHERE {sql_bucket('CAST(o_orderkey AS VARCHAR)', 'sample', 100)} < 10")(lambda spark, sf: table(spark, sf, "orders").where(bucket(F.col("o_orderkey").cast("string"), "sample", 100) < 10).select("o_orderkey"))
query("op_sample_stratified", f"SELECT o_orderkey, o_orderstatus FROM orders WHERE {sql_bucket('CAST(o_orderkey AS VARCHAR)', 'strata', 100)} < CASE o_orderstatus WHEN 'F' THEN 20 WHEN 'O' THEN 5 ELSE 50 END")(lambda spark, sf: table(spark, sf, "orders").where(bucket(F.col("o_orderkey").cast("string"), "strata", 100) < F.when(F.col("o_orderstatus") == "F", 20).when(F.col("o_orderstatus") == "O", 5).otherwise(50)).select("o_orderkey", "o_orderstatus"))


@query("op_asof_join", "SELECT e.event_id, coalesce(p.event_id, -1) AS purchase_id FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def asof(spark, sf):
    """Each error with the user's last purchase at or before it: one window over both sides in place of a join."""
    events = table(spark, sf, "events").where(F.col("event_type").isin("error", "purchase"))
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", F.col("event_type").desc(), "event_id").rowsBetween(W.unboundedPreceding, 0))
    return events.withColumn("purchase_id", last).where("event_type = 'error'").select("event_id", F.coalesce("purchase_id", F.lit(-1)).alias("purchase_id"))


for _format in ("csv", "json", "orc"):

    @query(f"op_source_{_format}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def round_trip(spark, sf, kind=_format):
        """Written and read again with a stated schema."""
        rows = table(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey")
        path = f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"
        rows.write.format(kind).save(path)
        return spark.read.schema(rows.schema).format(kind).load(path)

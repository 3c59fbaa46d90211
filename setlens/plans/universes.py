"""The given tables as universes of keys, for Spark and as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import keys
from setlens.plans.sizing import RHO, sql_nodes
from setlens.sources.tables import table

#: name: (table, key columns, label of the set)
MANY = {
    "orders": ("orders", ["o_orderkey"], "o_orderstatus"),
    "orders5": ("orders", ["o_orderkey"], "o_orderpriority"),
    "lineitem": ("lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"], "l_linestatus"),
    "documents": ("documents", ["doc_id"], "source"),
    "customer": ("customer", ["c_custkey"], "c_nationkey"),
    "part": ("part", ["p_partkey"], "p_type"),
    "labels": ("labels", ["doc_id"], "quality"),
    "embeddings": ("embeddings", ["vec_id"], "label"),
    "conversations": ("conversations", ["conv_id", "turn"], "role"),
    "pages": ("pages", ["url"], "regexp_extract(url, '^https?://([^/]+)', 1)"),
}
#: Two sets: 1 (positive) if the condition holds.
PAIRS = {
    "orders": "o_orderstatus <> 'F'",
    "orders_swapped": "o_orderstatus = 'F'",
    "lineitem": "l_linestatus <> 'O'",
    "labels": "quality <> 0",
    "documents": "source NOT IN ('src0', 'src1', 'src2', 'src3', 'src4')",
}


def many(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    source, columns, label = MANY[name]
    return keys.normalise_sets(table(spark, sf_dir, source), columns, label)


def pair(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    source, columns, _ = MANY[name.removesuffix("_swapped")]
    df = table(spark, sf_dir, source)
    return df.select(keys.key_text(df, columns).alias("key"), F.expr(f"cast({PAIRS[name]} as int)").alias("set_id"))


def shares(keyed: DataFrame, share: float, salt: str = "share") -> DataFrame:
    """keys with portable labels: set 0 gets about `share`."""
    return keyed.select("key", (hashing.bucket(F.col("key"), salt, 10_000) >= round(share * 10_000)).cast("int").alias("set_id"))


def _key_sql(columns: list[str]) -> str:
    return " || '|' || ".join(f"CAST({c} AS VARCHAR)" for c in columns)


def sql_many(name: str) -> str:
    """CTE text: keyed(key, label, set_id)."""
    source, columns, label = MANY[name]
    return f"keyed AS (SELECT {_key_sql(columns)} AS key, CAST({label} AS VARCHAR) AS label, CAST(dense_rank() OVER (ORDER BY CAST({label} AS VARCHAR)) - 1 AS INT) AS set_id FROM {source})"


def sql_pair(name: str) -> str:
    source, columns, _ = MANY[name.removesuffix("_swapped")]
    return f"keyed AS (SELECT {_key_sql(columns)} AS key, CAST(({PAIRS[name]}) AS INT) AS set_id FROM {source})"


def sql_shares(name: str, share: float, salt: str = "share") -> str:
    source, columns, _ = MANY[name]
    key = _key_sql(columns)
    return f"keyed AS (SELECT key, CAST({hashing.sql_bucket('key', salt, 10_000)} >= {round(share * 10_000)} AS INT) AS set_id FROM (SELECT {key} AS key FROM {source}))"


def sql_edges(rho: float = RHO, positive: str = "set_id = 1", size: str | None = None) -> str:
    """CTE text after keyed: size(n), edges(key, set_id, h1, h2, positive) of the first seed."""
    one, two = hashing.sql_base("key", "0"), hashing.sql_base("key", "1")
    n = size or sql_nodes("count(*)", rho)
    return f"""size AS (SELECT {n} AS n FROM keyed),
based AS (SELECT key, set_id, {one} AS b1, {two} AS b2, n FROM keyed, size),
edges AS (SELECT key, set_id, b1 % n AS h1, (b1 % n + 1 + b2 % (n - 1)) % n AS h2, {positive} AS positive FROM based)"""


def sql_roots() -> str:
    """CTE text after edges (needs WITH RECURSIVE): roots(node, root) of nodes at negative edges."""
    return """neg AS (SELECT DISTINCT h1 AS a, h2 AS b FROM edges WHERE NOT positive UNION SELECT DISTINCT h2, h1 FROM edges WHERE NOT positive),
reach(a, b) AS (SELECT DISTINCT a, a FROM neg UNION SELECT r.a, x.b FROM reach r JOIN neg x ON r.b = x.a),
roots AS (SELECT a AS node, min(b) AS root FROM reach GROUP BY a)"""


def sql_rooted() -> str:
    """CTE text after roots: rooted(key, set_id, positive, r1, r2)."""
    return "rooted AS (SELECT key, set_id, positive, coalesce(p.root, h1) AS r1, coalesce(q.root, h2) AS r2 FROM edges LEFT JOIN roots p ON p.node = h1 LEFT JOIN roots q ON q.node = h2)"


def sql_simple() -> str:
    return "simple AS (SELECT DISTINCT least(r1, r2) AS a, greatest(r1, r2) AS b FROM rooted WHERE positive AND r1 <> r2)"


def sql_peel(k: int) -> str:
    """CTE text after simple: rounds(turn, a, b), edges alive at the start of each round, ending when a round removes none."""
    return f"""rounds(turn, a, b) AS (
  SELECT 0, a, b FROM simple
  UNION ALL
  (WITH live AS (SELECT * FROM rounds), ends AS (SELECT a AS x FROM live UNION ALL SELECT b FROM live),
        low AS (SELECT x FROM ends GROUP BY x HAVING count(*) < {k})
   SELECT turn + 1, a, b FROM live WHERE a NOT IN (SELECT x FROM low) AND b NOT IN (SELECT x FROM low) AND EXISTS (SELECT 1 FROM low)))"""

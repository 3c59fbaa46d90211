"""Exact length histogram of encoded documents; suffix sums answer totals, quantiles and truncated totals for each limit.

Each text is encoded once by a byte-level BPE whose rank file is a parameter; only (length, documents) pairs are
shuffled, and they are summed before. For a length L of the histogram the suffix row tells how many documents and
tokens have length L or more, so `truncated(L)` = tokens below L + L * documents at or above L; any limit between
two lengths follows from the next row. Running sums are two-level: within ranges of lengths, and over the ranges.

Defined results: a null or empty text has 0 tokens; equal rows count each; an empty table gives no rows; columns other than
text are ignored; strings of special tokens are ordinary text.
"""

from __future__ import annotations

import base64

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, map_arrow, table

#: Lengths below this are ranges of their own; beyond, ranges are as wide.
RANGE = 1024
#: A rank file may have so many bytes to be sent to the executors.
MOST_RANK_BYTES = 64 << 20


def default_ranks() -> tuple[str, str]:
    """(path, split pattern) of an installed public byte-level BPE."""
    from setlens import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def encoder(ranks: bytes, pattern: str):
    import tiktoken

    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks={base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.splitlines())}, special_tokens={})


def with_lengths(docs: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """(n_tokens) of each document."""
    if path is None:
        path, pattern = default_ranks()
    with open(path, "rb") as f:
        ranks = f.read(MOST_RANK_BYTES + 1)
    if len(ranks) > MOST_RANK_BYTES:
        raise ValueError(f"{path} is larger than {MOST_RANK_BYTES} bytes")
    sent = docs.sparkSession.sparkContext.broadcast(ranks)

    def make():
        encode = encoder(sent.value, pattern).encode_ordinary

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([len(encode(t)) if t else 0 for t in batch.column(0).to_pylist()], pa.int64())], names=["n_tokens"])

        return step

    return map_arrow(docs.select("text"), make, "n_tokens long")


def histogram(lengths: DataFrame) -> DataFrame:
    return lengths.groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n_docs"))


def suffix_sums(counts: DataFrame) -> DataFrame:
    """For each length: documents and tokens of that length or more, the rank of its last document, and the total truncated to it."""
    counts = cut(counts.withColumn("range", F.floor(F.col("n_tokens") / RANGE)).withColumn("tokens", F.col("n_tokens") * F.col("n_docs")))
    later = W.orderBy(F.col("range").desc()).rowsBetween(W.unboundedPreceding, -1)
    ranges = counts.groupBy("range").agg(F.sum("n_docs").alias("d"), F.sum("tokens").alias("t"))
    ranges = ranges.select("range", *(F.coalesce(F.sum(c).over(later), F.lit(0)).alias(f"later_{c}") for c in "dt"), *(F.sum(c).over(W.partitionBy()).alias(f"all_{c}") for c in "dt"))
    within = W.partitionBy("range").orderBy(F.col("n_tokens").desc()).rowsBetween(W.unboundedPreceding, 0)
    rows = counts.withColumn("d", F.sum("n_docs").over(within)).withColumn("t", F.sum("tokens").over(within)).join(ranges, "range")
    docs, tokens = F.col("d") + F.col("later_d"), F.col("t") + F.col("later_t")
    return rows.select(
        "n_tokens",
        "n_docs",
        docs.alias("docs_from"),
        tokens.alias("tokens_from"),
        ((F.col("all_d") - docs + F.col("n_docs")) / F.col("all_d")).alias("quantile"),
        (F.col("all_t") - tokens + F.col("n_tokens") * docs).alias("truncated_tokens"),
    )


def truncated_totals(sums: DataFrame, limits: list[int]) -> DataFrame:
    """(limit, truncated_tokens) for any limits: the sums' next longer length tells what lies below."""
    spark = sums.sparkSession
    wanted = spark.createDataFrame([(x,) for x in limits], "limit long")
    at = sums.select("n_tokens", "n_docs", "docs_from", "tokens_from", "truncated_tokens")
    total = F.max(F.col("truncated_tokens"))
    best = wanted.join(F.broadcast(at), F.col("n_tokens") >= F.col("limit"), "left").groupBy("limit").agg(F.min_by(F.struct("n_tokens", "docs_from", "truncated_tokens"), "n_tokens").alias("at"))
    everything = sums.agg(total.alias("everything"))
    return best.crossJoin(everything).select("limit", F.coalesce(F.col("at.truncated_tokens") - (F.col("at.n_tokens") - F.col("limit")) * F.col("at.docs_from"), F.col("everything"), F.lit(0)).alias("truncated_tokens"))


def length_quantiles(sums: DataFrame, shares: list[float]) -> DataFrame:
    """(share, n_tokens): the least length that at least this share of the documents doesn't exceed."""
    wanted = sums.sparkSession.createDataFrame([(float(x),) for x in shares], "share double")
    return wanted.join(F.broadcast(sums.select("n_tokens", "quantile")), F.col("quantile") >= F.col("share"), "left").groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_sums(histogram(with_lengths(table(spark, sf_dir, "documents"))))

"""Benchmark decontamination: an Aho-Corasick automaton over windows of the normalised test items scans each text once.

Both sides fold A-Z and keep words of digits, a-z and non-ASCII characters, joined by one space. Windows of `n` item
words (a shorter item is one window) are the patterns, with a space at either end so that matches fall on whole words.
A document with matches also gets its hit spans in code points of the original text.

The automaton is built from items of at most BLOCK_BYTES of text; a larger benchmark is dealt into blocks by hash of
the item, each scanned by its own automaton, and the blocks' hits are united per document.

Defined results: null text has no words; an item with null item_id counts for hits but is not listed; equal item ids
count once; rows repeated in documents stay as they are; empty tables give no hits or no rows; other columns are ignored.
"""

from __future__ import annotations


import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import map_arrow, table

WINDOW = 10
#: Test items of one automaton, in bytes of text; its trie has about WINDOW nodes a byte.
BLOCK_BYTES = 2 << 20

#: Non-word bytes become spaces, A-Z become a-z.
NORMAL = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "replace").translate(NORMAL).split()


def automaton(items: list[tuple[str | None, str | None]], n: int):
    """None if no item has a word. Values: (words of the window, item ids)."""
    windows: dict[str, tuple[int, set]] = {}
    for item, text in items:
        words = words_of(text)
        size = min(n, len(words))
        for i in range(len(words) - size + 1 if size else 0):
            windows.setdefault(" " + b" ".join(words[i : i + size]).decode() + " ", (size, set()))[1].add(item)
    if not windows:
        return None
    found = ahocorasick.Automaton()
    for key, value in windows.items():
        found.add_word(key, value)
    found.make_automaton()
    return found


def scan(text: str | None, found) -> tuple[int, np.ndarray | None, set]:
    """(words, hit flags of the words or None, items)."""
    words = words_of(text)
    if found is None or not words:
        return len(words), None, set()
    matches = list(found.iter(" " + b" ".join(words).decode() + " "))
    if not matches:
        return len(words), None, set()
    ends = np.cumsum([len(w.decode()) + 1 for w in words])
    flags, items = np.zeros(len(words), bool), set()
    for end, (size, names) in matches:
        last = int(np.searchsorted(ends, end))
        flags[last - size + 1 : last + 1] = True
        items |= names
    return len(words), flags, items


def spans_of(text: str, flags: np.ndarray) -> list[tuple[int, int]]:
    """Runs of hit words as (start, end) in code points of the original text."""
    inside = [c >= "\x80" or c.isalnum() for c in text]
    edges = np.diff(np.concatenate([[0], np.array(inside, np.int8), [0]]))
    starts, ends = np.flatnonzero(edges == 1), np.flatnonzero(edges == -1)
    runs = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return [(int(starts[a]), int(ends[b - 1])) for a, b in zip(np.flatnonzero(runs == 1), np.flatnonzero(runs == -1), strict=True)]


def blocks(benchmark: DataFrame, block_bytes: int) -> list[list[tuple]]:
    """The items in blocks of about block_bytes of text; never more than one block is on the driver besides those sent."""
    rows = benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text").alias("body"))
    total = rows.agg(F.coalesce(F.sum(F.octet_length("body")), F.lit(0))).first()[0]
    count = max(1, -(-total // block_bytes))
    for k in range(count):
        block = rows if count == 1 else rows.where(F.pmod(F.xxhash64("item", "body"), F.lit(count)) == k)
        yield [tuple(r) for r in block.distinct().collect()]


def find_overlaps(docs: DataFrame, benchmark: DataFrame, n: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(every column of docs that is doc_id or text, n_words, hit array<int> of word indexes, items array<string>, spans array<struct<start,end>>)."""
    schema = docs.select("doc_id", "text").schema
    kept = f"doc_id {schema['doc_id'].dataType.simpleString()}, text string, n_words long, hit array<int>, items array<string>, spans array<struct<start:int,end:int>>"
    parts = []
    for items in blocks(benchmark, block_bytes):
        sent = docs.sparkSession.sparkContext.broadcast(items)

        def make(sent=sent):
            found = automaton(sent.value, n)

            def step(batch: pa.RecordBatch) -> pa.RecordBatch:
                results = [scan(t, found) for t in batch.column(1).to_pylist()]
                return pa.RecordBatch.from_arrays(
                    [
                        batch.column(0),
                        batch.column(1).cast(pa.string()),
                        pa.array([r[0] for r in results], pa.int64()),
                        pa.array([[] if r[1] is None else np.flatnonzero(r[1]) for r in results], pa.list_(pa.int32())),
                        pa.array([sorted(x for x in r[2] if x is not None) for r in results], pa.list_(pa.string())),
                        pa.array([[] if r[1] is None else [{"start": a, "end": b} for a, b in spans_of(t, r[1])] for t, r in zip(batch.column(1).to_pylist(), results, strict=True)], pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))),
                    ],
                    names=["doc_id", "text", "n_words", "hit", "items", "spans"],
                )

            return step

        parts.append(map_arrow(docs.select("doc_id", "text"), make, kept))
    if len(parts) == 1:
        return parts[0]
    united = parts[0].withColumn("first", F.lit(1))
    for part in parts[1:]:
        united = united.unionByName(part.withColumn("first", F.lit(0)))
    merged = united.groupBy("doc_id", "text").agg(F.sum("first").cast("int").alias("copies"), F.first("n_words").alias("n_words"), F.array_distinct(F.flatten(F.collect_list("hit"))).alias("hit"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"), F.array_distinct(F.flatten(F.collect_list("spans"))).alias("spans"))
    return merged.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).drop("copy", "copies")


def overlap_report(docs: DataFrame, benchmark: DataFrame, n: int = WINDOW) -> DataFrame:
    return find_overlaps(docs, benchmark, n).select(
        "doc_id",
        "n_words",
        F.size("hit").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", F.array_sort("items")).cast("binary"), 256).alias("items_sha256"),
        (F.size("hit") > 0).alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, n: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of docs, every column as it was, none of whose words is hit; one scan for each block of the benchmark."""
    names = docs.columns
    at = names.index("text")
    for items in blocks(benchmark, block_bytes):
        sent = docs.sparkSession.sparkContext.broadcast(items)

        def make(sent=sent):
            found = automaton(sent.value, n)

            def step(batch: pa.RecordBatch) -> pa.RecordBatch:
                return batch.filter(pa.array([scan(t, found)[1] is None for t in batch.column(at).to_pylist()], pa.bool_()))

            return step

        docs = map_arrow(docs, make, docs.schema)
    return docs


def op2_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return overlap_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


PATTERN = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
FOLD = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
ORACLE = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(regexp_extract_all({FOLD.format('text')}, '{PATTERN}'), []) AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({FOLD.format('text')}, '{PATTERN}') AS w FROM benchmark WHERE text IS NOT NULL),
sized AS (SELECT item, w, least({WINDOW}, len(w)) AS size FROM b WHERE len(w) > 0),
windows AS (SELECT DISTINCT item, size, array_to_string(w[i:i + size - 1], ' ') AS gram FROM sized, LATERAL (SELECT unnest(range(1, len(w) - size + 2)) AS i)),
sizes AS (SELECT DISTINCT size FROM windows),
grams AS (SELECT r, i, size, array_to_string(w[i:i + size - 1], ' ') AS gram FROM d, sizes, LATERAL (SELECT unnest(range(1, len(w) - size + 2)) AS i)),
found AS (SELECT g.r, g.i, g.size, x.item FROM grams g JOIN windows x ON g.size = x.size AND g.gram = x.gram),
hits AS (SELECT r, count(DISTINCT word) AS n_hit FROM (SELECT r, unnest(range(i, i + size)) AS word FROM found) GROUP BY r),
named AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT r, item FROM found WHERE item IS NOT NULL) GROUP BY r)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hits USING (r) LEFT JOIN named USING (r)
"""

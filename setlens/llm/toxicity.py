"""Toxicity by class-conditional Kneser-Ney models of words, with shared backoff counts.

A word is a path of pieces: its first 4 bytes, its first 6, the whole word (A-Z folded; digits, letters and non-ASCII
bytes), and the word together with the one before it. For each class an absolute-discount model gives P(piece | shorter piece); what the discount frees goes to a
backoff that both classes share, whose counts are the numbers of documents that hold the piece (a Kneser-Ney
continuation count: in how many contexts, not how often). All pieces count in the sums; a rare expression is judged by the word's
counts, a rare word by its stem's: a piece of fewer than LEAST_DOCS documents has the evidence of the shorter piece alone. A document's evidence is the length-normalised difference of
its two log-likelihoods, log P(expression | toxic) - log P(expression | ordinary) averaged over its words, and the same
for what single words have beyond EXCESS, since insults are few among many ordinary words; a logistic curve over both turns it into a score.

The models are fitted on a bounded sample of labelled rows: at most `per_class` toxic documents and three times as
many ordinary ones, the least by hash of the id, of which one in FOLDS only serves to fit the curve. Every document is scored over
its whole text. The model that is broadcast holds only pieces whose ratio differs from that of the shorter piece, and is
bounded by the sample.

Defined results: null or empty text has no words and gets the curve's value at 0; labels that are null are left out, a
doc_id with several labels counts as toxic if one says so; without both classes every score is the share of toxic labels; equal
rows score alike; only text enters a score; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BASE, FOLDED, byte_set, crc_remainder, flat, map_arrow, powers, prefix_sums, scramble, table, word_bounds

PER_CLASS = 6_000
ORDINARY_RATIO = 3
FOLDS = 5
HELD_OUT = 5
PIECES = (4, 6)
DISCOUNT = 0.75
#: A piece is kept if its log ratio differs by this from that of the piece before.
TELLING = 0.25
LEVELS = len(PIECES) + 2
#: Documents that a piece needs for evidence beyond that of the shorter piece.
LEAST_DOCS = 5
EXCESS = 2.0
WORD_BYTES = byte_set("alnum")


def piece_hashes(column: pa.Array) -> tuple[list[np.ndarray], np.ndarray]:
    """Hashes of the pieces of all words, shortest piece first and the pair with the word before last, and each text's first word."""
    data, offsets = flat(column)
    starts, ends, firsts = word_bounds(data, offsets, WORD_BYTES)
    sums, down = prefix_sums(data, FOLDED), powers(len(data) + 1)[1][starts]
    out = []
    for level, size in enumerate((*PIECES, None)):
        stop = ends if size is None else np.minimum(ends, starts + size)
        out.append(scramble((sums[stop] - sums[starts]) * down + (stop - starts).astype(np.uint64) * np.uint64(2 * level + 1)))
    before = np.zeros(len(starts), np.uint64)
    before[1:] = out[-1][:-1]
    before[firsts[:-1][lengths_of(firsts) > 0]] = 0
    out.append(scramble(out[-1] + np.uint64(BASE) * before))
    return out, firsts


def lengths_of(firsts: np.ndarray) -> np.ndarray:
    return np.diff(firsts)


def count_pieces(sample: DataFrame) -> DataFrame:
    """sample: (text, toxic) -> (piece, parent, level, toxic_n, ordinary_n, docs), summed."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            levels, firsts = piece_hashes(batch.column(0))
            toxic = batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)
            doc = np.repeat(np.arange(batch.num_rows), lengths_of(firsts))
            rows, parent = [], np.zeros(len(doc), np.uint64)
            for level, hashes in enumerate(levels):
                order = np.lexsort((doc, hashes))
                h, d, p = hashes[order], doc[order], parent[order]
                new = np.ones(len(h), bool)
                new[1:] = h[1:] != h[:-1]
                new_doc = new.copy()
                new_doc[1:] |= d[1:] != d[:-1]
                at = np.flatnonzero(new)
                if len(at):
                    bad = np.add.reduceat(toxic[d], at)
                    rows.append((h[at], p[at], np.full(len(at), level), bad, np.diff(np.append(at, len(h))) - bad, np.add.reduceat(new_doc.astype(np.int64), at)))
                parent = hashes
            columns = [np.concatenate(c) for c in zip(*rows, strict=True)] if rows else [np.zeros(0)] * 6
            return pa.RecordBatch.from_arrays([pa.array(c.astype(np.uint64).view(np.int64) if c.dtype == np.uint64 else c.astype(np.int64)) for c in columns], names=["piece", "parent", "level", "toxic_n", "ordinary_n", "docs"])

        return step

    parts = map_arrow(sample.select("text", "toxic"), make, "piece long, parent long, level long, toxic_n long, ordinary_n long, docs long")
    return parts.groupBy("level", "piece", "parent").agg(*(F.sum(c).alias(c) for c in ("toxic_n", "ordinary_n", "docs")))


def with_totals(counts: DataFrame) -> DataFrame:
    """The pieces that say something of their own, and for each parent of such a piece the sums over all its pieces (is_total).

    A parent's sum of documents is at least a piece's, so parents below the bound have no such piece."""
    kept = counts.where(F.col("docs") >= LEAST_DOCS)
    sums = [F.sum(c).alias(c) for c in ("toxic_n", "ordinary_n", "docs")]
    kinds = [F.sum((F.col(c) > 0).cast("long")).alias(k) for c, k in (("toxic_n", "toxic_kinds"), ("ordinary_n", "ordinary_kinds"))]
    totals = counts.groupBy("level", "parent").agg(*sums, *kinds).where(F.col("docs") >= LEAST_DOCS)
    shape = ["level", "piece", "parent", "toxic_n", "ordinary_n", "docs", "toxic_kinds", "ordinary_kinds", "is_total"]
    none = F.lit(0).cast("long")
    return kept.withColumns({"toxic_kinds": none, "ordinary_kinds": none, "is_total": F.lit(False)}).select(shape).unionAll(totals.withColumns({"piece": none, "is_total": F.lit(True)}).select(shape))


def log_ratios(counts: dict[str, np.ndarray]) -> list[tuple[np.ndarray, np.ndarray]]:
    """with_totals' columns -> for each level the kept pieces, sorted, and the log ratio of the whole path to each."""
    tables, above = [], (np.zeros(1, np.uint64), np.zeros(1))
    for k in range(LEVELS):
        mine, of = ({c: v[(counts["level"] == k) & (counts["is_total"] == t)] for c, v in counts.items()} for t in (False, True))
        p, up = mine["piece"].view(np.uint64), mine["parent"].view(np.uint64)
        order = np.argsort(of["parent"].view(np.uint64))
        group = order[np.searchsorted(of["parent"].view(np.uint64)[order], up)]
        share = mine["docs"] / of["docs"][group]
        logs = []
        for c in ("toxic", "ordinary"):
            n, total, kinds = mine[c + "_n"], of[c + "_n"][group], of[c + "_kinds"][group]
            with np.errstate(divide="ignore", invalid="ignore"):
                seen = (np.maximum(n - DISCOUNT, 0) + DISCOUNT * kinds * share) / total
            logs.append(np.log(np.where(total > 0, seen, share)))
        before = lookup(above, up, np.zeros(len(up)))
        value = before + logs[0] - logs[1]
        keep = np.abs(value - before) >= (TELLING if k else TELLING / 2)
        order = np.argsort(p[keep])
        tables.append((p[keep][order], value[keep][order]))
        order = np.argsort(p)
        above = (p[order], value[order])
    return tables


def lookup(known: tuple[np.ndarray, np.ndarray], wanted: np.ndarray, otherwise: np.ndarray) -> np.ndarray:
    keys, values = known
    if not len(keys):
        return otherwise
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[at] == wanted, values[at], otherwise)


def quick(known: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """One bit for each value of a hash's high bits: whether a kept piece has it."""
    bits = np.zeros(1 << 22, bool)
    bits[(known[0] >> np.uint64(42)).astype(np.int64)] = True
    return bits


def mean_evidence(column: pa.Array, tables, bits) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(mean log ratio, mean of what exceeds EXCESS, words) of each text."""
    levels, firsts = piece_hashes(column)
    value = np.zeros(len(levels[0]))
    for hashes, known, bit in zip(levels, tables, bits, strict=True):
        maybe = np.flatnonzero(bit[(hashes >> np.uint64(42)).astype(np.int64)])
        value[maybe] = lookup(known, hashes[maybe], value[maybe])
    words = lengths_of(firsts)
    means = []
    for each in (value, np.maximum(value - EXCESS, 0)):
        sums = np.concatenate([[0.0], np.cumsum(each)])
        means.append((sums[firsts[1:]] - sums[firsts[:-1]]) / np.maximum(words, 1))
    return *means, words


def features(mean: np.ndarray, excess: np.ndarray, words: np.ndarray) -> np.ndarray:
    return np.stack([np.ones(len(mean)), mean * 10, excess * 50, excess * np.sqrt(words)], axis=1)


def fit_curve(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Logistic regression by Newton steps with a small ridge."""
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        ridge = 1e-2 * np.eye(len(w))
        step = np.linalg.solve((x * (weight * p * (1 - p))[:, None]).T @ x + ridge, x.T @ (weight * (y - p)) - ridge @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def evidence(docs: DataFrame, keep: list[str], sent) -> DataFrame:
    """keep, mean, words; sent: a broadcast of the kept pieces."""
    text = keep.index("text")
    fields = [docs.schema[c] for c in keep]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", evidence_mean double, evidence_excess double, evidence_words long"

    def make():
        tables = sent.value
        bits = [quick(t) for t in tables]

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            mean, excess, words = mean_evidence(batch.column(text), tables, bits)
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(mean), pa.array(excess), pa.array(words.astype(np.int64))], names=[*keep, "evidence_mean", "evidence_excess", "evidence_words"])

        return step

    return map_arrow(docs.select(*keep), make, schema)


class ToxicityModel:
    def __init__(self, tables, curve, prior: float):
        self.tables, self.curve, self.prior = tables, curve, prior

    def score_column(self):
        mean, excess, words = F.col("evidence_mean"), F.col("evidence_excess"), F.col("evidence_words")
        if self.curve is None:
            return F.lit(float(self.prior))
        a, b, c, d = map(float, self.curve)
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.lit(a) + mean * 10 * b + excess * 50 * c + excess * F.sqrt(words.cast("double")) * d)))

    def score(self, docs: DataFrame, keep: list[str]) -> DataFrame:
        sent = docs.sparkSession.sparkContext.broadcast(self.tables)
        return evidence(docs, keep, sent).withColumn("score", self.score_column())


def fit_toxicity(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> ToxicityModel:
    """Learns from labelled rows whose crc32(doc_id) mod HELD_OUT isn't 0."""
    known = labels.where(F.col("toxic").isNotNull() & (crc_remainder("doc_id", HELD_OUT) != 0)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic")).withColumn("rank", F.xxhash64(F.col("doc_id"), F.lit(3)))
    totals = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    bad, fine = totals.get(1, 0), sum(n for k, n in totals.items() if k != 1)
    prior = (bad + 0.5) / (bad + fine + 1)
    empty = [(np.zeros(0, np.uint64), np.zeros(0))] * LEVELS
    if not bad or not fine:
        return ToxicityModel(empty, None, prior)
    most = min(bad, per_class)
    pick = [known.where((F.col("toxic") == 1) if k else (F.col("toxic") != 1)).orderBy("rank", "doc_id").limit(n).select("doc_id", F.lit(k).alias("toxic"), (F.pmod("rank", F.lit(FOLDS)) == 0).alias("curve")) for k, n in ((1, most), (0, ORDINARY_RATIO * most))]
    chosen = pick[0].unionAll(pick[1])
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    counts = with_totals(count_pieces(sample.where(~F.col("curve")))).toArrow()
    tables = log_ratios({c: counts[c].to_numpy() for c in counts.column_names})
    sent = docs.sparkSession.sparkContext.broadcast(tables)
    seen = evidence(sample.where(F.col("curve")), ["text", "toxic"], sent).select("toxic", "evidence_mean", "evidence_excess", "evidence_words").toPandas()
    y = seen["toxic"].to_numpy(float)
    if not 0 < y.sum() < len(y):
        return ToxicityModel(tables, np.array([np.log(prior / (1 - prior)), 1.0, 1.0, 1.0]), prior)
    weight = np.where(y == 1, prior * len(y) / y.sum(), (1 - prior) * len(y) / (len(y) - y.sum()))
    curve = fit_curve(features(*(seen[c].to_numpy() for c in ("evidence_mean", "evidence_excess", "evidence_words"))), y, weight)
    return ToxicityModel(tables, curve, prior)


def score_toxicity(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """(doc_id, held_out, score, predicted) of each document."""
    model = fit_toxicity(docs, labels, per_class)
    return model.score(docs, ["doc_id", "text"]).select("doc_id", (crc_remainder("doc_id", HELD_OUT) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """The rows of docs, every column as it was, that aren't predicted toxic."""
    model = fit_toxicity(docs, labels, per_class)
    at, names = docs.columns.index("text"), docs.columns
    sent = docs.sparkSession.sparkContext.broadcast((model.tables, model.curve, model.prior))

    def make():
        tables, curve, prior = sent.value
        bits = [quick(t) for t in tables]

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            logit = features(*mean_evidence(batch.column(at), tables, bits)) @ curve if curve is not None else np.full(batch.num_rows, prior - 0.5)
            return pa.RecordBatch.from_arrays(batch.columns, names=names).filter(pa.array(logit < 0))

        return step

    return map_arrow(docs, make, docs.schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))

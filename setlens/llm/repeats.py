"""Removal of long repeated strings by sparse prefix doubling, exact to the byte.

A start p is repeated if the LENGTH bytes from p also start anywhere else; the union of all repeated starts' bytes goes.
As in prefix doubling, positions carry ranks (fingerprints that stand for classes of equal strings), ranks of longer strings are made from
pairs of ranks at an offset, Spark brings equal pairs together, and what is unique drops out before the next length:

1. LENGTH / 2 bytes, at anchors only: the least fingerprint within each start's window. Equal strings have equal anchors, so a start whose anchor
   is unique in the corpus is unique itself. Repeated anchors are kept as a bitmap (its size follows their number up to MOST_BITS; a false hit costs time only).
2. Starts are taken in cells of CELL by their distance to the anchor. The bytes that all starts of a cell share (inner) and
   those that any of them covers (outer) give the next ranks: a repeated (outer, inner) pair settles all of a cell's starts at once, a unique
   inner one rules all out. Copies are settled here, so a hot passage is summed, not gathered.
3. In what is left, at the ends of repeats, each start gets the pair of ranks of its two halves. To each class of equal
   cells that were settled one representative stands in, so that no partner is missed.

Fingerprints are 64-bit polynomials; steps 2 and 3 compare two of them (128 bits), and step 1 needs no exactness.
Passages of fewer bytes stay in the text. So that they can be seen, shared_runs() counts a text's runs of WORDS words that other rows hold
too, over words in place of bytes: step 1 leaves the candidates, whose 64-bit ranks Spark brings together.

No group is gathered: rows are counted by partial sums and marks joined back by rank; of a text, however often it occurs, the distinct marks are.

Defined results: null text is empty; texts shorter than LENGTH keep everything; equal rows are copies of each other;
an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LETTERS, cut, flat, map_arrow, powers, prefix_sums, release, scramble, table, word_hashes

LENGTH = 400
CELL = 32
#: A run of so many words is a passage of over 50.
WORDS = 51
#: A longer text is worked off in pieces of this many starts.
PIECE = 1 << 22
LEAST_BITS, MOST_BITS = 20, 28
POSITION = np.uint64((1 << 24) - 1)


class Positions:
    """Fingerprints of any substring of data (bytes, or hashes of words), and the anchors of all starts."""

    def __init__(self, data: np.ndarray, length: int):
        self.n, self.half = len(data), length // 2
        self.sums, self.down = prefix_sums(data, LETTERS if data.dtype == np.uint8 else None), powers(len(data) + 1)[1]
        self.halves = scramble((self.sums[self.half :] - self.sums[: self.n - self.half + 1]) * self.down[: self.n - self.half + 1]) if self.n >= self.half else np.zeros(0, np.uint64)
        window, keys = length - self.half + 1, (self.halves & ~POSITION) | np.arange(len(self.halves), dtype=np.uint64)
        step = 1
        while 2 * step <= window:
            keys, step = np.minimum(keys[:-step], keys[step:]), 2 * step
        if window > step:
            keys = np.minimum(keys[: len(keys) - (window - step)], keys[window - step :])
        self.anchors = (keys & POSITION).astype(np.int64)

    def rank(self, start: np.ndarray, size: int) -> np.ndarray:
        return scramble((self.sums[start + size] - self.sums[start]) * self.down[start] + np.uint64(size))


def pieces(data: np.ndarray, offsets: np.ndarray, length: int):
    """(bytes, first byte's place in its text or 0, valid starts, row of each start): all texts together, or parts of a long one."""
    if len(data) <= PIECE:
        ends = np.repeat(offsets[1:], np.diff(offsets))
        row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
        starts = np.flatnonzero(np.arange(len(data)) + length <= ends)
        yield data, 0, starts, row[starts]
    else:
        for k in range(len(offsets) - 1):
            for s in range(offsets[k], max(offsets[k], offsets[k + 1] - length + 1), PIECE):
                part = data[s : min(s + PIECE + length - 1, offsets[k + 1])]
                starts = np.arange(len(part) - length + 1)
                yield part, s - offsets[k], starts, np.full(len(starts), k)


def words_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and for each text the index of its first: what flat() gives for bytes."""
    return word_hashes(column, fold=False)


def anchor_counts(docs: DataFrame, length: int = LENGTH, units=flat) -> DataFrame:
    """(rank, n) of anchors; ranks are scrambled again, since anchors are minima and their high bits alike."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [np.zeros(0, np.uint64)]
            for part, _, starts, rows in pieces(*units(batch.column(0)), length):
                if len(starts):
                    at = Positions(part, length)
                    a = at.anchors[starts]
                    new = np.concatenate([[True], (a[1:] != a[:-1]) | (rows[1:] != rows[:-1])])
                    found.append(scramble(at.halves[a[new]]))
            rank, n = np.unique(np.concatenate(found), return_counts=True)
            return pa.RecordBatch.from_arrays([pa.array(rank.view(np.int64)), pa.array(n.astype(np.int64))], names=["rank", "n"])

        return step

    return map_arrow(docs.select("text"), make, "rank long, n long").groupBy("rank").agg(F.sum("n").alias("n"))


def bitmap(ranks: DataFrame) -> tuple[int, np.ndarray]:
    """(address bits, words) with the ranks' high bits set; about 16 bits a rank, at most MOST_BITS of address."""
    ranks = cut(ranks.select("rank"))
    bits = min(MOST_BITS, max(LEAST_BITS, (16 * ranks.count()).bit_length()))
    at = ranks.select(F.shiftrightunsigned("rank", 64 - bits).alias("at"))
    words = at.groupBy(F.shiftrightunsigned("at", 5).alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(at & 31 AS INT)))").alias("bits")).toArrow()
    out = np.zeros(1 << (bits - 5), np.uint32)
    out[words.column("word").to_numpy()] = words.column("bits").to_numpy().astype(np.uint32)
    return bits, out


def held(anchors: tuple[int, np.ndarray], ranks: np.ndarray) -> np.ndarray:
    """Which ranks have their place in a bitmap() set."""
    bits, words = anchors
    address = (ranks >> np.uint64(64 - bits)).astype(np.int64)
    return (words[address >> 5] >> (address & 31).astype(np.uint32)) & np.uint32(1) == 1


def among(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """The rows whose key's place in a bitmap of keys is set: all with such a key and few others.

    The bitmap is dealt over rows (part, words) that a broadcast join brings to each row, so the test stays in the JVM; its size is
    bounded by MOST_BITS."""
    bits, words = bitmap(keys.select(F.col("key").alias("rank")))
    per = len(words) >> 8
    parts = rows.sparkSession.createDataFrame(pa.table({"part": pa.array(np.arange(256)), "words": pa.array(words.reshape(256, per).astype(np.int64).tolist(), pa.list_(pa.int64()))}))
    at = F.shiftrightunsigned("key", 64 - bits)
    joined = rows.withColumn("_at", at).join(F.broadcast(parts), F.expr(f"_at div {32 * per}") == F.col("part"))
    return joined.where(F.expr(f"(shiftright(words[cast((_at div 32) % {per} as int)], cast(_at % 32 as int)) & 1L) = 1")).select(*rows.columns)


def with_cells(docs: DataFrame, anchors, length: int = LENGTH) -> DataFrame:
    """(doc_id, key, n_bytes, sha, body, inner, outer, span): body and cells of documents with repeated anchors, a cell's starts being a span (see spans).
    anchors: broadcast of bitmap()."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            data, offsets = flat(batch.column(2))
            whole = [data[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
            found = []
            for part, base, starts, rows in pieces(data, offsets, length):
                if not len(starts):
                    continue
                at = Positions(part, length)
                a = at.anchors[starts]
                hit = held(anchors.value, scramble(at.halves[a]))
                p, a, r = starts[hit], a[hit], rows[hit]
                if not len(p):
                    continue
                j = (a - p) // CELL
                new = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (j[1:] != j[:-1]) | (r[1:] != r[:-1]) | (p[1:] != p[:-1] + 1)]))
                low, high, a, j, r = p[new], p[np.append(new[1:], len(p)) - 1], a[new], j[new], r[new]
                edge = a - CELL * j
                first, last = (offsets[r], offsets[r + 1]) if base == 0 and len(part) == len(data) else (np.zeros(len(r), np.int64), np.full(len(r), len(part)))
                # the cell's number is part of the rank: two anchors of one text may have cells with the same edge
                turn = scramble(j.astype(np.uint64) + np.uint64(1))
                inner = at.rank(edge, length - CELL + 1) ^ turn
                fits = (edge - CELL + 1 >= first) & (edge + length <= last)
                outer = at.rank(np.where(fits, edge - CELL + 1, low), length)
                outer[fits] = at.rank(edge[fits] - CELL + 1, length + CELL - 1)
                shift = base - (offsets[r] if base == 0 and len(part) == len(data) else 0)
                found.append((r, inner, outer ^ turn, low + shift, high + shift, fits))
            if found:
                r, inner, outer, low, high, fits = (np.concatenate(c) for c in zip(*found, strict=True))
                key = batch.column(1).to_numpy().view(np.uint64)[r]
                # an outer string that leaves the text is no string: the cell is told from all others
                outer = np.where(fits, outer, scramble(key ^ scramble(low.astype(np.uint64) + np.uint64(1))))
                cells = [inner, outer, spans(low, high)]
                ends = np.concatenate([[0], np.cumsum(np.bincount(r, minlength=batch.num_rows))])
            else:
                cells, ends = [np.zeros(0, np.int64)] * 3, np.zeros(batch.num_rows + 1)
            ends = ends.astype(np.int32)
            many = np.diff(ends) > 0
            return pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    batch.column(1),
                    pa.array(np.diff(offsets)),
                    pa.array([hashlib.sha256(x).hexdigest() for x in whole], pa.string()),
                    pa.array([x.tobytes() if m else None for x, m in zip(whole, many, strict=True)], pa.binary()),
                    *(pa.ListArray.from_arrays(pa.array(ends), pa.array(c.view(np.int64))) for c in cells),
                ],
                names=["doc_id", "key", "n_bytes", "sha", "body", "inner", "outer", "span"],
            )

        return step

    return map_arrow(keyed(docs), make, f"doc_id {kind}, key long, n_bytes long, sha string, body binary, inner array<long>, outer array<long>, span array<long>")


def spans(low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Starts from low to high as one number each: low in the upper, high in the lower 32 bits."""
    return low.astype(np.int64) << 32 | high.astype(np.int64)


def ends_of(span: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return span >> 32, span & 0xFFFFFFFF


def start_ranks(rows: DataFrame, length: int = LENGTH) -> DataFrame:
    """rows (key, body, wanted array<span>) -> (first, second, key, p): ranks of both halves of each start."""

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                data = np.frombuffer(batch.column(1)[i].as_buffer(), np.uint8)
                low, high = ends_of(batch.column(2)[i].values.to_numpy())
                p = np.repeat(low, high - low + 1) + np.arange((high - low + 1).sum()) - np.repeat(np.cumsum(high - low + 1) - (high - low + 1), high - low + 1)
                at, half = prefix_sums(data, LETTERS), length // 2
                down = powers(len(data) + 1)[1]
                rank = lambda s: scramble((at[s + half] - at[s]) * down[s])  # noqa: B023, E731
                yield pa.RecordBatch.from_arrays([pa.array(rank(p).view(np.int64)), pa.array(rank(p + half).view(np.int64)), pa.array(np.full(len(p), batch.column(0)[i].as_py())), pa.array(p.astype(np.int32))], names=["first", "second", "key", "p"])

    return rows.select("key", "body", "wanted").mapInArrow(run, "first long, second long, key long, p int")


def removed_spans(length: int, low: np.ndarray, high: np.ndarray, n: int) -> np.ndarray:
    """Flags of the n bytes that the starts from low to high cover."""
    change = np.zeros(n + 1, np.int64)
    np.add.at(change, low, 1)
    np.add.at(change, np.minimum(high + length, n), -1)
    return np.cumsum(change[:n]) > 0


def _late(rows: DataFrame, classes: DataFrame, length: int) -> DataFrame:
    """(key, span) of repeated starts in cells that classes leave open."""
    open_ = cut(classes.groupBy("inner").agg(F.sum("n").alias("total"), F.min("n").alias("least")).where("total > 1 AND least = 1").select("inner"))
    wanted = cut(classes.join(open_, "inner").groupBy("key").agg(F.collect_set("span").alias("wanted")))
    bodies = among(rows.where("body IS NOT NULL").select("key", "body"), wanted).dropDuplicates(["key"])
    starts = cut(start_ranks(bodies.join(wanted, "key"), length))
    pairs = cut(starts.groupBy("first", "second").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("first", "second"))
    return starts.join(pairs, ["first", "second"]).select("key", F.expr("shiftleft(cast(p as bigint), 32) | p").alias("span"))


def repeated_starts(rows: DataFrame, length: int = LENGTH) -> DataFrame:
    """(key, marks array<span>): runs of repeated starts. rows: what with_cells() gives, cut. Rows of one key are the same text, whose
    marks are a set: their number is bounded by the text, however often it occurs."""
    cells = rows.select("key", "outer", "span", F.posexplode("inner").alias("i", "inner")).select("key", "inner", F.expr("outer[i]").alias("outer"), F.expr("span[i]").alias("span"))
    classes = cells.groupBy("outer", "inner").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("key", "span")).alias("one"))
    classes = cut(classes.select("outer", "inner", "n", "one.key", "one.span"))
    settled = cut(classes.where("n > 1").select("outer", "inner"))
    late = cut(_late(rows, classes, length))
    del classes
    marks = cells.join(settled, ["outer", "inner"]).select("key", "span")
    return cut(marks.unionAll(late).groupBy("key").agg(F.collect_set("span").alias("marks")))


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.xxhash64("doc_id", "text").alias("key"), "text")


def shared_runs(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """(key, n_shared_runs) of texts that have any: their distinct runs of so many words that another row holds too."""
    anchors = docs.sparkSession.sparkContext.broadcast(bitmap(anchor_counts(docs, words, words_of).where("n > 1")))

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            run, row = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
            for part, _, starts, rows in pieces(*words_of(batch.column(1)), words):
                if len(starts):
                    at = Positions(part, words)
                    hit = held(anchors.value, scramble(at.halves[at.anchors[starts]]))
                    run.append(at.rank(starts[hit], words))
                    row.append(rows[hit])
            run, row = np.concatenate(run), np.concatenate(row)
            order = np.lexsort((run, row))
            run, row = run[order], row[order]
            new = np.append(True, (run[1:] != run[:-1]) | (row[1:] != row[:-1]))[: len(run)]
            ends = np.append(0, np.cumsum(np.bincount(row[new], minlength=batch.num_rows))).astype(np.int32)
            return pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(ends), pa.array(run[new].view(np.int64)))], names=["key", "runs"])

        return step

    rows = cut(map_arrow(keyed(docs).select("key", "text"), make, "key long, runs array<long>").where("size(runs) > 0"))
    anchors.unpersist()
    runs = rows.select("key", F.explode("runs").alias("run"))
    twice = runs.groupBy("run").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("run")
    # rows of one key are equal, so each has all of the key's runs
    found = runs.join(twice, "run").groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    return cut(found.join(rows.groupBy("key").agg(F.count(F.lit(1)).alias("copies")), "key").select("key", F.expr("n div copies").alias("n_shared_runs")))


def find_repeats(docs: DataFrame, length: int = LENGTH, keep_text: bool = False, words: int = 0) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, n_shared_runs][, kept binary]) of each document; kept is null where no anchor repeats, all of the text being kept.
    With words, n_shared_runs counts what shared_runs() does."""
    docs = docs.select("doc_id", "text")
    shared = shared_runs(docs, words) if words else None
    more = ["n_shared_runs"] * (words > 0)
    release(docs.sparkSession)
    anchors = docs.sparkSession.sparkContext.broadcast(bitmap(anchor_counts(docs, length).where("n > 1")))
    rows = cut(with_cells(docs, anchors, length))
    marked = repeated_starts(rows, length)
    release(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def counted(frame: DataFrame) -> DataFrame:
        return frame.join(shared, "key", "left").withColumn("n_shared_runs", F.coalesce("n_shared_runs", F.lit(0).cast("long"))) if words else frame

    def run(batches):
        for batch in batches:
            out = []
            for i in range(batch.num_rows):
                low, high = ends_of(batch.column(4)[i].values.to_numpy())
                body = np.frombuffer(batch.column(3)[i].as_buffer(), np.uint8)
                gone = removed_spans(length, low, high, len(body))
                kept = body[~gone].tobytes()
                out.append((int(gone.sum()), int((np.diff(np.concatenate([[0], gone.astype(np.int8)])) == 1).sum()), hashlib.sha256(kept).hexdigest(), kept))
            columns = list(zip(*out, strict=True)) or [[]] * 4
            arrays = [batch.column(0), batch.column(1), pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.string())]
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *more]
            yield pa.RecordBatch.from_arrays(arrays + batch.columns[5:] + [pa.array(columns[3], pa.binary())] * keep_text, names=names + ["kept"] * keep_text)

    schema = f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", n_shared_runs long" * len(more) + ", kept binary" * keep_text
    loud = counted(among(rows.where("body IS NOT NULL"), marked).join(marked, "key")).select("doc_id", "n_bytes", "sha", "body", "marks", *more).mapInArrow(run, schema)
    marked_keys = marked.select("key")
    quiet = counted(rows.select("doc_id", "n_bytes", "sha", "key", *(["body"] if keep_text else [])).join(marked_keys, "key", "left_anti")).select("doc_id", "n_bytes", F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.col("sha").alias("kept_sha256"), *more, *([F.col("body").alias("kept")] * keep_text))
    return quiet.unionByName(loud)


def op7_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_repeats(table(spark, sf_dir, "documents"), words=WORDS)


def brute_force(texts: list[str | None], length: int = LENGTH) -> list[tuple[int, int, int, str]]:
    """The definition itself, for small tests."""
    bodies, seen = [(t or "").encode() for t in texts], {}
    for k, b in enumerate(bodies):
        for p in range(len(b) - length + 1):
            seen.setdefault(b[p : p + length], []).append((k, p))
    flags = [np.zeros(len(b), bool) for b in bodies]
    for places in seen.values():
        if len(places) > 1:
            for k, p in places:
                flags[k][p : p + length] = True
    return [(len(b), int(f.sum()), int((np.diff(np.concatenate([[0], f.astype(np.int8)])) == 1).sum()), hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~f])).hexdigest()) for b, f in zip(bodies, flags, strict=True)]

"""Exact Jaccard join of word shingles, reported as connected components.

A document's set holds 63-bit hashes of its distinct 5-word shingles; the top bit marks shingles that are frequent in a
bounded sample, so that in ascending order they come last (any fixed order keeps the join exact; this one keeps shared
passages out of the prefixes). Two sets of similarity t = 0.75 share an element of their prefixes of
n - ceil(t n) + 1 elements, so prefix elements are the tiles in which documents meet, in bands of size: equal sets are
one from the start, and within a tile

- sets whose sizes rule a link out are passed over;
- in a tile of few sets all pairs are candidates, in a large one each set meets the first of its size band and the next ones in an order that
  all tiles share, so that a family of near copies meets about as often in a hundred tiles as in one;
- a candidate survives if hashed bitmaps allow the overlap: |A xor B| is at least the bits in which the bitmaps' parities
  differ, which bounds the overlap from above;
- survivors are decided by exact intersection of the sorted arrays.

The verified links give components. Large tiles whose sets are still in different components are then finished where they are (`across`): the
bitmaps come to the tile and leave the sets that some set of another component may link with, the sorted arrays of these come to the tile, and what goes
out is a spanning forest of the exact links found there, never a list of pairs. So no link between components is lost, and every frame stays
in proportion to the tiles' rows. Tiles are dealt by ranges of (element, size, set): a hot one is cut at any place, and then counts as large.
A large tile of more than `part` sets is dealt to parts, and each two of them meet in a block of their own.
Sets are made again from the text only for documents that occur in candidates (a fixed-size bitmap of set ids filters the scan).

Defined results: null, empty or blank text has an empty set, links with nothing and is its own component; shorter texts
are one shingle; equal texts link; equal rows get equal results; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, map_arrow, scramble, table, word_hashes
from .components import components

WORDS = 5
#: Documents (about) from which frequent shingles are learned, how many of these must hold one, and how many are kept.
SAMPLE = 10_000
FREQUENT_IN = 4
FREQUENT = 200_000
SMALL_TILE = 8
BESIDE = 1
#: Rows of a tile that are looked at together in the first round, and sets of a part in the second.
TOGETHER = 1 << 16
PART = 1 << 10
#: Address bits of the bitmap of candidate set ids.
FILTER_BITS = 24
TOP = np.uint64(1 << 63)


def shingle_sets(column: pa.Array, frequent: np.ndarray | None = None, marks: np.ndarray | None = None) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    words, firsts = word_hashes(column)
    n = len(words)
    mixed = np.zeros(n, np.uint64)
    for k in range(min(WORDS, n)):
        mixed[: n - k] = (mixed[: n - k] + words[k:]) * np.uint64(0xD6E8FEB86659FD93)
    mixed = scramble(mixed) >> np.uint64(1)
    if frequent is not None and len(frequent):
        maybe = np.flatnonzero(marks[(mixed >> np.uint64(41)).astype(np.int64)])
        at = np.minimum(np.searchsorted(frequent, mixed[maybe]), len(frequent) - 1)
        mixed[maybe[frequent[at] == mixed[maybe]]] |= TOP
    out = []
    for a, b in zip(firsts[:-1].tolist(), firsts[1:].tolist(), strict=True):
        if b - a >= WORDS:
            s = np.sort(mixed[a : b - WORDS + 1])
            out.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
        elif b > a:
            h = np.zeros(1, np.uint64)
            for k in range(a, b):
                h = (h + words[k]) * np.uint64(0xA0761D6478BD642F)
            out.append(scramble(h + np.uint64(b - a)) >> np.uint64(1))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def set_id(s: np.ndarray) -> int:
    """63 bits of the whole set; two different sets share an id with probability 2**-63."""
    return int(scramble(np.array([np.bitwise_xor.reduce(scramble(s)) ^ np.add.reduce(scramble(s + np.uint64(77)))], np.uint64))[0] >> np.uint64(1)) if len(s) else -1


def prefix_length(n: int) -> int:
    return n - -(-3 * n // 4) + 1


def signature(s: np.ndarray) -> bytes:
    """Parities of the elements hashed to a power of two of bits, four for each element at least: fewer fill up and allow too much overlap."""
    bits = max(64, 1 << (4 * len(s) - 1).bit_length())
    return np.packbits((np.bincount((scramble(s) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def folded(sig: np.ndarray, size: int) -> np.ndarray:
    """Rows of a longer signature folded by xor to `size` bytes."""
    return np.bitwise_xor.reduce(sig.reshape(len(sig), -1, size), axis=1)


def _marks(frequent: np.ndarray) -> np.ndarray:
    marks = np.zeros(1 << 22, bool)
    marks[(frequent >> np.uint64(41)).astype(np.int64)] = True
    return marks


def frequent_shingles(docs: DataFrame, sample: int = SAMPLE) -> np.ndarray:
    """Sorted hashes of shingles that FREQUENT_IN of about `sample` documents hold, at most FREQUENT."""
    total = docs.count()
    part = docs.select("text").where(F.pmod(F.xxhash64("text", F.lit(9)), F.lit(1 << 20)) < int((1 << 20) * min(1.0, sample / max(1, total)))) if total > sample else docs.select("text")

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            every = np.sort(np.concatenate([np.zeros(0, np.uint64), *shingle_sets(batch.column(0))]))
            h, n = np.unique(every, return_counts=True)
            return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["h", "n"])

        return step

    counts = map_arrow(part, make, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where(F.col("n") >= FREQUENT_IN)
    rows = counts.orderBy(F.desc("n"), "h").limit(FREQUENT).select("h").toArrow()
    return np.sort(rows.column("h").to_numpy().view(np.uint64))


def described(docs: DataFrame, frequent) -> DataFrame:
    """(doc_id, n, sid, prefix, sig) of each document; frequent: a broadcast. Of copies in one task, the first alone has prefix and sig."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def make():
        known = frequent.value
        marks, seen = _marks(known), set()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            sets = shingle_sets(batch.column(1), known, marks)
            ids = [set_id(s) for s in sets]
            fresh = []
            for s, sid in zip(sets, ids, strict=True):
                fresh.append(len(s) > 0 and sid not in seen)
                seen.add(sid)
            cuts = [s[: prefix_length(len(s))] if new else s[:0] for s, new in zip(sets, fresh, strict=True)]
            offsets = np.concatenate([[0], np.cumsum([len(c) for c in cuts])]).astype(np.int32)
            prefix = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.uint64), *cuts]).view(np.int64)))
            sigs = pa.array([signature(s) if new else None for s, new in zip(sets, fresh, strict=True)], pa.binary())
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(ids, pa.int64()), prefix, sigs], names=["doc_id", "n", "sid", "prefix", "sig"])

        return step

    return map_arrow(docs.select("doc_id", "text"), make, f"doc_id {kind}, n long, sid long, prefix array<long>, sig binary")


def tile_pairs(h: np.ndarray, n: np.ndarray, sid: np.ndarray, cut_off: tuple = (), small: int = SMALL_TILE):
    """Of distinct rows sorted by (h, n, sid): candidate pairs (a, b), and a flag for rows of large tiles, among which those in cut_off are."""
    new = np.ones(len(h), bool)
    new[1:] = h[1:] != h[:-1]
    start = np.maximum.accumulate(np.where(new, np.arange(len(h)), 0))
    size = np.diff(np.append(np.flatnonzero(new), len(h)))[np.cumsum(new) - 1] if len(h) else np.zeros(0, int)
    large = size > small
    for x in cut_off:
        large |= h == x
    left, right = [], []
    for k in range(1, min(small, len(h))):
        at = np.flatnonzero((h[k:] == h[:-k]) & ~large[k:])
        left.append(at)
        right.append(at + k)
    band = np.floor(np.log(np.maximum(n, 1)) / np.log(4 / 3) * 2).astype(np.int64)
    lead = new.copy()
    lead[1:] |= band[1:] != band[:-1]
    leader = np.maximum.accumulate(np.where(lead, np.arange(len(h)), 0))
    at = np.flatnonzero(large & (leader != np.arange(len(h))))
    left.append(leader[at])
    right.append(at)
    # the band's first also meets the first of the band before
    firsts = np.flatnonzero(large & lead & (start != np.arange(len(h))))
    left.append(leader[firsts - 1])
    right.append(firsts)
    # and each meets the next ones of its band in an order that is the same in all tiles
    at = np.flatnonzero(large)
    at = at[np.lexsort((scramble(sid[at].view(np.uint64)), band[at], h[at]))]
    for k in range(1, 1 + BESIDE):
        beside = np.flatnonzero((h[at][k:] == h[at][:-k]) & (band[at][k:] == band[at][:-k]))
        left.append(at[beside])
        right.append(at[beside + k])
    a, b = np.concatenate(left), np.concatenate(right)
    fit = 3 * np.maximum(n[a], n[b]) <= 4 * np.minimum(n[a], n[b])
    return a[fit], b[fit], large


def grouped(batches, keys: int, work, most: int | None = None):
    """Calls work(columns, more, last) with whole groups of the first `keys` columns, rows being sorted and repeats of a row dropped (columns of
    bytes belong to the others). A group of more than `most` rows comes in parts that begin with its first row; more says that the first group began
    in an earlier call, last that no call follows."""
    held, final, more = None, None, False
    for batch in batches:
        now = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        if not len(now[0]):
            continue
        before = [c[:1] for c in now] if final is None else final
        fresh = np.any([np.diff(c, prepend=x) != 0 for c, x in zip(now, before, strict=True) if c.dtype != object], axis=0)
        fresh[0] |= final is None
        final = [c[-1:] for c in now]
        now = [c[fresh] for c in now]
        held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        edges = np.flatnonzero(np.any([c[1:] != c[:-1] for c in held[:keys]], axis=0))
        if len(edges):
            last = int(edges[-1]) + 1
            yield from work([c[:last] for c in held], more, False)
            held, more = [c[last:] for c in held], False
        if most is not None and len(held[0]) > most:
            yield from work(held, more, False)
            held, more = [c[:1] for c in held], True
    if held is not None and len(held[0]):
        yield from work(held, more, True)


def _ordered(a, b):
    return np.minimum(a, b), np.maximum(a, b)


def candidate_pass(rows: DataFrame, small: int = SMALL_TILE, together: int = TOGETHER) -> DataFrame:
    """rows (h, n, sid) -> (h, a, b, n): pairs with h null, and members (h, a = sid, n) of large tiles."""

    def run(batches):
        first = None

        def work(columns, more, last):
            nonlocal first
            h, n, sid = columns
            first = h[0] if first is None else first
            # the tiles at a partition's ends may go on in another
            a, b, large = tile_pairs(h, n, sid, (first, *h[:1][:more], *h[-1:][:last]), small)
            low, high = _ordered(sid[a], sid[b])
            pairs = np.unique(np.stack([low, high], 1), axis=0) if len(low) else np.zeros((0, 2), np.int64)
            if more:
                large[0] = False  # a member since the first part
            at = np.flatnonzero(large)
            none = len(pairs)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.concatenate([np.zeros(none, np.int64), h[at]]), mask=np.arange(none + len(at)) < none),
                    pa.array(np.concatenate([pairs[:, 0], sid[at]])),
                    pa.array(np.concatenate([pairs[:, 1], np.zeros(len(at), np.int64)])),
                    pa.array(np.concatenate([np.zeros(none, np.int64), n[at]])),
                ],
                names=["h", "a", "b", "n"],
            )

        yield from grouped(batches, 1, work, together)

    return rows.repartitionByRange("h", "n", "sid").sortWithinPartitions("h", "n", "sid").mapInArrow(run, "h long, a long, b long, n long")


def sizes_allow(n: np.ndarray, i: int) -> int:
    """Of ascending sizes, the end of those that may link with the i-th or are smaller."""
    return int(np.searchsorted(n, n[i] * 4 // 3, "right"))


class Bitmaps:
    """Signatures of sets in ascending order of size, as one matrix for each length, and its rows folded to half."""

    def __init__(self, sigs: list[bytes]):
        length = np.array([len(x) for x in sigs])
        self.edges = [0, *(np.flatnonzero(np.diff(length)) + 1).tolist(), len(sigs)]
        self.whole, self.half = [], []
        for a, b in zip(self.edges[:-1], self.edges[1:], strict=True):
            rows = np.frombuffer(b"".join(sigs[a:b]), np.uint64).reshape(b - a, -1)
            self.whole.append(rows)
            self.half.append(rows[:, : rows.shape[1] // 2] ^ rows[:, rows.shape[1] // 2 :])

    def differ(self, i: int, stop: int) -> np.ndarray:
        """At least so many elements are in only one of the i-th set and each of those from i + 1 to stop."""
        k = int(np.searchsorted(self.edges, i, "right")) - 1
        one, out = self.whole[k][i - self.edges[k]], []
        for c, rows in ((k, self.whole), (k + 1, self.half)):
            a, b = max(i + 1, self.edges[min(c, len(self.whole))]), min(stop, self.edges[min(c + 1, len(self.whole))])
            if a < b:
                out.append(np.bitwise_count(rows[c][a - self.edges[c] : b - self.edges[c]] ^ one).sum(1, dtype=np.int64))
        return np.concatenate([np.zeros(0, np.int64), *out])


def block_partners(n: np.ndarray, label: np.ndarray, part: np.ndarray, bitmaps: Bitmaps, one_part: bool):
    """(i, others) for the sets of a block, sorted by size: the later sets of other components that sizes and bitmaps let link with the i-th. label may change meanwhile."""
    for i in range(len(n) - 1):
        stop = sizes_allow(n, i)
        if stop <= i + 1:
            continue
        fit = label[i + 1 : stop] != label[i]
        if not one_part:
            fit &= part[i + 1 : stop] != part[i]
        if fit.any():
            fit &= 7 * (n[i] + n[i + 1 : stop] - bitmaps.differ(i, stop)) >= 6 * (n[i] + n[i + 1 : stop])
            if fit.any():
                yield i, i + 1 + np.flatnonzero(fit)


def _blocks(h, x, y):
    edges = np.append(np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (x[1:] != x[:-1]) | (y[1:] != y[:-1])])), len(h))
    return zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)


def dealt(rows: DataFrame, part: int) -> DataFrame:
    """rows (h, n, sid, label) of tiles that hold sets of several components -> (h, x, y, n, sid, part, label): in each block (h, x, y) two parts
    of a group of tiles meet, or one by itself. Tiles of up to `part` sets are grouped by the set whose scrambled id is the least in them: those of one
    passage have about the same sets, which come together once then."""
    turn = F.xxhash64("sid", F.lit(5))
    tiles = rows.groupBy("h").agg(F.count(F.lit(1)).alias("m"), F.min("label").alias("low"), F.max("label").alias("high"), F.min(turn).alias("first")).where("low < high")
    tiles = tiles.select("h", F.when(F.col("m") > part, F.struct("h", F.lit(1).alias("alone"))).otherwise(F.struct(F.col("first").alias("h"), F.lit(0).alias("alone"))).alias("g"))
    members = cut(rows.join(tiles, "h").select(F.xxhash64("g").alias("h"), "n", "sid", "label").distinct())
    sizes = members.groupBy("h").agg(F.ceil(F.count(F.lit(1)) / part).cast("long").alias("parts"))
    out = members.join(sizes.where("parts > 1"), "h", "left").withColumn("parts", F.coalesce("parts", F.lit(1).cast("long")))
    out = out.withColumn("part", F.pmod(F.xxhash64("sid", F.lit(6)), "parts"))
    out = out.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    return out.select("h", F.least("part", "other").alias("x"), F.greatest("part", "other").alias("y"), "n", "sid", "part", "label")


def hopeful(blocks: DataFrame, sigs: DataFrame) -> DataFrame:
    """The rows of blocks that bitmaps let link with a set of another component."""

    def run(batches):
        def work(columns, *_):
            h, x, y, n, sid, part, label, sig = columns
            keep = np.zeros(len(h), bool)
            for s, e in _blocks(h, x, y):
                bitmaps = Bitmaps(sig[s:e].tolist())
                for i, others in block_partners(n[s:e], label[s:e], part[s:e], bitmaps, x[s] == y[s]):
                    keep[s + i] = True
                    keep[s + others] = True
            yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in columns[:7]], names=["h", "x", "y", "n", "sid", "part", "label"])

        yield from grouped(batches, 3, work)

    joined = blocks.join(sigs.select("sid", "sig"), "sid").select(*blocks.columns, "sig")
    return joined.repartition("h", "x", "y").sortWithinPartitions("h", "x", "y", "n", "sid").mapInArrow(run, "h long, x long, y long, n long, sid long, part long, label long")


def exact_forest(blocks: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b): of the exact links in each block, as many as join its components."""

    def run(batches):
        def work(columns, *_):
            h, x, y, n, sid, part, label, items = columns
            for s, e in _blocks(h, x, y):
                sets_here = [np.frombuffer(v, np.uint64) for v in items[s:e]]
                ends = np.concatenate([[0], np.cumsum(n[s:e])])
                kinds, ids = np.unique(np.concatenate(sets_here), return_inverse=True)
                held, now = np.zeros(len(kinds), bool), label[s:e].copy()
                links = []
                for i, others in block_partners(n[s:e], now, part[s:e], Bitmaps([signature(v) for v in sets_here]), x[s] == y[s]):
                    own = ids[ends[i] : ends[i + 1]]
                    held[own] = True
                    size = n[s:e][others]
                    begins = np.cumsum(size) - size
                    common = np.add.reduceat(held[ids[np.repeat(ends[others] - begins, size) + np.arange(size.sum())]].astype(np.int64), begins)
                    held[own] = False
                    good = others[7 * common >= 3 * (n[s + i] + size)]
                    if len(good):
                        names, at = np.unique(now[good], return_index=True)
                        links += [(sid[s + i], sid[s + j]) for j in good[at].tolist()]
                        now[np.isin(now, names)] = now[i]
                low, high = _ordered(*np.array(links, np.int64).reshape(-1, 2).T)
                yield pa.RecordBatch.from_arrays([pa.array(low), pa.array(high)], names=["a", "b"])

        yield from grouped(batches, 3, work)

    joined = blocks.join(sets, "sid").select(*blocks.columns, "items")
    return joined.repartition("h", "x", "y").sortWithinPartitions("h", "x", "y", "n", "sid").mapInArrow(run, "a long, b long").distinct()


def allowed(pairs: DataFrame, sigs: DataFrame) -> DataFrame:
    """Pairs (a, b) that signatures allow, with the bound of the overlap. sigs: (sid, n, sig)."""
    one = sigs.select(F.col("sid").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sb"))
    two = sigs.select(F.col("sid").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sa"))

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b, na, nb = (batch.column(i).to_numpy() for i in range(4))
            la, lb = (np.asarray(pa.compute.binary_length(batch.column(i))) for i in (4, 5))
            differ = np.zeros(len(a), np.int64)
            for x, y in {*zip(la.tolist(), lb.tolist(), strict=True)}:
                at = np.flatnonzero((la == x) & (lb == y))
                size = min(x, y)
                rows = [folded(np.frombuffer(b"".join(batch.column(i).take(pa.array(at)).to_pylist()), np.uint8).reshape(len(at), z), size) for i, z in ((4, x), (5, y))]
                differ[at] = np.bitwise_count(rows[0] ^ rows[1]).sum(1)
            bound = (na + nb - differ) // 2
            keep = pa.array(7 * bound >= 3 * (na + nb))
            yield pa.RecordBatch.from_arrays([pa.array(a).filter(keep), pa.array(b).filter(keep), pa.array(bound / (na + nb)).filter(keep)], names=["a", "b", "bound"])

    import pyarrow.compute  # noqa: F401

    return pairs.join(one, "b").join(two, "a").select("a", "b", "na", "nb", "sa", "sb").mapInArrow(run, "a long, b long, bound double")


def wanted_bits(ids: DataFrame) -> np.ndarray:
    """A bitmap of FILTER_BITS address bits with the ids' high bits set; of fixed size."""
    at = F.shiftrightunsigned(F.col("sid"), 63 - FILTER_BITS)
    words = ids.select(at.alias("at")).groupBy(F.shiftrightunsigned("at", 5).alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(at & 31 AS INT)))").alias("bits")).toArrow()
    bits = np.zeros(1 << (FILTER_BITS - 5), np.int64)
    bits[words.column("word").to_numpy()] = words.column("bits").to_numpy()
    return bits.astype(np.uint32)


def sets_of(docs: DataFrame, ids: DataFrame, frequent) -> DataFrame:
    """(sid, items binary) of the documents whose set id is in ids (sid)."""
    sent = docs.sparkSession.sparkContext.broadcast(wanted_bits(ids))

    def make():
        known, bits = frequent.value, sent.value
        marks = _marks(known)

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = {}
            for s in shingle_sets(batch.column(0), known, marks):
                if len(s):
                    sid = set_id(s)
                    at = sid >> (63 - FILTER_BITS)
                    if bits[at >> 5] >> np.uint32(at & 31) & np.uint32(1):
                        found[sid] = s.tobytes()
            return pa.RecordBatch.from_arrays([pa.array(list(found), pa.int64()), pa.array(list(found.values()), pa.binary())], names=["sid", "items"])

        return step

    return map_arrow(docs.select("text"), make, "sid long, items binary").groupBy("sid").agg(F.first("items").alias("items"))


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) with 100 * overlap >= 75 * union, by merging sorted arrays."""

    def run(batches):
        for batch in batches:
            good = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if len(p) > len(q):
                    p, q = q, p
                at = np.minimum(np.searchsorted(q, p), len(q) - 1)
                good.append(7 * int((q[at] == p).sum()) >= 3 * (len(p) + len(q)))
            keep = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    one, two = (sets.select(F.col("sid").alias(k), F.col("items").alias(f"items_{k}")) for k in "ba")
    return pairs.select("a", "b").join(one, "b").join(two, "a").select("a", "b", "items_a", "items_b").mapInArrow(run, "a long, b long")


def labelled(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """Pairs with the components of both ends, which differ."""
    la, lb = (labels.select(F.col("node").alias(k), F.col("label").alias(f"label_{k}")) for k in "ab")
    out = pairs.join(la, "a", "left").join(lb, "b", "left")
    return out.where(F.coalesce("label_a", "a") != F.coalesce("label_b", "b")).drop("label_a", "label_b")


def across(docs: DataFrame, named: DataFrame, sigs: DataFrame, frequent, part: int) -> DataFrame | None:
    """(a, b): links that join what named (h, n, sid, label), the members of large tiles, has in different components; None if bitmaps rule all out."""
    left = cut(hopeful(dealt(named, part), sigs))
    if not left.limit(1).count():
        return None
    return exact_forest(left, sets_of(docs, left.select("sid").distinct(), frequent))


def similar_sets(docs: DataFrame, rows: DataFrame, frequent, part: int = PART, small: int = SMALL_TILE, together: int = TOGETHER) -> DataFrame:
    """(node, label) components of set ids. rows: what described() gives, cut."""
    ids = rows.where("sig IS NOT NULL")
    tiles = cut(candidate_pass(ids.select(F.explode("prefix").alias("h"), "n", "sid"), small, together))
    sigs = ids.groupBy("sid").agg(F.first("n").alias("n"), F.first("sig").alias("sig"))
    survivors = cut(allowed(tiles.where("h is null").select("a", "b").distinct(), sigs))
    member = lambda pairs: pairs.select(F.col("a").alias("sid")).unionAll(pairs.select(F.col("b").alias("sid")))
    sets = cut(sets_of(docs, member(survivors), frequent))
    # first the likeliest partner of each set, then what still joins different components
    either = survivors.unionAll(survivors.select(F.col("b").alias("a"), F.col("a").alias("b"), "bound"))
    best = either.groupBy("b").agg(F.max(F.struct("bound", "a")).alias("best"))
    chosen = cut(best.select(F.least("best.a", "b").alias("a"), F.greatest("best.a", "b").alias("b")).distinct())
    links = cut(verified(chosen, sets))
    labels = components(links)
    more = labelled(survivors, labels).join(chosen, ["a", "b"], "left_anti")
    links = cut(links.unionAll(verified(more, sets)))
    labels = components(links)
    named = tiles.where("h is not null").select("h", "n", F.col("a").alias("sid")).join(labels.select(F.col("node").alias("sid"), "label"), "sid", "left").select("h", "n", "sid", F.coalesce("label", "sid").alias("label"))
    further = across(docs, cut(named), sigs, frequent, part)
    return labels if further is None else components(links.unionAll(further))


def near_duplicates(docs: DataFrame, sample: int = SAMPLE, part: int = PART, small: int = SMALL_TILE, together: int = TOGETHER) -> DataFrame:
    """(doc_id, n_shingles, component_id) of each document. part, small, together: see PART, SMALL_TILE and TOGETHER; the result doesn't depend on them."""
    frequent = docs.sparkSession.sparkContext.broadcast(frequent_shingles(docs, sample))
    rows = cut(described(docs, frequent))
    labels = similar_sets(docs, rows, frequent, part, small, together)
    classed = rows.select("doc_id", "n", "sid").join(labels.withColumnRenamed("node", "sid"), "sid", "left").withColumn("label", F.when(F.col("n") > 0, F.coalesce("label", "sid")))
    classed = classed.select("doc_id", "n", "label")
    least = cut(classed.where("n > 0").groupBy("label").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("members")).where("members > 1").select("label", "least"))
    return classed.join(least, "label", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("least", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """docs with one document of each component, the one of least doc_id (then text hash); rows without words all stay, equal rows become one."""
    row = F.struct(F.col("doc_id"), F.xxhash64("text").alias("text_hash"))
    rows = docs.select(row.alias("doc_id"), "text")
    found = near_duplicates(rows, sample).where("n_shingles > 0")
    gone = cut(found.where(~F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("row_id")).distinct())
    again = cut(found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("row_id")))
    same = lambda other: row.eqNullSafe(other["row_id"])
    kept = docs.join(gone, same(gone), "left_anti")
    if not again.limit(1).count():
        return kept
    return kept.join(again, same(again), "left_anti").unionAll(kept.join(again, same(again), "left_semi").dropDuplicates(["doc_id", "text"]))


def op10_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


FOLD = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
ORACLE = rf"""
WITH RECURSIVE d AS (SELECT doc_id, coalesce(regexp_extract_all({FOLD}, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))
                          WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM d),
n AS (SELECT doc_id, CAST(len(s) AS BIGINT) AS n FROM s),
e AS (SELECT doc_id, unnest(s) AS g FROM s),
pairs AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM e x JOIN e y USING (g) WHERE x.doc_id <> y.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 75 * (p.n + q.n - c)),
reach(a, b) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT n.doc_id, n.n AS n_shingles, min(reach.b) AS component_id FROM n JOIN reach ON reach.a = n.doc_id GROUP BY 1, 2
"""

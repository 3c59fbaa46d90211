"""The three Bloom-filter baselines and the exact ones.

- set: one filter for each set, a query asks all; candidates are the sets whose filter says yes.
- code: one filter for each bit of the set id, a key enters those where its bit is 1; the answers spell the id.
- offset: one filter for all sets, positions shifted by the set id; a query reads windows of as many bits as sets.

Positions are a + i * b modulo the filter's size from the two portable bases; k = round(ln 2 * bits / keys entered). A
query is right only if the candidates are exactly the key's set. Filters within COPY_BYTES are packed, and every task reads a copy of them, so a probe stays
one row. Larger ones are rows (filter, pos) of set bits and a probe is an equi-join on them, with no driver copy, so they may be larger than a task; a
filter of more than 2**31 - 1 bits is refused, as the first position is a number below that.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.plans.sizing import code_bits

#: Bytes of all filters of a method together up to which tasks read a copy; rows of packed filters hold BLOCK bytes.
COPY_BYTES = 64 << 20
BLOCK = 1 << 19


def hashes_for(bits: float, keys: float) -> int:
    return max(1, round(math.log(2) * bits / max(1.0, keys)))


def positions(keyed: DataFrame, size: int, k: int, *more: str, shift=None) -> DataFrame:
    """`more` columns and pos: k rows a key."""
    a, b = hashing.base(F.col("key"), "0"), hashing.base(F.col("key"), "1")
    # hashed in a step of their own: beside the explode they would be computed k times a key
    rows = keyed.select("key", *more, a.alias("_a"), (b % (size - 1) + 1).alias("_b")).select("*", F.explode(F.expr(f"sequence(0, {k - 1})")).alias("_i"))
    at = (F.col("_a") + F.col("_i") * F.col("_b")) % size
    return rows.select("key", *more, (at if shift is None else at + shift).alias("pos"))


def shape(method: str, m: int, s: int, bits_per_key: float) -> tuple[int, int]:
    """(bits of each filter, hashes)."""
    w = code_bits(s)
    total = int(m * bits_per_key)
    if method == "set":
        return max(8, total // s), hashes_for(total / s, m / s)
    if method == "code":
        return max(8, total // w), hashes_for(total / w, m / 2)
    return max(8, total), hashes_for(total, m)


def entered(keyed: DataFrame, method: str, m: int, s: int, bits_per_key: float) -> DataFrame:
    """(filter, pos) of every bit that a key sets, repeats included."""
    size, k = shape(method, m, s, bits_per_key)
    if size > hashing.PRIME:
        raise ValueError("a filter of more than 2**31 - 1 bits: deal the keys to several filters")
    w = code_bits(s)
    if method == "set":
        return positions(keyed, size, k, "set_id").select(F.col("set_id").alias("filter"), "pos")
    if method == "code":
        planes = keyed.withColumn("filter", F.explode(F.expr(f"filter(sequence(0, {w - 1}), j -> shiftright(set_id, {w - 1} - j) & 1 = 1)")))
        return positions(planes, size, k, "filter").select("filter", "pos")
    return positions(keyed, size, k, "set_id", shift=F.col("set_id")).select(F.lit(0).alias("filter"), "pos")


def bits(keyed: DataFrame, method: str, m: int, s: int, bits_per_key: float) -> DataFrame:
    """(filter, pos) of set bits."""
    return entered(keyed, method, m, s, bits_per_key).distinct()


def hashed_keys(keyed: DataFrame) -> DataFrame:
    """(a, b, set_id): the bases of the keys that aren't null, hashed once for all filters."""
    known = keyed.where("key IS NOT NULL AND set_id IS NOT NULL")
    return known.select(hashing.base(F.col("key"), "0").cast("int").alias("a"), hashing.base(F.col("key"), "1").cast("int").alias("b"), F.col("set_id").cast("int").alias("set_id"))


def packed(keyed: DataFrame, method: str, m: int, s: int, bits_per_key: float) -> DataFrame:
    """(filter, block, data): the filters as bytes, BLOCK to a row or what is left, lowest bit first; blocks without a set bit are left out."""
    return packed_blocks(hashed_keys(keyed), m, [(method, s, bits_per_key)]).drop("shape")


def answers(keyed: DataFrame, method: str, m: int, s: int, bits_per_key: float, copy: int = COPY_BYTES) -> DataFrame:
    """(key, candidates, correct): how many sets may hold the key, and whether only its own does. Filters of up to `copy` bytes are copied to the tasks."""
    size, k = shape(method, m, s, bits_per_key)
    w = code_bits(s)
    count = w if method == "code" else s
    # a row of bytes for each filter; an offset filter is longer by the widest shift
    filters, length = (1, size + s) if method == "offset" else (count, size)
    blocks = -(-length // (8 * BLOCK))
    if filters * length <= 8 * copy:
        return answers_by_copy(keyed, packed(keyed, method, m, s, bits_per_key), method, size, k, count, filters, blocks)
    return answers_by_join(keyed, bits(keyed, method, m, s, bits_per_key), method, size, k, count)

#: Bits of a filter that a task sets at once, a byte each, before they are packed.
STRIPE = 1 << 27
#: Keys that a task asks at once.
ASKED = 1 << 18


def filters_of(method: str, m: int, s: int, bits_per_key: float) -> tuple[int, int, int, int]:
    """(filters, bits of each with the widest shift, modulus of positions, hashes)."""
    size, k = shape(method, m, s, bits_per_key)
    return (1, size + s, size, k) if method == "offset" else (code_bits(s) if method == "code" else s, size, size, k)


def fits_a_copy(method: str, m: int, s: int, bits_per_key: float, copy: int = COPY_BYTES) -> bool:
    filters, length, _, _ = filters_of(method, m, s, bits_per_key)
    return filters * length <= 8 * copy


def error_counts(hashed: DataFrame, m: int, shapes: list[tuple[str, int, float]], copy: int = COPY_BYTES) -> list[int]:
    """For each of shapes (method, sets, bits a key) of filters that fit a copy, how many keys are told a wrong set.

    hashed: (a, b, set_id), the bases of distinct keys that aren't null; a shape's set id is set_id modulo its sets. Shapes are taken together as far as
    their filters fit `copy` bytes: one pass sets the bits, task by task, and one asks. A key's own filters hold it, so it is told wrong if another one does."""
    groups: list[list[tuple[str, int, float]]] = [[]]
    room = 8 * copy
    for x in shapes:
        filters, length, _, _ = filters_of(x[0], m, *x[1:])
        if filters * length > room and groups[-1]:
            groups.append([])
            room = 8 * copy
        room -= filters * length
        groups[-1].append(x)
    return [n for g in groups if g for n in _group_errors(hashed, m, g)]


def _forms(m: int, shapes: list[tuple[str, int, float]]) -> list[tuple]:
    return [(method, s, code_bits(s), *filters_of(method, m, s, per_key)) for method, s, per_key in shapes]


def _columns(batches):
    rows = [[b.column(c).to_numpy() for c in ("a", "b", "set_id")] for b in batches if b.num_rows]
    return [np.concatenate(x) for x in zip(*rows, strict=True)] if rows else None


def packed_blocks(hashed: DataFrame, m: int, shapes: list[tuple[str, int, float]]) -> DataFrame:
    """(shape, filter, block, data): the filters of all shapes over the hashed keys. A task sets the bits of its keys and gives out packed blocks, which are
    joined bit by bit, so what is shuffled is filters, not positions."""
    forms = _forms(m, shapes)
    if any(size > hashing.PRIME for *_, size, _ in forms):
        raise ValueError("a filter of more than 2**31 - 1 bits: deal the keys to several filters")

    def enter(batches):
        rows = _columns(batches)
        if rows is None:
            return
        for x, (method, s, w, filters, length, size, k) in enumerate(forms):
            own = rows[2] % s
            for f in range(filters):
                mine = slice(None) if method == "offset" else np.flatnonzero(own == f if method == "set" else own >> (w - 1 - f) & 1)
                a, b, shift = rows[0][mine], rows[1][mine], own[mine] if method == "offset" else None
                for low in range(0, length, STRIPE):
                    cells = np.zeros(min(STRIPE, length - low), bool)
                    for i in range(k):
                        for at in range(0, len(a), ASKED):
                            here = slice(at, at + ASKED)
                            pos = (a[here].astype(np.int64) + i * (b[here].astype(np.int64) % (size - 1) + 1)) % size
                            pos = pos - low if shift is None else pos + shift[here] - low
                            cells[pos if length <= STRIPE else pos[(pos >= 0) & (pos < len(cells))]] = True
                    data = np.packbits(cells, bitorder="little").tobytes()
                    for k_ in range(0, len(data), BLOCK):
                        if not any(data[k_ : k_ + BLOCK]):
                            continue
                        part = [pa.array([v], kind) for v, kind in ((x, pa.int32()), (f, pa.int32()), ((low // 8 + k_) // BLOCK, pa.int64()), (data[k_ : k_ + BLOCK], pa.binary()))]
                        yield pa.RecordBatch.from_arrays(part, names=["shape", "filter", "block", "data"])

    def merge(keys, parts):
        data = None
        for one in parts.column("data"):
            here = np.frombuffer(one.as_buffer(), np.uint8)
            data = here.copy() if data is None else np.bitwise_or(data, here, out=data)
        return pa.table([pa.array([v.as_py()], kind) for v, kind in zip(keys, (pa.int32(), pa.int32(), pa.int64()), strict=True)] + [pa.array([data.tobytes()], pa.binary())], names=["shape", "filter", "block", "data"])

    kind = "shape int, filter int, block long, data binary"
    return hashed.mapInArrow(enter, kind).groupBy("shape", "filter", "block").applyInArrow(merge, kind)


def _group_errors(hashed: DataFrame, m: int, shapes: list[tuple[str, int, float]]) -> list[int]:
    forms = _forms(m, shapes)
    blocks = packed_blocks(hashed, m, shapes)
    told = hashed.sparkSession.sparkContext.broadcast([(r["shape"], r["filter"], r["block"], bytes(r["data"])) for r in blocks.toLocalIterator()])

    def ask(batches):
        cells = [np.zeros((filters, -(-length // 8)), np.uint8) for *_, filters, length, _, _ in forms]
        for x, f, block, data in told.value:
            cells[x][f, block * BLOCK : block * BLOCK + len(data)] = np.frombuffer(data, np.uint8)
        wrong = np.zeros(len(forms), np.int64)
        rows = _columns(batches)
        for low in range(0, len(rows[0]) if rows else 0, ASKED):
            a, b, ids = (c[low : low + ASKED].astype(np.int64) for c in rows)
            for x, (method, s, w, filters, _, size, k) in enumerate(forms):
                own, step, bad = ids % s, b % (size - 1) + 1, np.zeros(len(a), bool)
                for f in range(w if method == "code" else s):
                    left = np.flatnonzero((own >> (w - 1 - f) & 1) == 0 if method == "code" else own != f)
                    for i in range(k):
                        pos = (a[left] + i * step[left]) % size + (f if method == "offset" else 0)
                        left = left[(cells[x][0 if method == "offset" else f, pos >> 3] >> (pos & 7).astype(np.uint8) & 1).astype(bool)]
                    bad[left] = True
                wrong[x] += int(bad.sum())
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(forms)), pa.int32()), pa.array(wrong)], names=["shape", "wrong"])

    counts = dict(map(tuple, hashed.mapInArrow(ask, "shape int, wrong long").groupBy("shape").agg(F.sum("wrong")).collect()))
    told.destroy()
    return [counts.get(x, 0) for x in range(len(forms))]


def answers_by_copy(keyed: DataFrame, blocks_of: DataFrame, method: str, size: int, k: int, count: int, filters: int, blocks: int) -> DataFrame:
    context = keyed.sparkSession.sparkContext
    told = context.broadcast([(r["filter"], r["block"], bytes(r["data"])) for r in blocks_of.toLocalIterator()])

    def ask(batches):
        cells = np.zeros((filters, blocks * BLOCK), np.uint8)
        for f, block, data in told.value:
            cells[f, block * BLOCK : block * BLOCK + len(data)] = np.frombuffer(data, np.uint8)
        for batch in batches:
            known = batch.column("a").is_valid().to_numpy(zero_copy_only=False)
            a, b = (batch.column(c).fill_null(0).to_numpy() for c in ("a", "b"))
            yes = np.repeat(known[None, :], count, axis=0)
            for i in range(k):
                at = (a + i * b) % size
                for f in range(count):
                    here = at + f if method == "offset" else at
                    yes[f] &= (cells[0 if method == "offset" else f, here >> 3] >> (here & 7).astype(np.uint8) & 1).astype(bool)
            if method == "code":
                candidates = np.ones(len(a), np.int64)
                code = (yes.astype(np.int64) << np.arange(count - 1, -1, -1)[:, None]).sum(axis=0)
                set_id = batch.column("set_id")
                correct = pc.equal(pa.array(code), set_id.cast(pa.int64()))
            else:
                candidates = yes.sum(axis=0).astype(np.int64)
                correct = pa.array(candidates == 1)
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array(candidates), correct], names=["key", "candidates", "correct"])

    a, b = hashing.base(F.col("key"), "0"), hashing.base(F.col("key"), "1")
    asked = keyed.select("key", "set_id").distinct().select("key", "set_id", a.alias("a"), (b % (size - 1) + 1).alias("b"))
    return asked.mapInArrow(ask, "key string, candidates long, correct boolean")


def answers_by_join(keyed: DataFrame, filters: DataFrame, method: str, size: int, k: int, count: int) -> DataFrame:
    asked = positions(keyed.withColumn("filter", F.explode(F.expr(f"sequence(0, {count - 1})"))), size, k, "set_id", "filter", shift=F.col("filter") if method == "offset" else None)
    on = ["pos"] if method == "offset" else ["filter", "pos"]
    told = filters.drop("filter") if method == "offset" else filters
    hit = asked.join(told.withColumn("there", F.lit(1)), on, "left").groupBy("key", "set_id", "filter").agg((F.count("there") == F.count(F.lit(1))).alias("yes"))
    if method == "code":
        spelt = hit.groupBy("key", "set_id").agg(F.sum(F.expr(f"if(yes, shiftleft(1, {count - 1} - filter), 0)")).cast("int").alias("code"))
        return spelt.select("key", F.lit(1).cast("long").alias("candidates"), (F.col("code") == F.col("set_id")).alias("correct"))
    out = hit.groupBy("key", "set_id").agg(F.count_if("yes").alias("candidates"))
    return out.select("key", "candidates", (F.col("candidates") == 1).alias("correct"))


def sql_positions(size: int | str, k: int | str) -> str:
    less = f"({size} - 1)" if isinstance(size, str) else size - 1
    return f"(({hashing.sql_base('key', '0')} + i * ({hashing.sql_base('key', '1')} % {less} + 1)) % {size})"


def sql_code_shape(keys: str, s: int, bits_per_key: float) -> str:
    """Columns size and k of the code method for so many keys, as `shape` has them."""
    w = code_bits(s)
    total = f"CAST(floor({keys} * {bits_per_key}::DOUBLE) AS BIGINT)"
    return f"greatest(8, {total} // {w}) AS size, greatest(1, CAST(round(ln(2) * ({total} / {w}::DOUBLE) / greatest(1, {keys} / 2::DOUBLE)) AS BIGINT)) AS k"


def bucket_loads(keyed: DataFrame, buckets: int) -> DataFrame:
    """(load, buckets): how many single-hash buckets hold how many keys; a load over 1 is a collision."""
    at = hashing.base(keyed["key"], "0") % buckets
    return keyed.groupBy(at.alias("bucket")).agg(F.count(F.lit(1)).alias("load")).groupBy("load").agg(F.count(F.lit(1)).alias("buckets"))


def exact_lookup(probes: DataFrame, keyed: DataFrame) -> DataFrame:
    """The exact table: an equi-join, 8 bytes and more a key."""
    return probes.join(keyed, "key", "left")

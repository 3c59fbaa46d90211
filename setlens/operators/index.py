"""Pair-colour indexes: build by shard, ask by two cell reads, save and load.

A key's shard is a hash; each shard is a graph of its own with its own seed, so one shuffle by shard is all a
build moves, a shard that fails tries the next seed alone, and a query reads two places of one shard's words. For s sets the set
id's binary code (most significant bit first) is spread over planes; a mask complements planes whose zero bits
prevail, as negative edges must not be the majority. Three layouts:

- planes: the planes' cells one after another (2 reads a plane);
- interleaved: the planes' cells of one node side by side in a word (2 reads);
- ladder: one graph, plane j's edge between the next nodes h1 + j and h2 + j (a window of w cells a side, 2 reads).

Two sets are the planes layout with one plane, where set 1 is positive. Answers are for members: any other
key gets an arbitrary one. Keys whose edges collide go to a stash, which makes answers exact on the universe if asked for.
"""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import kernel
from setlens.plans import sizing

SHARD_SCHEMA = "shard int, n long, w int, layout string, seed int, attempts int, keys long, flip int, words array<long>, collisions long, peel_rounds int, stash array<struct<key:string,code:int>>"
MOST_ATTEMPTS = 20
#: Words of all shards together, in bytes, up to which an index is broadcast.
BROADCAST_BYTES = 256 << 20


def per_word(w: int) -> int:
    return max(1, 64 // (2 * w))


def plane_bits(code: np.ndarray, w: int) -> np.ndarray:
    """Bits of codes, a row for each plane, most significant first."""
    return (code[None, :] >> np.arange(w - 1, -1, -1)[:, None]) & 1


def majority_mask(code: np.ndarray, w: int) -> int:
    """Planes whose zero bits are more than half, as a mask over the code."""
    ones = plane_bits(code, w).mean(axis=1) if len(code) else np.ones(w)
    return sum(1 << (w - 1 - j) for j in range(w) if ones[j] < 0.5)


def edges_of(layout: str, n: int, w: int, b1: np.ndarray, b2: np.ndarray, code: np.ndarray, seed: int):
    """For each graph: (nodes, u, v, positive, key index)."""
    u, v = kernel.seeded_nodes(b1, b2, n, seed)
    bits = plane_bits(code, w).astype(bool)
    keys = np.arange(len(code))
    if layout == "ladder":
        shift = np.arange(w, dtype=u.dtype)[:, None]
        yield n + w - 1, (u + shift).ravel(), (v + shift).ravel(), bits.ravel(), np.tile(keys, w)
    else:
        for j in range(w):
            yield n, u, v, bits[j], keys


def colour_shard(layout: str, n: int, w: int, b1, b2, code, small: int, most: int, first_seed: int = 0):
    """(words, seed, attempts, collided key indexes, peel rounds) or None after `most` seeds."""
    for attempt in range(most):
        cells, collided, rounds = [], [], 0
        for nodes, u, v, positive, keys in edges_of(layout, n, w, b1, b2, code, first_seed + attempt):
            colour, _, bad, turns, _ = kernel.colour_graph(nodes, u, v, positive, small)
            if colour is None:
                break
            cells.append(colour)
            collided.append(keys[positive][bad])
            rounds = max(rounds, turns)
        else:
            if layout == "interleaved":
                fields = np.zeros(n, np.int64)
                for j, c in enumerate(cells):
                    fields |= c.astype(np.int64) << (2 * j)
                words = kernel.pack(fields, per_word(w), 2 * w)
            else:
                words = np.concatenate([kernel.pack(c) for c in cells])
            return words, first_seed + attempt, attempt + 1, np.unique(np.concatenate(collided)), rounds
    return None


def sharded(keyed: DataFrame, shards: int, portable: bool = True, *more: str) -> DataFrame:
    """(shard, b1, b2, code, key) of each key, and the columns that are named."""
    shard = F.pmod(hashing.h60(F.concat("key", F.lit("|s"))) if portable else F.xxhash64("key", F.lit("s")), F.lit(shards)).cast("int")
    return keyed.select(shard.alias("shard"), hashing.base(F.col("key"), "0", portable).alias("b1"), hashing.base(F.col("key"), "1", portable).alias("b2"), F.col("set_id").cast("int").alias("code"), "key", *more)


class PairColourIndex:
    def __init__(self, rows: DataFrame, layout: str, sets: int, w: int, shards: int, portable: bool):
        self.rows, self.layout, self.sets, self.w, self.shards, self.portable = rows, layout, sets, w, shards, portable

    # --- build ---------------------------------------------------------------

    @staticmethod
    def build(keyed: DataFrame, sets: int, layout: str = "planes", rho: float = sizing.RHO, shards: int | None = None, small: int = kernel.SMALL_CORE, most: int = MOST_ATTEMPTS, portable: bool = True, flip: bool = True, first_seed: int = 0) -> PairColourIndex:
        """keyed: (key, set_id), ids from 0 to sets - 1, keys unique."""
        w = sizing.code_bits(sets)
        if layout == "ladder" and w > 31:
            raise ValueError("a window of more than 31 cells needs more than one word a side")
        shards = sizing.shards_for(keyed.count()) if shards is None else shards
        edges_a_key = w if layout == "ladder" else 1

        def colour(keys, table):
            order = np.lexsort((table.column("b2").to_numpy(), table.column("b1").to_numpy()))
            b1, b2, code = (table.column(c).to_numpy()[order] for c in ("b1", "b2", "code"))
            code = code.astype(np.int64)
            n = sizing.nodes_for(len(b1) * edges_a_key, rho)
            mask = majority_mask(code, w) if flip else 0
            got = colour_shard(layout, n, w, b1, b2, code ^ mask, small, most, first_seed)
            if got is None:
                raise ValueError(f"shard {keys[0].as_py()}: no colouring with {n} nodes for {len(b1)} keys after {most} seeds; give more cells")
            words, seed, attempts, bad, rounds = got
            names = table.column("key").take(pa.array(order[bad])).to_pylist()
            stash = [{"key": k, "code": int(c)} for k, c in zip(names, code[bad], strict=True)]
            values = [keys[0].as_py(), n, w, layout, seed, attempts, len(b1), mask, words.tolist(), len(bad), rounds, stash]
            kinds = [pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.int64(), pa.int32(), pa.list_(pa.struct([("key", pa.string()), ("code", pa.int32())]))]
            names = ["shard", "n", "w", "layout", "seed", "attempts", "keys", "flip", "words", "collisions", "peel_rounds", "stash"]
            return pa.table([pa.array([x], k) for x, k in zip(values, kinds, strict=True)], names=names)

        rows = sharded(keyed, shards, portable).groupBy("shard").applyInArrow(colour, SHARD_SCHEMA)
        return PairColourIndex(rows, layout, sets, w, shards, portable)

    @staticmethod
    def build_whole(keyed: DataFrame, sets: int, layout: str = "planes", rho: float = sizing.RHO, small: int = kernel.SMALL_CORE, most: int = MOST_ATTEMPTS, portable: bool = True) -> PairColourIndex:
        """The index of one graph of all keys, however many: its task holds 9 bytes a key of hashes and codes and no key; collided keys are found by their hashes afterwards."""
        w = sizing.code_bits(sets)
        total = keyed.count()
        if not total:
            return PairColourIndex.build(keyed, sets, layout, rho, 1, small, most, portable)
        n = sizing.nodes_for(total * (w if layout == "ladder" else 1), rho)
        if n > hashing.PRIME:
            raise ValueError("a graph of more than 2**31 - 1 nodes must be dealt to shards")

        def colour(batches):
            b1, b2, code = np.empty(total, np.int32), np.empty(total, np.int32), np.empty(total, np.int8 if w < 8 else np.int32)
            at = 0
            for batch in batches:
                for into, c in ((b1, "b1"), (b2, "b2"), (code, "code")):
                    into[at : at + batch.num_rows] = batch.column(c).to_numpy()
                at += batch.num_rows
            if not at:
                return
            mask = sum(1 << (w - 1 - j) for j in range(w) if np.count_nonzero(code >> (w - 1 - j) & 1) * 2 < total)
            got = colour_shard(layout, n, w, b1, b2, code ^ code.dtype.type(mask), small, most)
            if got is None:
                raise ValueError(f"no colouring with {n} nodes for {total} keys after {most} seeds; give more cells")
            words, seed, attempts, bad, rounds = got
            missed = [{"b1": int(x), "b2": int(y), "code": int(c)} for x, y, c in zip(b1[bad], b2[bad], code[bad], strict=True)]
            told = {"n": n, "seed": seed, "attempts": attempts, "flip": mask, "words": pa.ListArray.from_arrays([0, len(words)], pa.array(words)), "collisions": len(bad), "peel_rounds": rounds, "missed": [missed]}
            kinds = {"n": pa.int64(), "seed": pa.int32(), "attempts": pa.int32(), "flip": pa.int32(), "collisions": pa.int64(), "peel_rounds": pa.int32()}
            arrays = [x if k == "words" else pa.array(x, pa.list_(pa.struct([(c, pa.int32()) for c in ("b1", "b2", "code")]))) if k == "missed" else pa.array([x], kinds[k]) for k, x in told.items()]
            yield pa.RecordBatch.from_arrays(arrays, names=list(told))

        from setlens.sources.tables import cut

        hashed = sharded(keyed, 1, portable)
        parts = hashed.select(F.col("b1").cast("int").alias("b1"), F.col("b2").cast("int").alias("b2"), "code").repartition(1)
        row = cut(parts.mapInArrow(colour, "n long, seed int, attempts int, flip int, words array<long>, collisions long, peel_rounds int, missed array<struct<b1:int,b2:int,code:int>>"))
        missed = row.select(F.inline("missed")).select(F.col("b1").cast("long").alias("b1"), F.col("b2").cast("long").alias("b2"), "code")
        stash = hashed.join(F.broadcast(missed), ["b1", "b2", "code"], "left_semi").agg(F.collect_list(F.struct("key", "code")).alias("stash"))
        rows = row.crossJoin(F.broadcast(stash)).select(F.lit(0).alias("shard"), "n", F.lit(w).alias("w"), F.lit(layout).alias("layout"), "seed", "attempts", F.lit(total).cast("long").alias("keys"), "flip", "words", "collisions", "peel_rounds", "stash")
        return PairColourIndex(rows, layout, sets, w, 1, portable)

    def kept(self) -> PairColourIndex:
        """The same with its shards computed once."""
        from setlens.sources.tables import cut

        return PairColourIndex(cut(self.rows), self.layout, self.sets, self.w, self.shards, self.portable)

    # --- queries -------------------------------------------------------------

    def bytes(self) -> int:
        return 8 * (self.rows.agg(F.coalesce(F.sum(F.size("words")), F.lit(0))).first()[0])

    def ask(self, probes: DataFrame, broadcast: bool | None = None, exact: bool = False) -> DataFrame:
        """probes (with a column key) and answer: the set id, or null for a code that no set has and for a shard that has no key.

        The words stay in the JVM: a probe meets its shard by a join, broadcast if the words are within
        BROADCAST_BYTES and shuffled by shard else (a shard with hot keys is split by the planner's skew join), and reads its cells by index.
        All that is read from the index's side is compiled with the join: an expression that isn't, like a lambda, would have the words copied for every probe."""
        index = self.rows.select("shard", "n", "seed", "flip", "words", *([F.col("stash.key").alias("_held"), F.col("stash.code").alias("_told")] if exact else []))
        index = index.withColumnRenamed("shard", "shard_of")
        small = self.bytes() <= BROADCAST_BYTES if broadcast is None else broadcast
        seeds = [r[0] for r in self.rows.select("seed").distinct().collect()]
        b1, b2 = hashing.base(F.col("key"), "0", self.portable), hashing.base(F.col("key"), "1", self.portable)
        shard = F.pmod(hashing.h60(F.concat("key", F.lit("|s"))) if self.portable else F.xxhash64("key", F.lit("s")), F.lit(self.shards)).cast("int")
        asked = probes.withColumn("_shard", shard).withColumn("_b1", b1).withColumn("_b2", b2)
        joined = asked.join(F.broadcast(index) if small else index.hint("shuffle_hash"), F.col("_shard") == F.col("shard_of"), "left")
        u = v = None
        for seed in seeds:
            a, b = hashing.nodes(F.col("_b1"), F.col("_b2"), F.col("n"), seed)
            u = F.when(F.col("seed") == seed, a) if u is None else u.when(F.col("seed") == seed, a)
            v = F.when(F.col("seed") == seed, b) if v is None else v.when(F.col("seed") == seed, b)
        code = self._code().bitwiseXOR(F.col("flip").cast("long"))
        if exact:
            code = F.coalesce(F.expr("cast(get(_told, cast(array_position(_held, key) as int) - 1) as bigint)"), code)
        out = joined.withColumn("_u", u).withColumn("_v", v).withColumn("_code", code)
        return out.select(*probes.columns, F.when(F.col("_code") < self.sets, F.col("_code")).cast("int").alias("answer"))

    def _code(self) -> Column:
        """The code read from words at _u and _v."""
        w = self.w
        if self.layout == "interleaved":
            fold = per_word(w)
            field = "shiftrightunsigned(words[cast({0} div {1} as int)], cast(({0} % {1}) * {2} as int)) & {3}L"
            differ = "((" + ") ^ (".join(field.format(x, fold, 2 * w, (1 << (2 * w)) - 1 if w < 32 else -1) for x in ("_u", "_v")) + "))"
            bit = [f"if(({differ} & {3 << (2 * j)}L) != 0, {1 << (w - 1 - j)}L, 0L)" for j in range(w)]
        elif self.layout == "ladder":
            # a window of w cells may straddle two words
            window = "(shiftrightunsigned(words[cast({0} div 32 as int)], cast(({0} % 32) * 2 as int)) | if({0} % 32 = 0, 0L, shiftleft(coalesce(get(words, cast({0} div 32 as int) + 1), 0L), cast(64 - ({0} % 32) * 2 as int))))"
            differ = f"({window.format('_u')} ^ {window.format('_v')})"
            bit = [f"if(({differ} & {3 << (2 * j)}L) != 0, {1 << (w - 1 - j)}L, 0L)" for j in range(w)]
        else:
            cell = "(shiftrightunsigned(words[cast({1} * ((n + 31) div 32) + {0} div 32 as int)], cast(({0} % 32) * 2 as int)) & 3L)"
            bit = [f"if({cell.format('_u', j)} != {cell.format('_v', j)}, {1 << (w - 1 - j)}L, 0L)" for j in range(w)]
        return F.expr(" + ".join(bit))

    def plane_stats(self) -> DataFrame:
        """(shard, plane, complemented, cells, bits_per_key): what each plane takes; a ladder's planes share one row of cells."""
        size = F.col("n") + (self.w - 1) if self.layout == "ladder" else F.col("n")
        share = size / (self.w if self.layout == "ladder" else 1)
        rows = self.rows.withColumn("plane", F.explode(F.sequence(F.lit(0), F.lit(self.w - 1))))
        return rows.select("shard", "plane", F.expr(f"shiftright(flip, {self.w - 1} - plane) & 1 = 1").alias("complemented"), size.alias("cells"), (share * 2 / F.col("keys")).alias("bits_per_key"))

    def cells(self) -> DataFrame:
        """(shard, plane, node, colour) of every cell; the ladder has one plane."""
        w = self.w
        if self.layout == "interleaved":
            rows = self.rows.select("shard", "n", F.posexplode("words").alias("i", "word")).select("shard", "n", "word", (F.col("i") * per_word(w)).alias("first"), F.explode(F.expr(f"sequence(0, {per_word(w) - 1})")).alias("k")).withColumn("node", F.col("first") + F.col("k"))
            rows = rows.where("node < n").withColumn("plane", F.explode(F.expr(f"sequence(0, {w - 1})")))
            return rows.select("shard", "plane", F.col("node").cast("long").alias("node"), F.expr(f"cast(shiftrightunsigned(word, k * {2 * w} + plane * 2) & 3L as int)").alias("colour"))
        planes = 1 if self.layout == "ladder" else w
        size = f"(n + {w - 1})" if self.layout == "ladder" else "n"
        rows = self.rows.select("shard", F.expr(size).alias("n"), F.posexplode("words").alias("i", "word"), F.expr(f"cast((({size}) + 31) div 32 as int)").alias("count"))
        rows = rows.withColumn("plane", F.expr("i div count").cast("int")).withColumn("first", F.expr("(i % count) * 32")).withColumn("k", F.explode(F.expr("sequence(0, 31)")))
        out = rows.withColumn("node", (F.col("first") + F.col("k")).cast("long")).where("node < n")
        return out.where(F.col("plane") < planes).select("shard", "plane", "node", F.expr("cast(shiftrightunsigned(word, k * 2) & 3L as int)").alias("colour"))

    def ask_by_joins(self, probes: DataFrame) -> DataFrame:
        """Two sets only: the two cell reads as two equi-joins with the cells."""
        seeds = {r["shard"]: (r["seed"], r["flip"]) for r in self.rows.select("shard", "seed", "flip").collect()}
        if self.w != 1 or {s for s, _ in seeds.values()} != {0}:
            raise ValueError("for two sets whose shards took the first seed")
        asked = sharded(probes.select("key", F.lit(0).alias("set_id")), self.shards, self.portable).join(self.rows.select("shard", "n", "flip"), "shard")
        u, v = hashing.nodes(F.col("b1"), F.col("b2"), F.col("n"))
        cells = self.cells()
        asked = asked.select("shard", "key", "flip", u.alias("u"), v.alias("v"))
        one = cells.select("shard", F.col("node").alias("u"), F.col("colour").alias("cu"))
        two = cells.select("shard", F.col("node").alias("v"), F.col("colour").alias("cv"))
        return asked.join(one, ["shard", "u"]).join(two, ["shard", "v"]).select("key", (F.col("cu") != F.col("cv")).cast("int").bitwiseXOR(F.col("flip")).alias("answer"))

    # --- figures -------------------------------------------------------------

    def figures(self) -> DataFrame:
        """One row: keys, bits a key (cells only), collisions, attempts, peel rounds, stash rows, and the bytes besides the cells (stash and shard rows)."""
        cells = F.sum((F.col("n") + (F.lit(self.w - 1) if self.layout == "ladder" else F.lit(0))) * (1 if self.layout == "ladder" else self.w))
        return self.rows.agg(F.sum("keys").alias("keys"), (cells * 2 / F.sum("keys")).alias("bits_per_key"), F.sum("collisions").alias("collisions"), F.max("attempts").cast("int").alias("attempts"), F.max("peel_rounds").alias("peel_rounds"), F.sum(F.size("stash")).alias("stash_rows"), F.sum(F.expr("aggregate(stash, 0L, (x, s) -> x + octet_length(s.key) + 4)") + 40).alias("overhead_bytes"))

    # --- storage -------------------------------------------------------------

    def meta(self) -> dict:
        return {"layout": self.layout, "sets": self.sets, "w": self.w, "shards": self.shards, "portable": self.portable}

    def save(self, path: str, version: int = 0) -> None:
        """Writes version by version, the description last; readers take the newest described one."""
        self.rows.write.mode("overwrite").partitionBy("shard").parquet(f"{path}/v={version}/shards")
        spark = self.rows.sparkSession
        spark.createDataFrame([(version, json.dumps(self.meta()))], "version long, meta string").coalesce(1).write.mode("append").json(f"{path}/versions")

    @staticmethod
    def load(spark: SparkSession, path: str, version: int | None = None) -> PairColourIndex:
        known = spark.read.schema("version long, meta string").json(f"{path}/versions")
        row = (known if version is None else known.where(F.col("version") == version)).orderBy(F.desc("version")).first()
        meta = json.loads(row["meta"])
        rows = spark.read.parquet(f"{path}/v={row['version']}/shards")
        return PairColourIndex(rows, meta["layout"], meta["sets"], meta["w"], meta["shards"], meta["portable"])


def lookup_join(fact: DataFrame, index: PairColourIndex, key: Column, names: DataFrame) -> DataFrame:
    """fact with the label of each row's set read from the index in place of a dimension join; every key must be a member."""
    asked = index.ask(fact.withColumn("key", key))
    return asked.join(F.broadcast(names.select(F.col("set_id").alias("answer"), "label")), "answer", "left").drop("key", "answer")

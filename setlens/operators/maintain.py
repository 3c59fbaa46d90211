"""Insertion, deletion and migration of keys, with local repair, shard by shard.

The live state is a table of edges (shard, key, b1, b2, code) beside the index's shard rows. A batch of operations is routed by shard;
only shards that it names are touched, their colours repaired in growing neighbourhoods, and a shard whose repair fails is built anew
with the next seeds. Every layout is kept: a plane's bits are a graph each, a ladder's windows one graph, and a key's operation goes to all its edges.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setlens.operators import kernel
from setlens.operators.index import MOST_ATTEMPTS, SHARD_SCHEMA, PairColourIndex, colour_shard, edges_of, majority_mask, per_word, sharded
from setlens.plans import sizing

#: Operations on a shard in one batch from which building it anew costs less than repairing edge by edge.
REBUILD_FROM = 50_000
STATE = SHARD_SCHEMA + ", touched long, rebuilt int"
PROFILE = "shard int, batch int, touched long, rebuilt int, keys long, n long"


def fold_operations(log: DataFrame) -> DataFrame:
    """The last operation of each key: log (op, key, set_id, at), op being insert, delete or migrate."""
    return log.groupBy("key").agg(F.max_by(F.struct("op", "set_id"), "at").alias("last")).select("key", "last.op", "last.set_id")


def next_members(keyed: DataFrame, operations: DataFrame) -> DataFrame:
    """(key, set_id) after the operations, by a full outer merge."""
    ops = operations.select("key", "op", F.col("set_id").alias("new_id"))
    merged = keyed.join(ops, "key", "full_outer")
    return merged.where("op IS NULL OR op <> 'delete'").select("key", F.coalesce("new_id", "set_id").alias("set_id"))


def planes_of(layout: str, n: int, w: int, words: np.ndarray) -> list[np.ndarray]:
    """The colours of each graph: one a plane, or the ladder's one."""
    if layout == "ladder":
        return [kernel.unpack(words, n + w - 1)]
    if layout == "interleaved":
        fields = kernel.unpack(words, n, per_word(w), 2 * w)
        return [(fields >> (2 * j)) & 3 for j in range(w)]
    size = -(-n // 32)
    return [kernel.unpack(words[j * size : (j + 1) * size], n) for j in range(w)]


def words_of(layout: str, n: int, w: int, planes: list[np.ndarray]) -> np.ndarray:
    if layout == "interleaved":
        fields = np.zeros(n, np.int64)
        for j, c in enumerate(planes):
            fields |= c.astype(np.int64) << (2 * j)
        return kernel.pack(fields, per_word(w), 2 * w)
    return np.concatenate([kernel.pack(c) for c in planes])


def codes_read(layout: str, w: int, planes: list[np.ndarray], u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """The codes that the cells spell for edges between u and v."""
    out = np.zeros(len(u), np.int64)
    for j in range(w):
        cells, by = (planes[0], j) if layout == "ladder" else (planes[j], 0)
        out |= (cells[u + by] != cells[v + by]).astype(np.int64) << (w - 1 - j)
    return out


class LiveShard:
    """A shard's graphs, kept in step: an operation on a key changes the edges of the planes whose bit it changes."""

    def __init__(self, layout: str, n: int, w: int, planes: list[np.ndarray], u: np.ndarray, v: np.ndarray, code: np.ndarray, small: int):
        self.layout, self.w, self.u, self.v = layout, w, u, v
        self.code = {int(i): int(code[i]) for i in np.flatnonzero(code >= 0)}
        edges: list[dict] = [{} for _ in planes]
        for i, c in self.code.items():
            for j in range(w):
                edges[self._graph(j)][self._edge(i, j)] = (*self._ends(i, j), c >> (w - 1 - j) & 1)
        self.graphs = [kernel.LiveGraph(len(p), e, p, small) for p, e in zip(planes, edges, strict=True)]

    def _graph(self, j: int) -> int:
        return 0 if self.layout == "ladder" else j

    def _edge(self, i: int, j: int):
        return (i, j) if self.layout == "ladder" else i

    def _ends(self, i: int, j: int) -> tuple[int, int]:
        by = j if self.layout == "ladder" else 0
        return int(self.u[i]) + by, int(self.v[i]) + by

    def apply(self, changes: dict[int, int | None]) -> None:
        """changes: the code of a key by its place, or None if it goes. All edges that go, go at once; then come the new ones."""
        gone: list[list] = [[] for _ in self.graphs]
        fresh = []
        for i, code in sorted(changes.items()):
            was = self.code.pop(i, None)
            for j in range(self.w):
                bit = self.w - 1 - j
                same = was is not None and code is not None and (was ^ code) >> bit & 1 == 0
                if was is not None and not same:
                    gone[self._graph(j)].append(self._edge(i, j))
                if code is not None and not same:
                    fresh.append((self._graph(j), self._edge(i, j), *self._ends(i, j), bool(code >> bit & 1)))
            if code is not None:
                self.code[i] = code
        for graph, keys in zip(self.graphs, gone, strict=True):
            if keys:
                graph.delete_many(keys)
        for g, *edge in fresh:
            self.graphs[g].insert(*edge)

    @property
    def touched(self) -> int:
        return sum(g.touched for g in self.graphs)

    @property
    def failed(self) -> bool:
        return any(g.failed for g in self.graphs)


def built_anew(shard: int, layout: str, n: int, w: int, b1: np.ndarray, b2: np.ndarray, code: np.ndarray, rho: float, small: int, seed: int):
    """(cells, flip, codes wanted of the cells, what colour_shard gives) of a shard with these keys, on n cells at least."""
    n = max(n, sizing.nodes_for(len(b1) * (w if layout == "ladder" else 1), rho))
    flip = majority_mask(code, w)
    got = colour_shard(layout, n, w, b1, b2, code ^ flip, small, MOST_ATTEMPTS, seed)
    if got is None:
        raise ValueError(f"shard {shard}: no colouring after a failed repair")
    return n, flip, code ^ flip, got


def apply_operations(index: PairColourIndex, keyed: DataFrame, operations: DataFrame, rho: float = sizing.RHO, small: int = kernel.SMALL_CORE, rebuild_from: int = REBUILD_FROM) -> PairColourIndex:
    """The index after the operations, repaired shard by shard, or built anew where a batch has `rebuild_from` operations or more on a shard; its rows also have touched (nodes open to recolouring) and rebuilt (1 if the shard was built anew, as one is that had no key)."""
    layout, w = index.layout, index.w
    edges_a_key = w if layout == "ladder" else 1
    old = sharded(keyed, index.shards, index.portable).withColumn("op", F.lit(None).cast("string"))
    new = sharded(operations.select("key", F.coalesce("set_id", F.lit(0)).alias("set_id"), "op").select("key", "set_id"), index.shards, index.portable)
    new = new.join(operations.select("key", "op"), "key").select("shard", "b1", "b2", "code", "key", "op")
    touched = new.select("shard").distinct()
    edges = old.join(touched, "shard").unionByName(new)
    rows = index.rows.join(touched, "shard")

    def update(keys, left, right):
        there = left.num_rows > 0
        state = {c: left.column(c)[0].as_py() for c in ("n", "seed", "flip", "attempts", "peel_rounds")} if there else {"n": 2, "seed": 0, "flip": 0, "attempts": 1, "peel_rounds": 0}
        n, flip = state["n"], state["flip"]
        # operations go in the order of their hashes, so that repairs don't depend on how rows arrive
        right = right.take(pa.array(np.lexsort((right.column("b2").to_numpy(), right.column("b1").to_numpy()))))
        b1, b2, code = (right.column(c).to_numpy().astype(np.int64) for c in ("b1", "b2", "code"))
        name, op = right.column("key").to_pylist(), right.column("op").to_pylist()
        # a key's place is that of its first row; its operation comes in a row of its own
        place: dict = {}
        for i in sorted(range(len(name)), key=lambda i: op[i] is not None):
            place.setdefault(name[i], i)
        member = np.array([x is None for x in op], bool)
        changes = {place[name[i]]: None if op[i] == "delete" else int(code[i]) ^ flip for i in range(len(name)) if op[i] is not None}
        present = np.where(member, code ^ flip, -1)
        touched_nodes, failed = 0, True
        if there and len(changes) < rebuild_from:
            u, v = kernel.seeded_nodes(b1, b2, n, state["seed"])
            live = LiveShard(layout, n, w, planes_of(layout, n, w, np.array(left.column("words")[0].as_py(), np.int64)), u, v, present, small)
            live.apply(changes)
            touched_nodes, failed, final = live.touched, live.failed, live.code
            planes = [g.colour for g in live.graphs]
            at, wanted = (np.fromiter(x, np.int64, len(final)) for x in (final.keys(), final.values()))
            order = np.argsort(at)
            at, wanted = at[order], wanted[order]
        else:
            # a key's place is that of its first row, so what it has after the batch is a number a place, -1 for none
            after = present.copy()
            for i, c in changes.items():
                after[i] = -1 if c is None else c
            at = np.flatnonzero(after >= 0)
            wanted = after[at]
        rebuilt = int(failed or sizing.nodes_for(len(at) * edges_a_key, 1.05) > n)
        if rebuilt:
            n, flip, wanted, got = built_anew(keys[0].as_py(), layout, n, w, b1[at], b2[at], wanted ^ flip, rho, small, state["seed"] + int(there))
            words, state["seed"], state["attempts"], _, state["peel_rounds"] = got
            planes = planes_of(layout, n, w, words)
        else:
            words = words_of(layout, n, w, planes)
        u, v = kernel.seeded_nodes(b1[at], b2[at], n, state["seed"])
        wrong = codes_read(layout, w, planes, u, v) != wanted
        stash = [{"key": name[i], "code": int(c) ^ flip} for i, c in zip(at[wrong].tolist(), wanted[wrong].tolist(), strict=True)]
        values = [keys[0].as_py(), n, w, layout, state["seed"], state["attempts"], len(at), flip, words.tolist(), len(stash), state["peel_rounds"], stash, touched_nodes, rebuilt]
        kinds = [pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.int64(), pa.int32(), pa.list_(pa.struct([("key", pa.string()), ("code", pa.int32())])), pa.int64(), pa.int32()]
        names = [c.split()[0] for c in SHARD_SCHEMA.split(", ")] + ["touched", "rebuilt"]
        return pa.table([pa.array([x], k) for x, k in zip(values, kinds, strict=True)], names=names)

    fresh = rows.groupBy("shard").cogroup(edges.groupBy("shard")).applyInArrow(update, STATE)
    same = index.rows.join(touched, "shard", "left_anti")
    if "touched" not in same.columns:
        same = same.withColumn("touched", F.lit(0).cast("long")).withColumn("rebuilt", F.lit(0))
    return PairColourIndex(same.select(*fresh.columns).unionByName(fresh), index.layout, index.sets, index.w, index.shards, index.portable)


def insertion_profile(index: PairColourIndex, keyed: DataFrame, batches: int, rho: float = sizing.RHO, small: int = kernel.SMALL_CORE) -> DataFrame:
    """(shard, batch, touched, rebuilt, keys, n) after each batch of insertions: what apply_operations leaves if it gets batch by batch and none is large enough to build anew for it.

    keyed: (key, set_id, batch), batch 0 being what the index holds. A shard's keys come to its task once, as hashes, and its graphs stay in arrays from batch to batch."""
    layout, w = index.layout, index.w
    edges_a_key = w if layout == "ladder" else 1
    edges = sharded(keyed, index.shards, index.portable, "batch").select("shard", F.col("b1").cast("int").alias("b1"), F.col("b2").cast("int").alias("b2"), "code", F.col("batch").cast("int").alias("batch"))

    def follow(keys, left, right):
        shard = keys[0].as_py()
        batch, b1, b2, code = (right.column(c).to_numpy() for c in ("batch", "b1", "b2", "code"))
        order = np.lexsort((b2, b1, batch))
        batch, b1, b2, code = batch[order], b1[order], b2[order], code[order]
        ends = np.searchsorted(batch, np.arange(batches), "right")

        def graphs(a, b):
            for nodes, u, v, positive, key in edges_of(layout, n, w, b1[a:b], b2[a:b], code[a:b] ^ flip, seed):
                # a ladder's edges key by key
                by_key = np.argsort(key, kind="stable") if layout == "ladder" else slice(None)
                yield nodes, u[by_key], v[by_key], positive[by_key]

        def alive(words, m):
            return [kernel.LiveColours(nodes, u, v, p, c, small) for (nodes, u, v, p), c in zip(graphs(0, m), planes_of(layout, n, w, words), strict=True)]

        there, n, seed, flip, live, out = left.num_rows > 0, 2, 0, 0, [], []
        if there:
            n, seed, flip = (left.column(c)[0].as_py() for c in ("n", "seed", "flip"))
            live = alive(left.column("words").combine_chunks().flatten().to_numpy(), ends[0])
        for k in range(1, batches):
            a, b = int(ends[k - 1]), int(ends[k])
            if not b:
                continue
            touched, rebuilt = 0, 0
            if b > a:
                before = sum(g.touched for g in live)
                if there:
                    for g, (_, u, v, p) in zip(live, graphs(a, b), strict=True):
                        g.insert_many(u.tolist(), v.tolist(), p.tolist())
                touched = sum(g.touched for g in live) - before
                if not there or any(g.failed for g in live) or sizing.nodes_for(b * edges_a_key, 1.05) > n:
                    n, flip, _, got = built_anew(shard, layout, n, w, b1[:b], b2[:b], code[:b], rho, small, seed + int(there))
                    words, seed = got[:2]
                    live, there, rebuilt = alive(words, b), True, 1
            out.append((shard, k, touched, rebuilt, b, n))
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64()]
        columns = list(zip(*out, strict=True)) or [[]] * 6
        return pa.table([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=[c.split()[0] for c in PROFILE.split(", ")])

    state = index.rows.select("shard", "n", "seed", "flip", "words")
    return state.groupBy("shard").cogroup(edges.groupBy("shard")).applyInArrow(follow, PROFILE)

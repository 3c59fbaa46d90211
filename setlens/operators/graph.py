"""The graph of a universe as DataFrames: scattering, contraction, peeling, cores and colouring across the cluster.

These are the same steps as the shard kernel's, for one graph that may be larger than a task; each loop cuts its lineage by checkpoint
and ends when a round changes nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import kernel
from setlens.plans.sizing import SHARD_KEYS
from setlens.sources.tables import cut


def scatter(keyed: DataFrame, n: Column | int, seed: int = 0, portable: bool = True, positive: str = "set_id = 1") -> DataFrame:
    """(key, h1, h2, positive): each key's two nodes below n and the sign of its edge. A projection; nothing moves."""
    if isinstance(n, int) and n > hashing.PRIME:
        raise ValueError("a graph of more than 2**31 - 1 nodes must be dealt to shards: the first node is a number below that")
    size = F.lit(n).cast("long") if isinstance(n, int) else n
    h1, h2 = hashing.nodes(hashing.base(F.col("key"), "0", portable), hashing.base(F.col("key"), "1", portable), size, seed)
    return keyed.select("key", h1.alias("h1"), h2.alias("h2"), F.expr(positive).alias("positive"))


def both_ways(edges: DataFrame, a: str, b: str, *more: str) -> DataFrame:
    return edges.select(F.col(a).alias("a"), F.col(b).alias("b"), *more).unionAll(edges.select(F.col(b).alias("a"), F.col(a).alias("b"), *more))


def adjacency(edges: DataFrame) -> DataFrame:
    """(node, neighbours): every node's list of (other, positive), sorted; for small or sharded graphs, as a hub's list is one row."""
    return both_ways(edges, "h1", "h2", "positive").groupBy(F.col("a").alias("node")).agg(F.array_sort(F.collect_list(F.struct(F.col("b").alias("other"), "positive"))).alias("neighbours"))


def degrees(edges: DataFrame) -> DataFrame:
    return both_ways(edges, "h1", "h2", "positive").groupBy(F.col("a").alias("node")).agg(F.count_if("positive").alias("positive_degree"), F.count_if(~F.col("positive")).alias("negative_degree"))


def contract_in_a_task(pairs: DataFrame) -> DataFrame:
    """(node, root) of pairs (a, b) that fit a task."""

    def run(batches):
        rows = [tuple(b.column(k).to_numpy().astype(np.int32 if wide is None else np.int64) for k in (0, 1)) for b in batches]
        if rows:
            a, b = (np.concatenate(x) for x in zip(*rows, strict=True))
            del rows
            if wide is None:
                # few numbers are left out below the greatest node, so they index an array
                n = int(max(a.max(), b.max())) + 1
                met = np.zeros(n, bool)
                met[a] = met[b] = True
                nodes, root = np.flatnonzero(met).astype(np.int32), kernel.contract(n, a, b)
                told = lambda x: root[x]
            else:
                nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
                root = kernel.contract(len(nodes), at[: len(a)], at[len(a) :])
                told = lambda x: nodes[root[np.searchsorted(nodes, x)]]
            for k in range(0, len(nodes), kernel.PIECE):
                x = nodes[k : k + kernel.PIECE]
                yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)), pa.array(told(x).astype(np.int64))], names=["node", "root"])

    spread = pairs.agg(F.max(F.greatest("a", "b")), F.min(F.least("a", "b")), F.count(F.lit(1))).first()
    wide = None if spread[2] and spread[1] >= 0 and spread[0] < min(hashing.PRIME, 16 * spread[2] + 1024) else True
    return pairs.repartition(1).mapInArrow(run, "node long, root long")


#: Negative edges that one task contracts: some 30 bytes each.
TASK_PAIRS = 6 * SHARD_KEYS


def contract_negative(edges: DataFrame, fits: int = TASK_PAIRS) -> DataFrame:
    """(node, root): nodes at negative edges with the least node of their component; any other node is its own root.

    Up to `fits` negative edges, counted first, are contracted in one task; more go round by round over the cluster."""
    pairs = cut(edges.where("NOT positive").select(F.col("h1").cast("long").alias("a"), F.col("h2").cast("long").alias("b")).distinct())
    if pairs.count() <= fits:
        return cut(contract_in_a_task(pairs))
    both = cut(both_ways(pairs, "a", "b").distinct())
    roots = cut(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("root")))
    while True:
        near = both.join(roots.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("near"))
        step = roots.join(near, "node").select("node", "root", F.least("root", "near").alias("next"))
        jump = roots.select(F.col("node").alias("next"), F.col("root").alias("far"))
        step = cut(step.join(jump, "next", "left").select("node", "root", F.least("next", F.coalesce("far", "next")).alias("next")))
        done = step.where("root != next").limit(1).count() == 0
        roots = step.select("node", F.col("next").alias("root"))
        if done:
            return roots


def rooted(edges: DataFrame, roots: DataFrame) -> DataFrame:
    """edges with r1 and r2, the roots of their ends."""
    one, two = (roots.select(F.col("node").alias(h), F.col("root").alias(f"{r}_")) for h, r in (("h1", "r1"), ("h2", "r2")))
    return edges.join(one, "h1", "left").join(two, "h2", "left").select(*edges.columns, F.coalesce("r1_", "h1").alias("r1"), F.coalesce("r2_", "h2").alias("r2"))


def collisions(edges: DataFrame, roots: DataFrame) -> DataFrame:
    """Keys of positive edges that join two nodes of one negative component."""
    return rooted(edges.where("positive"), roots).where("r1 = r2").select("key")


def simple_edges(edges: DataFrame, roots: DataFrame) -> DataFrame:
    """(a, b) distinct contracted positive edges, a < b."""
    return rooted(edges.where("positive"), roots).where("r1 != r2").select(F.least("r1", "r2").alias("a"), F.greatest("r1", "r2").alias("b")).distinct()


def peel(simple: DataFrame, k: int = 4, most: int = 1000) -> tuple[DataFrame, DataFrame, list[int]]:
    """(nodes: node, round; core edges; edges left after each round): nodes with fewer than k neighbours go, round by round."""
    left, removed, sizes = cut(simple), None, []
    for turn in range(most):
        low = both_ways(left, "a", "b").groupBy("a").agg(F.count(F.lit(1)).alias("degree")).where(F.col("degree") < k).select(F.col("a").alias("node"), F.lit(turn).alias("round"))
        low = cut(low)
        if not low.limit(1).count():
            break
        removed = low if removed is None else removed.unionAll(low)
        left = cut(left.join(low.select(F.col("node").alias("a")), "a", "left_anti").join(low.select(F.col("node").alias("b")), "b", "left_anti").select("a", "b"))
        sizes.append(left.count())
    if removed is not None:
        # nodes that lost their last neighbours without being peeled come last, and so are coloured first
        gone = both_ways(simple, "a", "b").select(F.col("a").alias("node")).distinct().join(removed, "node", "left_anti").join(both_ways(left, "a", "b").select(F.col("a").alias("node")), "node", "left_anti")
        removed = cut(removed.unionAll(gone.select("node", F.lit(len(sizes)).alias("round"))))
    if removed is None:
        removed = simple.sparkSession.createDataFrame([], "node long, round int")
    return removed, left, sizes


def k_core(edges: DataFrame, k: int) -> DataFrame:
    """Edges (a, b) of the largest part in which every node has k neighbours or more."""
    return peel(edges, k)[1]


def component_sizes(simple: DataFrame) -> DataFrame:
    """(size, components): how many connected parts of contracted nodes have how many nodes."""
    as_edges = simple.select(F.col("a").alias("h1"), F.col("b").alias("h2"), F.lit(False).alias("positive"))
    return contract_negative(as_edges).groupBy("root").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def core_colours(core: DataFrame, small: int = kernel.SMALL_CORE) -> DataFrame | None:
    """(node, colour) of what peeling leaves, each connected part of up to `small` nodes coloured exactly in a task; None if one is larger or has no colouring."""
    roots = contract_negative(core.select(F.col("a").alias("h1"), F.col("b").alias("h2"), F.lit(False).alias("positive")))
    if roots.groupBy("root").agg(F.count(F.lit(1)).alias("size")).where(F.col("size") > small).limit(1).count():
        return None

    def colour(keys, table):
        pairs = list(zip(table.column("a").to_pylist(), table.column("b").to_pylist(), strict=True))
        near: dict = {}
        for x, y in pairs:
            near.setdefault(x, set()).add(y)
            near.setdefault(y, set()).add(x)
        found = kernel.colour_exactly(sorted(near), near)
        # a part without a colouring is told by a null
        rows = [(x, found[x]) for x in sorted(near)] if found else [(keys[0].as_py(), None)]
        return pa.table([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32())], names=["node", "colour"])

    parts = core.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).join(roots.select(F.col("node").alias("a"), "root"), "a")
    out = cut(parts.groupBy("root").applyInArrow(colour, "node long, colour int"))
    return None if out.where("colour IS NULL").limit(1).count() else out


def colour_rounds(peeled: DataFrame, simple: DataFrame, fixed: DataFrame | None = None) -> DataFrame:
    """(node, colour) of peeled nodes, last round first; within a round a node waits for neighbours of lower (hash, id). fixed: (node, colour) of the core,
    which comes before all and is among the result."""
    order = F.struct((-F.col("round")).alias("late"), F.xxhash64("node").alias("turn"), F.col("node"))
    ranked = cut(peeled.select("node", order.alias("rank")))
    near = both_ways(simple, "a", "b").join(ranked.select(F.col("node").alias("a"), F.col("rank").alias("mine")), "a").join(ranked.select(F.col("node").alias("b"), F.col("rank").alias("other")), "b")
    # a node's colour waits for its neighbours that come before it
    before = near.where(F.col("other") < F.col("mine")).select("a", "b")
    if fixed is not None:
        before = before.unionAll(both_ways(simple, "a", "b").join(fixed.select(F.col("node").alias("b")), "b").join(ranked.select(F.col("node").alias("a")), "a").select("a", "b"))
    before = cut(before)
    done, waiting = fixed, ranked.select("node")
    while True:
        if done is None:
            ready = waiting.join(before.select(F.col("a").alias("node")).distinct(), "node", "left_anti").select("node", F.lit(0).alias("colour"))
        else:
            seen = before.join(done.select(F.col("node").alias("b"), "colour"), "b", "left").groupBy(F.col("a").alias("node")).agg(F.count_if(F.col("colour").isNull()).alias("open"), F.expr("bit_or(coalesce(shiftleft(1, colour), 0))").alias("used"))
            ready = waiting.join(seen, "node", "left").where("coalesce(open, 0) = 0").select("node", F.expr("case when coalesce(used, 0) = 0 then 0 when used & 1 = 0 then 0 when used & 2 = 0 then 1 when used & 4 = 0 then 2 else 3 end").alias("colour"))
        ready = cut(ready)
        if not ready.limit(1).count():
            break
        done = ready if done is None else cut(done.unionAll(ready))
        waiting = cut(waiting.join(ready, "node", "left_anti"))
    return done


def build_globally(edges: DataFrame, n: int) -> tuple[DataFrame, DataFrame, DataFrame] | None:
    """(node colours: node, colour; roots; collided keys) of one graph over the cluster, or None if a 4-core is left that is too large or has no colouring."""
    roots = contract_negative(edges)
    simple = cut(simple_edges(edges, roots))
    peeled, core, _ = peel(simple)
    fixed = core_colours(core) if core.limit(1).count() else None
    if fixed is None and core.limit(1).count():
        return None
    colours = colour_rounds(peeled, simple, fixed)
    nodes = edges.sparkSession.range(n).select(F.col("id").alias("node")).join(roots, "node", "left").select("node", F.coalesce("root", "node").alias("root"))
    named = nodes.join(colours.select(F.col("node").alias("root"), "colour"), "root", "left").select("node", F.coalesce("colour", F.lit(0)).alias("colour"))
    return named, roots, collisions(edges, roots)


def rule_violations(edges: DataFrame, cells: DataFrame) -> DataFrame:
    """(positive, edges, violations): edges whose ends break their rule under cells (node, colour)."""
    one, two = (cells.select(F.col("node").alias(h), F.col("colour").alias(c)) for h, c in (("h1", "c1"), ("h2", "c2")))
    told = edges.join(one, "h1").join(two, "h2")
    return told.groupBy("positive").agg(F.count(F.lit(1)).alias("edges"), F.count_if((F.col("c1") != F.col("c2")) != F.col("positive")).alias("violations"))


def implied_pairs(edges: DataFrame, hops: int) -> DataFrame:
    """(hops, pairs): node pairs first joined by that many negative edges in a row, for 1 to `hops`."""
    both = cut(both_ways(edges.where("NOT positive"), "h1", "h2").distinct())
    seen = cut(both.where("a < b").select("a", "b", F.lit(1).alias("hops")))
    last = both
    for k in range(2, hops + 1):
        last = cut(last.select("a", F.col("b").alias("m")).join(both.select(F.col("a").alias("m"), "b"), "m").where("a != b").select("a", "b").distinct())
        fresh = last.where("a < b").join(seen, ["a", "b"], "left_anti").select("a", "b", F.lit(k).alias("hops"))
        seen = cut(seen.unionAll(fresh))
    return seen.groupBy("hops").agg(F.count(F.lit(1)).alias("pairs"))

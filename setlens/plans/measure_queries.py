"""Cost and accuracy measures, observed and in closed form, on grids of parameters."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from setlens.functions import hashing, theory
from setlens.operators import kernel, keys
from setlens.plans import universes as U
from setlens.sources.tables import table

QUERIES, ORACLES = {}, {}


def query(name, sql=None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


#: Seeds that one task tries on the same keys.
SEEDS_A_TASK = 10
#: Keys whose hashes are packed together.
HASHES_A_ROW = 1 << 18


def grid_rows(keyed, points):
    """(point, b1, b2, positive): 13 bytes a key for each of points (rho, share, seeds)."""
    labels = F.array(*(F.lit(round(share * 10_000)) for _, share, _ in points))
    swapped = F.array(*(F.lit(share > 0.5) for _, share, _ in points))
    rows = keyed.select(hashing.base(F.col("key"), "0").cast("int").alias("b1"), hashing.base(F.col("key"), "1").cast("int").alias("b2"), hashing.bucket(F.col("key"), "share", 10_000).alias("label"))
    rows = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(len(points) - 1))).alias("point"))
    return rows.select("point", "b1", "b2", ((F.col("label") >= F.get(labels, F.col("point"))) != F.get(swapped, F.col("point"))).alias("positive"))


def collision_grid(keyed, grid):
    """(rho, share, seed, keys, n, positive, collisions) for each (rho, share, seed) of grid: only the negative edges are contracted, and nothing is coloured.

    A task gets the negative edges of its points first, 8 bytes each; of the positive ones it keeps as much only if it has several seeds to try."""
    seeds = {}
    for rho, share, seed in grid:
        seeds.setdefault((rho, share), []).append(seed)
    points = [(rho, share, every[k : k + SEEDS_A_TASK]) for (rho, share), every in seeds.items() for k in range(0, len(every), SEEDS_A_TASK)]
    total = keyed.count()
    names = ["rho", "share", "seed", "keys", "n", "positive", "collisions"]
    kinds = [pa.float64(), pa.float64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]

    def collided(root, b1, b2, seed):
        found = 0
        for k in range(0, len(b1), kernel.PIECE):
            u, v = kernel.seeded_nodes(b1[k : k + kernel.PIECE], b2[k : k + kernel.PIECE], len(root), seed)
            found += np.count_nonzero(root[u] == root[v])
        return found

    def measure(batches):
        here, sides, root, seen, positives = None, None, None, 0, 0

        def contracted(seed):
            u, v = kernel.seeded_nodes(*sides[0], int(np.ceil(total * points[here][0])), seed)
            return kernel.contract(int(np.ceil(total * points[here][0])), u, v)

        def told():
            rho, share, every = points[here]
            n = int(np.ceil(total * rho))
            if root is not None:
                found = [seen]
            else:
                kept = [joined(x) for x in sides[1]]
                found = []
                for seed in every:
                    found.append(collided(contracted(seed), *kept, seed))
            rows = [(rho, share, seed, total, n, positives, f) for seed, f in zip(every, found, strict=True)]
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

        def joined(pieces):
            return np.concatenate([np.zeros(0, np.int32), *pieces]) if isinstance(pieces, list) else pieces

        for batch in batches:
            point = batch.column("point").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(point)) + 1).tolist(), len(point)]
            for k in range(len(cuts) - 1):
                part = batch.slice(cuts[k], cuts[k + 1] - cuts[k])
                if not part.num_rows:
                    continue
                if point[cuts[k]] != here:
                    if here is not None:
                        if isinstance(sides[0][0], list):
                            sides[0] = [joined(x) for x in sides[0]]
                        yield told()
                    here, sides, root, seen, positives = int(point[cuts[k]]), [[[], []], [[], []]], None, 0, 0
                b1, b2 = (part.column(c).to_numpy() for c in ("b1", "b2"))
                p = part.column("positive").to_numpy(zero_copy_only=False)
                sides[0][0].append(b1[~p].copy()) if isinstance(sides[0][0], list) else None
                sides[0][1].append(b2[~p].copy()) if isinstance(sides[0][1], list) else None
                if p.any():
                    positives += int(p.sum())
                    if isinstance(sides[0][0], list):
                        # the negative edges come first, so they are all there
                        sides[0] = [joined(x) for x in sides[0]]
                        if len(points[here][2]) == 1:
                            root = contracted(points[here][2][0])
                            sides[0] = [np.zeros(0, np.int32)] * 2
                    if root is not None:
                        seen += collided(root, b1[p], b2[p], points[here][2][0])
                    else:
                        for into, b in zip(sides[1], (b1, b2), strict=True):
                            into.append(b[p].copy())
        if here is not None:
            if isinstance(sides[0][0], list):
                sides[0] = [joined(x) for x in sides[0]]
            yield told()

    rows = grid_rows(keyed, points).repartition(len(points), "point").sortWithinPartitions("point", "positive")
    return rows.mapInArrow(measure, "rho double, share double, seed int, keys long, n long, positive long, collisions long")


def graph_grid(keyed, grid, until_failure=False):
    """One graph for each (rho, share, seed) of grid over the keys (key): collisions, core and rounds.

    share is that of set 0, whose edges are negative unless it is over a half: then the sides are swapped. A point and SEEDS_A_TASK seeds are tried together, a
    seed being an affine map of the keys' hashes; a point's graph must fit a task (that of one shard does). There are as many tasks as the cluster runs at once,
    and each gets the hashes of all keys once, 8 bytes a key, and its points in turn: copies go with the tasks, not with the points.
    until_failure: the seeds after one that fails are left out."""
    seeds = {}
    for rho, share, seed in grid:
        seeds.setdefault((rho, share), []).append(seed)
    # points that fail are next to each other in this order, so dealing it in turn gives each task its part of them
    ordered = sorted(seeds.items(), key=lambda x: (x[0][1], x[0][0]))
    points = [(rho, share, every[k : k + SEEDS_A_TASK]) for (rho, share), every in ordered for k in range(0, len(every), SEEDS_A_TASK)]
    tasks = min(len(points), max(1, keyed.sparkSession.sparkContext.defaultParallelism))
    bounds = sorted({round(share * 10_000) for _, share, _ in points})

    def pack(batches):
        """(side, b1, b2): the hashes of some keys of a label between two bounds, as bytes."""
        held, count = [], 0

        def sides():
            b1, b2, label = (np.concatenate(x) for x in zip(*held, strict=True))
            side = np.searchsorted(bounds, label, "right")
            for x in np.unique(side):
                mine = np.flatnonzero(side == x)
                part = [pa.array([int(x)], pa.int32()), *(pa.array([b[mine].tobytes()], pa.binary()) for b in (b1, b2))]
                yield pa.RecordBatch.from_arrays(part, names=["side", "b1", "b2"])

        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(c).to_numpy() for c in ("b1", "b2", "label")])
                count += batch.num_rows
            if count >= HASHES_A_ROW:
                yield from sides()
                held, count = [], 0
        if held:
            yield from sides()

    kinds = [pa.float64(), pa.float64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int32(), pa.int64()]
    names = ["rho", "share", "seed", "keys", "n", "positive", "coloured", "collisions", "rounds", "core_nodes"]

    def measure(batches):
        # tasks that meet in a partition have the same keys, so those of one will do
        first, mine, sides = None, set(), [[] for _ in range(len(bounds) + 1)]
        for batch in batches:
            task, side = batch.column("task").to_numpy(), batch.column("side").to_numpy()
            mine |= set(task.tolist())
            for k in range(batch.num_rows):
                first = task[k] if first is None else first
                if task[k] == first:
                    sides[side[k]].append([np.frombuffer(batch.column(c)[k].as_buffer(), np.int32) for c in ("b1", "b2")])
        ends = np.cumsum([sum(len(x) for x, _ in parts) for parts in sides])
        hashes = []
        for which in range(2):
            hashes.append(np.concatenate([np.zeros(0, np.int32), *(x[which] for parts in sides for x in parts)]))
        # views of a batch hold all of it
        sides = batch = task = side = None
        for rho, share, every in [points[k] for k in range(len(points)) if k % tasks in mine]:
            cut = ends[bounds.index(round(share * 10_000))]
            low, high = ([b[:cut] for b in hashes], [b[cut:] for b in hashes])
            negative, positive = (high, low) if share > 0.5 else (low, high)
            n, out = int(np.ceil(len(hashes[0]) * rho)), []
            for seed in every:
                coloured, collided, rounds, core = kernel.outcome(n, negative, positive, seed)
                out.append((rho, share, seed, len(hashes[0]), n, len(positive[0]), coloured, collided, rounds, core))
                if until_failure and not coloured:
                    break
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    keys_only = keyed.where("key IS NOT NULL")
    rows = keys_only.select(hashing.base(F.col("key"), "0").cast("int").alias("b1"), hashing.base(F.col("key"), "1").cast("int").alias("b2"), hashing.bucket(F.col("key"), "share", 10_000).cast("int").alias("label"))
    copies = rows.mapInArrow(pack, "side int, b1 binary, b2 binary").select(F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))).alias("task"), "side", "b1", "b2")
    return copies.repartitionById(tasks, "task").mapInArrow(measure, "rho double, share double, seed int, keys long, n long, positive long, coloured boolean, collisions long, rounds int, core_nodes long")


def universe_grid(spark, sf, universe, grid, **how):
    source, columns, _ = U.MANY[universe]
    df = table(spark, sf, source)
    return graph_grid(df.select(keys.key_text(df, columns).alias("key")), grid, **how)


def universe_collisions(spark, sf, universe, grid):
    source, columns, _ = U.MANY[universe]
    df = table(spark, sf, source)
    return collision_grid(df.select(keys.key_text(df, columns).alias("key")), grid)


def orders_grid(spark, sf, grid, **how):
    return universe_grid(spark, sf, "orders", grid, **how)


def _collision_sql(points, universe="orders"):
    """First seed only: others are an affine map that SQL could follow but needn't."""
    parts = []
    for k, (rho, share) in enumerate(points):
        keyed = U.sql_shares(universe, share)
        n = f"CAST(ceil(count(*) * {rho}::DOUBLE) AS BIGINT)"
        edges = U.sql_edges(size=n, positive=f"set_id = {int(share <= 0.5)}")
        body = f"WITH RECURSIVE {keyed}, {edges}, {U.sql_roots()}, {U.sql_rooted()} SELECT {rho}::DOUBLE AS rho, {share}::DOUBLE AS share, 0 AS seed, count(*) AS keys, (SELECT n FROM size) AS n, count(*) FILTER (positive AND r1 = r2) AS collisions FROM rooted"
        parts.append(f"SELECT * FROM ({body}) t{k}")
    return " UNION ALL ".join(parts)


RHOS = [(r, 0.5) for r in (1.15, 1.2, 1.3, 1.4, 1.5)]
SHARES = [(1.1, s) for s in (0.0, 0.1, 0.2, 0.3, 0.4)]
#: From 45 to 55 % positive keys; over a half of negative ones the sides are swapped.
MIDDLE = [(1.15, s) for s in (0.55, 0.525, 0.5, 0.475, 0.45)]
SEEN = ("rho", "share", "seed", "keys", "n", "collisions")
for _name, _points in (("collisions_by_rho", RHOS), ("collisions_by_share", SHARES), ("collisions_about_half", MIDDLE)):
    query(_name, _collision_sql(_points))(lambda spark, sf, points=_points: universe_collisions(spark, sf, "orders", [(r, s, 0) for r, s in points]).select(*SEEN))

#: Universes in ascending order of size, and the points at which their collisions are counted.
SIZES = ("customer", "orders", "lineitem")
SIZE_POINTS = [(1.15, 0.5), (1.5, 0.5), (1.1, 0.25)]


@query("collisions_by_size", " UNION ALL ".join(f"SELECT '{u}' AS universe, * FROM ({_collision_sql(SIZE_POINTS, u)}) u_{u}" for u in SIZES))
def collisions_by_size(spark, sf):
    """Collisions hardly depend on the number of keys."""
    out = None
    for universe in SIZES:
        part = universe_collisions(spark, sf, universe, [(r, s, 0) for r, s in SIZE_POINTS]).select(F.lit(universe).alias("universe"), *SEEN)
        out = part if out is None else out.unionAll(part)
    return out


def beside_theory(seen):
    """Observed means over the seeds of each point beside the expectations."""
    means = seen.groupBy("rho", "share").agg(F.count(F.lit(1)).alias("seeds"), F.avg("collisions").alias("observed"), F.avg((F.col("collisions") == 0).cast("double")).alias("observed_clear"), F.first("n").alias("n"), F.first("positive").alias("p"), F.first("keys").alias("m"))
    q = F.col("m") - F.col("p")
    bound = 2 * F.col("p") * q / ((F.col("n") - 1) * (F.col("n") - 2 * q))
    return means.select("rho", "share", "seeds", "observed", bound.alias("expected"), "observed_clear", F.exp(-bound).alias("expected_clear"))


query("theory_fit")(lambda spark, sf: beside_theory(universe_collisions(spark, sf, "orders", [(r, s, seed) for r, s in RHOS for seed in range(30)])))
query("theory_fit_by_share")(lambda spark, sf: beside_theory(universe_collisions(spark, sf, "orders", [(r, s, seed) for r, s in SHARES + MIDDLE for seed in range(30)])))


query("success_by_rho")(lambda spark, sf: orders_grid(spark, sf, [(r, s, seed) for s, rs in ((0.0, (0.36, 0.42)), (0.1419, (0.48, 0.6)), (0.2429, (0.6, 0.75)), (0.4823, (1.02, 1.15))) for r in rs for seed in range(4)]).groupBy("share", "rho").agg(F.avg(F.col("coloured").cast("double")).alias("success"), F.avg("collisions").alias("collisions"), F.max("rounds").alias("rounds")))


@query("threshold_by_share")
def threshold_by_share(spark, sf, seeds=20):
    """Least rho of a grid from which all seeds succeed, and the bits a key it takes, by share of negative keys.

    Only rho over twice the share is tried: below, negative edges join most nodes, so that hardly an edge is left to colour and most keys collide."""
    grid = [(round(0.3 + 0.05 * k, 2), s / 10, seed) for k in range(18) for s in range(6) if 30 + 5 * k > 20 * s for seed in range(seeds)]
    rates = orders_grid(spark, sf, grid, until_failure=True).groupBy("share", "rho").agg(F.min(F.col("coloured").cast("int")).alias("all"))
    # over the rates themselves: a join of them with their own last failures would run all graphs twice
    last = F.max(F.when(F.col("all") == 0, F.col("rho"))).over(W.partitionBy("share"))
    return rates.withColumn("bad", F.coalesce(last, F.lit(0.0))).where("rho > bad").groupBy("share").agg(F.min("rho").alias("rho"), (F.min("rho") * 2).alias("bits_per_key"))


#: Universes whose keys and sets are counted for the closed forms, and those with two sides.
COUNTED = ("customer", "part", "orders", "orders5", "lineitem")
SIDES = ("orders", "orders_swapped", "lineitem")
RHO_GRID = (1.1, 1.15, 1.3, 1.5)


def _sql_counts():
    """(universe, m, s): keys and sets."""
    return "(" + " UNION ALL ".join(f"SELECT '{u}' AS universe, count({U._key_sql(U.MANY[u][1])})::DOUBLE AS m, count(DISTINCT {U.MANY[u][2]})::DOUBLE AS s FROM {U.MANY[u][0]}" for u in COUNTED) + ")"


def counted(spark, sf):
    out = None
    for u in COUNTED:
        source, columns, label = U.MANY[u]
        df = table(spark, sf, source)
        part = keys.labelled_keys(df, columns, label).agg(F.count("key").cast("double").alias("m"), F.count_distinct("label").cast("double").alias("s")).select(F.lit(u).alias("universe"), "m", "s")
        out = part if out is None else out.unionAll(part)
    return out


def _sql_sides():
    """(universe, m, q, p): keys, negative and positive ones."""
    return "(" + " UNION ALL ".join(f"SELECT * FROM (WITH {U.sql_pair(u)} SELECT '{u}' AS universe, count(*)::DOUBLE AS m, count(*) FILTER (set_id = 0)::DOUBLE AS q, count(*) FILTER (set_id = 1)::DOUBLE AS p FROM keyed) t_{u}" for u in SIDES) + ")"


#: The closed forms hold where cells are more than twice the negative keys.
GRID = f"(SELECT universe, m, rho, ceil(m * rho) AS n, q, p FROM {_sql_sides()} t, (SELECT unnest({list(RHO_GRID)}::DOUBLE[]) AS rho) r)"


@query("theory_grid", f"SELECT universe, m, rho, q / m AS share, round(2 * p * q / (n * (n - 1)), 9) AS simple, round(exp(-2 * p * q / (n * n)), 9) AS clear_simple, round(2 * q * q / n / 1000, 9) AS implied_3, round(2 * q * q / (n - 2 * q) / 1000, 9) AS implied, round(2 * p * q / ((n - 1) * (n - 2 * q)), 9) AS general, round(exp(-2 * p * q / ((n - 1) * (n - 2 * q))), 9) AS clear_general FROM {GRID} g WHERE n > 2 * q")
def theory_grid(spark, sf):
    """The closed forms at the sizes and shares that the universes have."""
    sides = None
    for u in SIDES:
        part = U.pair(spark, sf, u).agg(F.count("key").cast("double").alias("m"), F.count_if(F.col("set_id") == 0).cast("double").alias("q"), F.count_if(F.col("set_id") == 1).cast("double").alias("p")).select(F.lit(u).alias("universe"), "m", "q", "p")
        sides = part if sides is None else sides.unionAll(part)
    rows = sides.select("*", F.explode(F.array(*map(F.lit, RHO_GRID))).alias("rho")).withColumn("n", F.ceil(F.col("m") * F.col("rho")).cast("double")).where("n > 2 * q")
    p, q, n = F.col("p"), F.col("q"), F.col("n")
    forms = {"simple": theory.expect_simple(p, q, n), "clear_simple": F.exp(-2 * p * q / (n * n)), "implied_3": 2 * q * q / n / 1000, "implied": 2 * q * q / (n - 2 * q) / 1000, "general": 2 * p * q / ((n - 1) * (n - 2 * q)), "clear_general": F.exp(-2 * p * q / ((n - 1) * (n - 2 * q)))}
    return rows.select("universe", "m", "rho", (q / F.col("m")).alias("share"), *(F.round(f, 9).alias(k) for k, f in forms.items()))


@query("memory_at_error", f"SELECT universe, m, s, round(2.2 * ceil(log2(s)), 9) AS index_bits, round(log2(exp(1)) * log2((s - 1) / (10.0::DOUBLE / m)), 9) AS per_set_bits, round(log2(exp(1)) * log2((s - 1) / (10.0::DOUBLE / m)), 9) AS offset_bits, round(ceil(log2(s)) / 2 * log2(exp(1)) * log2(ceil(log2(s)) / 2 / (10.0::DOUBLE / m)), 9) AS code_bits FROM {_sql_counts()} c")
def memory_at_error(spark, sf):
    """Bits a key by method for the keys and sets of the universes."""
    out = [(r["universe"], r["m"], r["s"], round(theory.index_bits(r["s"]), 9), *(round(theory.bloom_bits(x, r["m"], r["s"]), 9) for x in ("set", "offset", "code"))) for r in counted(spark, sf).collect()]
    return spark.createDataFrame(out, "universe string, m double, s double, index_bits double, per_set_bits double, offset_bits double, code_bits double")


@query("reads_per_query", f"SELECT universe, CAST(s AS INT) AS s, CAST(2 AS BIGINT) AS ladder, CAST(2 AS BIGINT) AS interleaved, CAST(2 * ceil(log2(s)) AS BIGINT) AS planes, CAST(8 * s AS BIGINT) AS bloom_set, CAST(8 * ceil(log2(s)) AS BIGINT) AS bloom_code, CAST(8 AS BIGINT) AS bloom_offset FROM {_sql_counts()} c")
def reads(spark, sf):
    """Memory words that a query touches, by method, for the sets of the universes."""
    names = ("ladder", "interleaved", "planes", "bloom_set", "bloom_code", "bloom_offset")
    return spark.createDataFrame([(r["universe"], int(r["s"]), *(theory.reads_per_query(m, int(r["s"]), 8) for m in names)) for r in counted(spark, sf).collect()], "universe string, s int, " + ", ".join(f"{m} long" for m in names))

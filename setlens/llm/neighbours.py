"""Approximate nearest neighbours by largest inner product: stable projections, kd-trees and a chi-square stopping test.

Largest inner product becomes smallest distance when each vector gets one more component that brings all to the
same norm (a query gets 0 there). Gaussian (2-stable) projections map the result to DIMENSIONS dimensions, where the squared
distance of two vectors is their true squared distance times a chi-square variate. A kd-tree over projections of a bounded
sample deals all vectors into cells, hot cells into blocks; within a block a second kd-tree makes leaves. A query takes
its leaves in order of projected distance and verifies their vectors with exact inner products; it stops when the next
leaf's squared projected distance exceeds the `confidence` quantile of chi-square times the squared distance of the k-th
neighbour so far: a vector that is nearer would then lie that far only with probability 1 - confidence. The home
cells are searched first, so the other cells get only queries, with their bound, that fail the test there; a cell is
tested by the box of all its vectors, not of its sample. Vectors are copied only as often as a cell's queries need blocks. Of equal vectors no more than the k + 1
of least vec_id can be among anyone's k nearest, so only these become candidates, and a large group of copies costs no more than a small one.

Defined results: vectors that are null, zero, empty or hold null or non-finite components take no part as query or
candidate, nor do rows with null vec_id; vectors meet those of their own length only; a row's own vec_id is no candidate, so repeated rows
of one id don't find each other; equal scores go to the smaller vec_id; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, table

NEIGHBOURS = 20
EVERY = 20
DIMENSIONS = 8
CONFIDENCE = 0.999
#: Vectors from which cells are learned, vectors of a block, of a leaf, and queries of a block.
SAMPLE = 20_000
BLOCK = 1_024
LEAF = 128
QUERY_BLOCK = 4_096
SEED = 5


def chi_square_quantile(p: float, k: int) -> float:
    """By bisection over the series of the lower incomplete gamma function."""

    def cdf(x: float) -> float:
        a, z = k / 2, x / 2
        term = total = 1 / a
        n = 1
        while term > total * 1e-15:
            term *= z / (a + n)
            total += term
            n += 1
        return total * math.exp(-z + a * math.log(z) - math.lgamma(a))

    low, high = 1e-9, 10.0 * k + 200
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if cdf(mid) < p else (low, mid)
    return high


def projection(size: int, dimensions: int = DIMENSIONS) -> np.ndarray:
    return np.random.default_rng([SEED, size]).standard_normal((size + 1, dimensions))


def project(vectors: np.ndarray, norm: float, query: bool) -> np.ndarray:
    """Projections of the vectors with one more component: what brings the norm to `norm`, or 0 for queries."""
    matrix = projection(vectors.shape[1])
    out = vectors @ matrix[:-1]
    if not query:
        out += np.sqrt(np.maximum(norm * norm - (vectors * vectors).sum(1), 0))[:, None] * matrix[-1]
    return out


def kd_split(points: np.ndarray, most: int) -> list[np.ndarray]:
    """Index arrays of leaves of at most `most` points, halved along the widest dimension."""
    leaves, todo = [], [np.arange(len(points))]
    while todo:
        part = todo.pop()
        if len(part) <= most:
            leaves.append(part)
            continue
        spread = np.ptp(points[part], axis=0)
        order = np.argsort(points[part, int(spread.argmax())], kind="stable")
        todo += [part[order[: len(part) // 2]], part[order[len(part) // 2 :]]]
    return leaves


def boxes_of(points: np.ndarray, leaves: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return np.stack([points[i].min(0) for i in leaves]), np.stack([points[i].max(0) for i in leaves])


def box_distances(queries: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Squared distances of queries to boxes."""
    out = np.zeros((len(queries), len(low)))
    for d in range(queries.shape[1]):
        gap = np.maximum(np.maximum(low[:, d] - queries[:, d : d + 1], queries[:, d : d + 1] - high[:, d]), 0)
        out += gap * gap
    return out


def dot(queries: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """Inner products of rows, added component by component, so that equal vectors score exactly alike everywhere."""
    total = np.zeros(len(queries))
    for d in range(queries.shape[1]):
        total += queries[:, d] * vectors[:, d]
    return total


def search_block(ids: np.ndarray, vectors: np.ndarray, query_ids: np.ndarray, queries: np.ndarray, floor: np.ndarray, k: int, norm: float, stop: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, candidate row, score): each query's best k of the block that reach its floor, verified leaf by leaf."""
    points, asked = project(vectors, norm, False), project(queries, norm, True)
    leaves = kd_split(points, LEAF)
    near = box_distances(asked, *boxes_of(points, leaves))
    order = np.argsort(near, axis=1)
    sizes = (queries * queries).sum(1) + norm * norm
    best = np.full((len(queries), k), -np.inf)
    found_q, found_c, found_s = [], [], []
    active = np.arange(len(queries))
    slack = 1e-9 * (1 + norm * np.sqrt((queries * queries).sum(1)))
    for turn in range(len(leaves)):
        kth = np.maximum(best[active, 0], floor[active])
        limit = np.where(np.isfinite(kth), stop * np.maximum(sizes[active] - 2 * kth, 0), np.inf)
        active = active[near[active, order[active, turn]] <= limit]
        if not len(active):
            break
        for leaf in np.unique(order[active, turn]):
            rows = active[order[active, turn] == leaf]
            members = leaves[leaf]
            scores = queries[rows] @ vectors[members].T
            scores[query_ids[rows][:, None] == ids[members][None, :]] = -np.inf
            keep = (scores >= (np.maximum(best[rows, 0], floor[rows]) - slack[rows])[:, None]) & (scores > -np.inf)
            a, b = np.nonzero(keep)
            found_q.append(rows[a])
            found_c.append(members[b])
            found_s.append(scores[a, b])
            merged = np.concatenate([best[rows], scores], axis=1)
            best[rows] = np.partition(merged, merged.shape[1] - k, axis=1)[:, -k:]
            best[rows] = np.sort(best[rows], axis=1)
    if not found_q:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(0)
    q, c, s = map(np.concatenate, (found_q, found_c, found_s))
    good = s >= np.maximum(best[q, 0], floor[q]) - slack[q]
    q, c = q[good], c[good]
    s = dot(queries[q], vectors[c])
    order = np.lexsort((ids[c], -s, q))
    q, c, s = q[order], c[order], s[order]
    first = np.searchsorted(q, q)
    top = np.arange(len(q)) - first < k
    return q[top], c[top], s[top]


def matrix(column: pa.ChunkedArray, width: int) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, width)


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, v, width, norm) of the vectors that take part."""
    v = F.col("embedding")
    fine = F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False)) & F.coalesce(F.exists(v, lambda x: x != 0), F.lit(False))
    rows = vectors.where(F.col("vec_id").isNotNull() & v.isNotNull() & fine).select(F.col("vec_id").cast("long").alias("vec_id"), v.cast("array<double>").alias("v"))
    return rows.withColumn("width", F.size("v")).withColumn("norm", F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)))


def _assign(rows: DataFrame, cells: dict[int, tuple], norms: dict[int, float], query: bool, stop: float, k: int) -> DataFrame:
    """Candidates get their nearest cell; queries the nearest one as home and the squared distance to all."""
    sent = rows.sparkSession.sparkContext.broadcast((cells, norms))

    def run(batches):
        cells, norms = sent.value
        for batch in batches:
            if not batch.num_rows:
                continue
            width = np.asarray(batch.column(2))
            for size in np.unique(width):
                part = batch.filter(pa.array(width == size))
                low, high = cells[int(size)]
                near = box_distances(project(matrix(part.column(1), int(size)), norms[int(size)], query), low, high)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), pa.array(near.argmin(1).astype(np.int32))], names=["vec_id", "v", "width", "cell"])

    return rows.select("vec_id", "v", "width").mapInArrow(run, "vec_id long, v array<double>, width int, cell int")


def candidates_of(rows: DataFrame, k: int) -> DataFrame:
    """Of each group of equal vectors the rows of the k + 1 least ids, a repeated row once; all tasks cut their own rows before the one shuffle."""
    same = ["width", "one", "two"]
    hashed = rows.withColumn("one", F.xxhash64("v")).withColumn("two", F.xxhash64("v", F.lit(SEED)))
    few = hashed.withColumn("turn", F.dense_rank().over(W.partitionBy(*same).orderBy("vec_id"))).where(F.col("turn") <= k + 1)
    return few.dropDuplicates([*same, "vec_id"]).drop("one", "two", "turn")


def real_boxes(placed: DataFrame, cells: dict[int, tuple], norms: dict[int, float]) -> dict[int, tuple]:
    """The boxes of all rows placed in each cell, whatever the sample's were; a cell without rows is infinitely far."""
    sent = placed.sparkSession.sparkContext.broadcast(norms)
    names = [f"{side}{d}" for side in ("low", "high") for d in range(DIMENSIONS)]

    def run(batches):
        for batch in batches:
            width, cell = np.asarray(batch.column(1)), np.asarray(batch.column(2))
            for size in np.unique(width):
                at = np.flatnonzero(width == size)
                at = at[np.argsort(cell[at], kind="stable")]
                points = project(matrix(batch.column(0).take(pa.array(at)), int(size)), sent.value[int(size)], False)
                first = np.flatnonzero(np.diff(cell[at], prepend=-1))
                sides = np.concatenate([np.minimum.reduceat(points, first), np.maximum.reduceat(points, first)], axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(width[at][first]), pa.array(cell[at][first]), *map(pa.array, np.ascontiguousarray(sides.T))], names=["width", "cell", *names])

    found = placed.select("v", "width", "cell").mapInArrow(run, "width int, cell int, " + ", ".join(f"{x} double" for x in names))
    out = {w: (np.full_like(low, np.inf), np.full_like(high, -np.inf)) for w, (low, high) in cells.items()}
    for r in found.groupBy("width", "cell").agg(*((F.min if x.startswith("low") else F.max)(x).alias(x) for x in names)).collect():
        low, high = out[r["width"]]
        low[r["cell"]], high[r["cell"]] = r[2 : 2 + DIMENSIONS], r[2 + DIMENSIONS :]
    return out


def nearest(vectors: DataFrame, k: int = NEIGHBOURS, every: int = EVERY, confidence: float = CONFIDENCE, sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row whose vec_id is divisible by `every`, the k nearest found among all other rows."""
    spark, rows = vectors.sparkSession, usable(vectors)
    out = "query_id long, rank int, vec_id long, score double"
    sizes = {r["width"]: (r["n"], r["norm"]) for r in rows.groupBy("width").agg(F.count(F.lit(1)).alias("n"), F.max("norm").alias("norm")).collect()}
    if not sizes:
        return spark.createDataFrame([], out)
    stop = chi_square_quantile(confidence, DIMENSIONS)
    norms = {w: norm for w, (_, norm) in sizes.items()}
    cells = {}
    for width, (n, norm) in sizes.items():
        # the least by hash: a bounded sample that any order of the rows gives alike
        few = rows.where(F.col("width") == width).orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("v").toArrow()
        points = project(matrix(few.column("v"), width), norm, False)
        leaves = kd_split(points, max(1, len(points) * BLOCK * 2 // max(n, 1), 8))
        cells[width] = boxes_of(points, leaves)
    placed = cut(_assign(candidates_of(rows, k), cells, norms, False, stop, k))
    counts = {(r["width"], r["cell"]): r["count"] for r in placed.groupBy("width", "cell").count().collect()}
    parts = spark.createDataFrame([(w, c, max(1, -(-n // BLOCK))) for (w, c), n in counts.items()], "width int, cell int, parts int")
    asked = cut(_assign(rows.where(F.col("vec_id") % every == 0), cells, norms, True, stop, k).withColumnRenamed("vec_id", "query_id").withColumnRenamed("cell", "home"))
    candidates = placed.join(F.broadcast(parts), ["width", "cell"]).withColumn("part", F.pmod(F.xxhash64("vec_id", F.lit(SEED)), F.col("parts")).cast("int"))
    sent = spark.sparkContext.broadcast(norms)

    def search(left: pa.Table, right: pa.Table) -> pa.Table:
        kinds = [("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())]
        if not left.num_rows or not right.num_rows:
            return pa.schema(kinds).empty_table()
        width = left.column("width")[0].as_py()
        ids, asked_ids = left.column("vec_id").to_numpy(), right.column("query_id").to_numpy()
        q, c, s = search_block(ids, matrix(left.column("v"), width), asked_ids, matrix(right.column("v"), width), right.column("floor").to_numpy(), k, sent.value[width], stop)
        return pa.table([pa.array(asked_ids[q]), pa.array(ids[c]), pa.array(s)], schema=pa.schema(kinds))

    def visit(queries: DataFrame) -> DataFrame:
        """queries: query_id, v, width, cell, floor."""
        # one row a cell, of which a bounded sample makes a bounded number
        turns = F.broadcast(queries.groupBy("width", "cell").agg(F.ceil(F.count(F.lit(1)) / QUERY_BLOCK).cast("int").alias("turns")))
        keys = ["width", "cell", "part", "query_block"]
        given = candidates.join(turns, ["width", "cell"]).withColumn("query_block", F.explode(F.sequence(F.lit(0), F.col("turns") - 1))).select(*keys, "vec_id", "v")
        told = queries.join(F.broadcast(parts), ["width", "cell"]).join(turns, ["width", "cell"]).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        told = told.withColumn("query_block", F.pmod(F.xxhash64("query_id", F.lit(SEED + 1)), F.col("turns")).cast("int")).select(*keys, "query_id", "v", "floor")
        return given.groupBy(*keys).cogroup(told.groupBy(*keys)).applyInArrow(search, "query_id long, vec_id long, score double")

    first = cut(visit(asked.withColumn("cell", F.col("home")).withColumn("floor", F.lit(float("-inf")))))
    kth = best(first, k).where(F.col("rank") == k).select("query_id", F.col("score").alias("floor"))
    bounded = cut(asked.join(kth, "query_id", "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf")))))
    boxes = spark.sparkContext.broadcast(real_boxes(placed, cells, norms))

    def others(batches):
        for batch in batches:
            out = []
            floors, widths, homes = (np.asarray(batch.column(i)) for i in (3, 2, 4))
            for size in np.unique(widths):
                at = np.flatnonzero(widths == size)
                v = matrix(batch.column(1).take(pa.array(at)), int(size))
                near = box_distances(project(v, sent.value[int(size)], True), *boxes.value[int(size)])
                limit = stop * np.maximum((v * v).sum(1) + sent.value[int(size)] ** 2 - 2 * floors[at], 0)
                row, cell = np.nonzero((near <= limit[:, None]) & (np.arange(near.shape[1])[None, :] != homes[at][:, None]))
                out.append((at[row], cell))
            row, cell = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, int), np.zeros(0, int))
            take = pa.array(row)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), batch.column(2).take(take), batch.column(3).take(take), pa.array(cell.astype(np.int32))], names=["query_id", "v", "width", "floor", "cell"])

    more = bounded.select("query_id", "v", "width", "floor", "home").mapInArrow(others, "query_id long, v array<double>, width int, floor double, cell int")
    return best(first.unionByName(visit(more)), k).select("query_id", "rank", "vec_id", "score")


def best(found: DataFrame, k: int) -> DataFrame:
    """The k largest of each query; found has at most k rows of a query and block, and they are cut to k before they meet."""
    one = F.struct((-F.col("score")).alias("less"), "vec_id", "score")
    tops = found.distinct().groupBy("query_id").agg(F.slice(F.array_sort(F.collect_list(one)), 1, k).alias("top"))
    return tops.select("query_id", F.posexplode("top").alias("at", "one")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("one.vec_id").alias("vec_id"), F.col("one.score").alias("score"))


def op3_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"))


ORACLE = f"""
WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v) AS score
      FROM v q JOIN v c ON q.vec_id % {EVERY} = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, CAST(rank AS INT) AS rank, vec_id, score FROM
  (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
WHERE rank <= {NEIGHBOURS}
"""

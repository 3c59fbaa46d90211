"""Grids of graphs: against one graph after another, the bytes shuffled, and the kernel that tells outcomes only."""

import numpy as np
import pytest
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setlens import catalogue
from setlens.functions import hashing
from setlens.operators import kernel
from setlens.plans.measure_queries import graph_grid
from setlens.sources.tables import synthetic_keys

GRID = [(rho, share, seed) for rho, share in ((0.36, 0.0), (0.5, 0.0), (0.5, 0.1419), (0.75, 0.2429), (1.02, 0.5), (1.15, 0.5), (1.15, 0.55), (1.1, 1.0)) for seed in range(12)]


def one_by_one(keyed, grid):
    rows = keyed.select(hashing.base(F.col("key"), "0").alias("a"), hashing.base(F.col("key"), "1").alias("b"), hashing.bucket(F.col("key"), "share", 10_000).alias("label")).collect()
    b1, b2, label = (np.array([r[c] for r in rows]) for c in ("a", "b", "label"))
    out = []
    for rho, share, seed in grid:
        n, positive = int(np.ceil(len(b1) * rho)), (label >= round(share * 10_000)) != (share > 0.5)
        colour, _, collided, rounds, core = kernel.colour_graph(n, *kernel.seeded_nodes(b1, b2, n, seed), positive)
        out.append((rho, share, seed, len(b1), n, int(positive.sum()), colour is not None, int(collided.sum()), rounds, core))
    return out


@pytest.mark.parametrize("meet", (False, True))
def test_grid_is_that_of_one_graph_after_another(spark, monkeypatch, meet):
    if meet:
        # tasks that meet in a partition
        monkeypatch.setattr(DataFrame, "repartitionById", lambda df, n, task: df.repartition(3, task))
    keyed = synthetic_keys(spark, 2500).repartition(5)
    with_null = keyed.select("key").unionAll(spark.createDataFrame([(None,)], "key string"))
    want = one_by_one(keyed, GRID)
    assert sorted(map(tuple, graph_grid(with_null, GRID).collect())) == sorted(want)
    told = {tuple(r) for r in graph_grid(keyed, GRID, until_failure=True).collect()}
    assert told < set(want) and {r[:2] for r in told if not r[6]} == {r[:2] for r in want if not r[6]} != set()
    assert graph_grid(keyed.where("key IS NULL"), GRID).collect() == []


def test_copies_of_the_keys_go_with_tasks_not_with_points(spark):
    files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    on_disk = lambda: {f.getName(): f.length() for f in (lambda s: [s.apply(k) for k in range(s.length())])(files.getAllFiles())}
    keys, grid = 20_000, [(round(0.5 + 0.01 * k, 2), 0.1, 0) for k in range(80)]
    before = on_disk()
    assert graph_grid(synthetic_keys(spark, keys).select("key"), grid).count() == len(grid)
    shuffled = sum(size for name, size in on_disk().items() if name not in before)
    assert keys * 8 < shuffled < 1.3 * 8 * keys * spark.sparkContext.defaultParallelism


def test_thresholds_run_each_graph_once(spark):
    df = catalogue.QUERIES["threshold_by_share"](spark, "/root/testdata/sf0.001", seeds=1)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("measure(") == 1


@pytest.mark.parametrize("share", (0.0, 0.3, 0.5, 0.9))
def test_outcomes_are_those_of_colouring(share):
    rng = np.random.default_rng(3)
    for m in (0, 1, 30, 4000):
        b1, b2 = (rng.integers(0, hashing.PRIME, m).astype(np.int32) for _ in range(2))
        cut = int(m * share)
        for rho in (0.3, 0.4, 0.9, 1.2):
            n = int(np.ceil(m * rho)) + 2
            for seed in range(3):
                told = kernel.outcome(n, (b1[:cut], b2[:cut]), (b1[cut:], b2[cut:]), seed)
                colour, _, collided, rounds, core = kernel.colour_graph(n, *kernel.seeded_nodes(b1, b2, n, seed), np.arange(m) >= cut)
                assert told == (colour is not None, int(collided.sum()), rounds, core)


def plain_roots(n, u, v):
    root = list(range(n))
    for a, b in zip(u.tolist(), v.tolist(), strict=True):
        x, y = sorted((root[a], root[b]))
        root = [x if r == y else r for r in root]
    return root


@pytest.mark.parametrize("piece", (kernel.PIECE, 16))
def test_contraction_and_peeling_against_plain_definitions(monkeypatch, piece):
    monkeypatch.setattr(kernel, "PIECE", piece)
    rng = np.random.default_rng(8)
    for n, m in ((12, 5), (60, 70), (200, 480), (200, 900)):
        u, v = rng.integers(0, n, m), rng.integers(0, n, m)
        assert kernel.contract(n, u, v).tolist() == plain_roots(n, u, v)
        path = rng.permutation(n)
        assert not kernel.contract(n, path[1:], path[:-1]).any()
        a, b = kernel.distinct_pairs(n, np.minimum(u, v)[u != v], np.maximum(u, v)[u != v])
        pairs = sorted({(min(x, y), max(x, y)) for x, y in zip(u.tolist(), v.tolist(), strict=True) if x != y})
        assert list(zip(a.tolist(), b.tolist(), strict=True)) == pairs
        removed, core = kernel.peel(n, a, b)
        turn, gone, alive = 0, [-1] * n, set(range(n))
        while low := {x for x in alive if sum((p in alive and q in alive) for p, q in pairs if x in (p, q)) < 4}:
            for x in low:
                gone[x] = turn
            alive, turn = alive - low, turn + 1
        assert removed.tolist() == gone and core.tolist() == [p in alive and q in alive for p, q in pairs]

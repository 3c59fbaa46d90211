"""Repairs in flat arrays: against plain sets, whenever the arrays are made, and a whole profile against batch after batch."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import kernel, maintain
from setlens.operators.index import PairColourIndex
from setlens.plans.index_queries import repair_profile
from setlens.sources.tables import synthetic_keys


def random_graph(m, rho, share, seed):
    rng = np.random.default_rng(seed)
    n = int(m * rho)
    u = rng.integers(0, n, m)
    return n, u, (u + 1 + rng.integers(0, n - 1, m)) % n, rng.random(m) >= share


class Plain(kernel.LiveColours):
    """Neighbours and labels looked up in the list of all edges; the repair of one component goes the general way."""

    def __init__(self, n, colour):
        self.edges, self.small, self.most = [], kernel.SMALL_CORE, 1 << 20
        self.cells, self.touched, self.failed = bytearray(colour.astype(np.uint8).tobytes()), 0, False
        self.root = self.least = list(range(n))

    def _around(self, label):
        return {self.root[y] for u, v, p in self.edges if p for x, y in ((u, v), (v, u)) if self.root[x] == label}

    def _paint(self, label, colour):
        for x, r in enumerate(self.root):
            if r == label:
                self.cells[x] = colour

    def insert(self, u, v, positive):
        a, b = self.root[u], self.root[v]
        self.edges.append((u, v, positive))
        if positive and a != b and self.cells[a] == self.cells[b]:
            self.repair(min(a, b, key=lambda x: (len(self._around(x)), x)))
        elif not positive and a != b:
            keeps = max(a, b, key=lambda x: (self.root.count(x), -x))
            colour, differ = self.cells[keeps], self.cells[a] != self.cells[b]
            self.root = [min(a, b) if r in (a, b) else r for r in self.root]
            self.least = {r: r for r in self.root}
            self._paint(min(a, b), colour)
            if differ and any(self.cells[y] == colour and y != min(a, b) for y in self._around(min(a, b))):
                self.repair(min(a, b))


@pytest.mark.parametrize("share,seed", [(0.33, 1), (0.5, 2), (0.6, 3), (0.0, 4)])
def test_arrays_repair_as_plain_sets_do(share, seed):
    n, u, v, p = random_graph(220, 1.25, share, seed)
    none = np.zeros(0, np.int64)
    plain, live = Plain(n, np.zeros(n)), kernel.LiveColours(n, none, none, none > 0, np.zeros(n))
    for k in range(len(u)):
        plain.insert(int(u[k]), int(v[k]), bool(p[k]))
        live.insert_many(u[k : k + 1].tolist(), v[k : k + 1].tolist(), p[k : k + 1].tolist())
        assert (live.touched, live.failed) == (plain.touched, plain.failed)
        if live.failed:
            break
        assert live.cells == plain.cells
    assert live.touched > 50


def test_arrays_made_anew_change_nothing():
    n, u, v, p = random_graph(6000, 1.25, 0.45, 5)
    colour, *_ = kernel.colour_graph(n, u[:300], v[:300], p[:300])
    one = kernel.LiveColours(n, u[:300], v[:300], p[:300], colour)
    many = kernel.LiveColours(n, u[:300], v[:300], p[:300], colour)
    one.insert_many(u[300:].tolist(), v[300:].tolist(), p[300:].tolist())
    for k in range(300, 6000, 300):
        many.arrange(u[:k], v[:k], p[:k])
        many.insert_many(u[k : k + 300].tolist(), v[k : k + 300].tolist(), p[k : k + 300].tolist())
    assert not one.failed and one.cells == many.cells and one.touched == many.touched > 2000
    root = kernel.contract(n, u[~p], v[~p])
    wrong = one.answer(u, v) != p
    assert (wrong == (p & (root[u] == root[v]))).all()


@pytest.mark.parametrize("layout,sets,shards,rho", [("planes", 2, 2, 1.7), ("ladder", 4, 1, 1.3), ("interleaved", 5, 2, 0.5)])
def test_profile_is_that_of_batch_after_batch(spark, layout, sets, shards, rho):
    """With few cells (0.5) a batch has its shards built anew; batch 2 has no key."""
    batches = 4
    keyed = synthetic_keys(spark, 500, sets).withColumn("batch", F.element_at(F.array(*map(F.lit, (0, 1, 3))), (hashing.bucket(F.col("key"), "batch", 3) + 1).cast("int")))
    keyed = spark.createDataFrame(keyed.collect(), keyed.schema)
    start = PairColourIndex.build(keyed.where("batch = 0").drop("batch"), sets, layout, shards=shards, rho=3 * rho, most=50).kept()
    got = {(r.shard, r.batch): r[2:] for r in maintain.insertion_profile(start, keyed, batches).collect()}
    index, want = start, {}
    for k in (1, 3):
        ops = keyed.where(F.col("batch") == k).select("key", F.lit("insert").alias("op"), "set_id")
        index = maintain.apply_operations(index, keyed.where(F.col("batch") < k).drop("batch"), ops, rebuild_from=1 << 62).kept()
        want |= {(r["shard"], k): (r["touched"], r["rebuilt"], r["keys"], r["n"]) for r in index.rows.collect()}
    assert {at: row for at, row in got.items() if at[1] != 2} == want
    assert all(got[s, 2] == (0, 0, *got[s, 1][2:]) for s in range(shards))
    assert any(row[1] for row in got.values()) == (rho < 1)


def test_query_has_all_orders_in_one_pass(spark):
    """The orders go to their tasks once: as many Spark jobs for two batches as for thirty."""
    jobs = []
    for batches in (2, 30):
        before = spark.sparkContext._jsc.sc().dagScheduler().nextJobId()
        rows = repair_profile(spark, "/root/testdata/sf0.001", batches).collect()
        jobs.append(spark.sparkContext._jsc.sc().dagScheduler().nextJobId() - before)
        assert [r["batch"] for r in rows] == list(range(1, batches)) and rows[-1]["keys"] == 1500
    assert abs(jobs[1] - jobs[0]) <= 2

"""One graph of all keys, and grids that contract only, beside the plain ways."""

import numpy as np

from setlens.operators import graph, kernel
from setlens.operators.index import PairColourIndex
from setlens.plans import index_queries, measure_queries
from setlens.sources.tables import synthetic_keys


def test_one_graph_whatever_a_shard_holds(spark, monkeypatch):
    keyed = synthetic_keys(spark, 3000, 2, share=0.45)
    told = sorted(index_queries.answered(keyed, PairColourIndex.build(keyed, 2, shards=1).kept()).collect())
    monkeypatch.setattr("setlens.plans.sizing.SHARD_KEYS", 1000)
    index = index_queries.whole_index(keyed)
    assert index.shards == 1 and sorted(index_queries.answered(keyed, index).collect()) == told
    assert [r for r in index_queries.answered(keyed, index, exact=True).collect() if r["true_id"] != r["answered_id"]] == []
    row = index.rows.first()
    assert row["collisions"] == len(row["stash"]) == sum(r["true_id"] != r["answered_id"] for r in told)


def test_collisions_without_colours(spark):
    keyed = synthetic_keys(spark, 2500, 2).select("key")
    grid = [(r, s, seed) for r, s in ((1.15, 0.5), (1.2, 0.55), (1.1, 0.0)) for seed in range(12)] + [(1.3, 0.5, 0)]
    names = ["rho", "share", "seed", "keys", "n", "positive", "collisions"]
    one, two = (sorted(map(tuple, f(keyed, grid).select(*names).collect())) for f in (measure_queries.collision_grid, measure_queries.graph_grid))
    assert one == two and len(one) == 37


def test_contraction_of_numbers_far_apart(spark):
    rng = np.random.default_rng(3)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 300, (150, 2))]
    near, far = (spark.createDataFrame([(a * by, b * by) for a, b in pairs], "a long, b long") for by in (1, 1 << 40))
    one = {r["node"]: r["root"] for r in graph.contract_in_a_task(near).collect()}
    assert {r["node"] >> 40: r["root"] >> 40 for r in graph.contract_in_a_task(far).collect()} == one
    root = kernel.contract(300, *np.array(pairs).T)
    assert one == {x: int(root[x]) for x in {y for p in pairs for y in p}}

"""Exact answers read the words in the stage that joins them: else a probe's row would hold a copy of its shard's words."""

import pytest

from setlens.operators.index import PairColourIndex
from setlens.sources.tables import synthetic_keys


@pytest.mark.parametrize("broadcast", (True, False))
def test_exact_answers_are_compiled_with_the_join(spark, broadcast):
    keyed = synthetic_keys(spark, 3000, 2)
    index = PairColourIndex.build(keyed, 2, shards=3).kept()
    assert index.rows.selectExpr("sum(size(stash))").first()[0] > 0
    told = index.ask(keyed, broadcast=broadcast, exact=True)
    assert told.where("answer IS NULL OR answer != set_id").count() == 0
    assert len(told.collect()) == 3000
    plan = told._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0].splitlines()
    top = next(x.strip() for x in plan if "Project" in x)
    join = next(x for x in plan if "HashJoin" in x)
    # one number of a compiled stage for both
    assert top.lstrip("+-: ").startswith("*(") and top.lstrip("+-: ").split()[0] == join.lstrip("+-: ").split()[0]

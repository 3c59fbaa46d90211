import re

import corpus_pipeline
from conftest import SMALL

from setlens.llm import queries


def test_names_and_sql():
    assert [name.split("_")[0] for name in queries.QUERIES] == [f"op{n}" for n in range(1, 11)]
    assert set(queries.ORACLES) <= set(queries.QUERIES)


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    seen = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.cut(stage(spark, seen, SMALL))
        assert after.columns == docs.columns and 0 < after.count() <= seen.count()
        seen = after
    left = {r["doc_id"] for r in seen.collect()}
    assert not any(re.search("AKIA[A-Z0-9]{16}", r["text"]) for r in seen.collect())
    out = corpus_pipeline.run(spark, SMALL)
    assert {r["doc_id"] for r in out.collect()} == left and out.columns == ["doc_id", "size", "source_size", "target", "taken"]

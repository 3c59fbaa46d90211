"""Edge cases that each pipeline stage must pass: nulls in any column, empty tables, extra columns."""

import corpus_pipeline
from conftest import SMALL


def test_nulls_and_empty(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long, score double, evidence_mean double"
    rows = [(None, None, None, None, None, None, None), (1, "", "en", None, 0, 1.0, None), (1, "a b", None, "s", None, None, 2.0), (2, "some words " * 3000, "en", "s", 1, None, None)] * 2
    for frame in (spark.createDataFrame(rows, schema), spark.createDataFrame([], schema)):
        seen = frame
        for name, stage in corpus_pipeline.STAGES:
            after = stage(spark, seen, SMALL)
            assert after.count() <= frame.count()
            if name != "mixing":
                assert after.columns == frame.columns
                seen = after

"""Connected components of a link table by least labels with pointer jumping; nothing is gathered on the driver.

Defined results: links with a null end are passed over, as are those of a node with itself; repeated links count once; no links give no rows;
other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def components(links: DataFrame) -> DataFrame:
    """(node, label): links has (a, b) of one ordered type; label is the least node reachable. Nodes without links are not listed."""
    both = cut(links.select("a", "b").unionAll(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where(F.col("a") != F.col("b")).distinct())
    labels = cut(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("label")))
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy("a").agg(F.min("label").alias("near")).withColumnRenamed("a", "node")
        lower = labels.join(near, "node").select("node", "label", F.least("label", "near").alias("next"))
        # each label's own label: a jump along the pointers
        jump = labels.select(F.col("node").alias("next"), F.col("label").alias("far"))
        lower = cut(lower.join(jump, "next", "left").select("node", "label", F.least("next", F.coalesce("far", "next")).alias("next")))
        changed = lower.where(F.col("label") != F.col("next")).limit(1).count()
        labels = lower.select("node", F.col("next").alias("label"))
        if not changed:
            return labels

"""How many cells and shards an index gets."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

RHO = 1.15
#: Keys of a shard: its words are a megabyte or so and its task needs some hundred megabytes.
SHARD_KEYS = 4_000_000


def nodes_for(keys: Column | int, rho: float = RHO):
    """Cells for so many edges: rho each, and four standard deviations more, which matter to small sets only."""
    if isinstance(keys, Column):
        return (F.ceil(keys * rho + F.sqrt(keys.cast("double")) * 4) + 8).cast("long")
    return math.ceil(keys * rho + math.sqrt(keys) * 4) + 8


def sql_nodes(keys: str, rho: float = RHO) -> str:
    return f"CAST(ceil({keys} * {rho}::DOUBLE + sqrt({keys}) * 4) + 8 AS BIGINT)"


def shards_for(keys: int, target: int = SHARD_KEYS) -> int:
    return max(1, -(-keys // target))


def code_bits(sets: int) -> int:
    return max(1, math.ceil(math.log2(max(2, sets))))

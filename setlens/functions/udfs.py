"""The index as functions for SQL: a scalar set_of(key) and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from setlens.functions import hashing
from setlens.operators import kernel
from setlens.operators.index import BROADCAST_BYTES, PairColourIndex


def register_set_of(spark: SparkSession, index: PairColourIndex, name: str = "set_of_bases") -> None:
    """Registers name(shard, b1, b2) for a one-shard-or-more two-set index that may be broadcast; set_of_key() makes its arguments."""
    if index.w != 1 or index.bytes() > BROADCAST_BYTES:
        raise ValueError("for two-set indexes that may be broadcast")
    shards = {r["shard"]: (r["n"], r["seed"], r["flip"], kernel.unpack(np.array(r["words"], np.int64), r["n"])) for r in index.rows.collect()}
    sent = spark.sparkContext.broadcast(shards)

    @F.pandas_udf("int")
    def ask(shard: pd.Series, b1: pd.Series, b2: pd.Series) -> pd.Series:
        out = np.full(len(shard), -1)
        for k in shard.unique():
            at = (shard == k).to_numpy()
            n, seed, flip, cells = sent.value[k]
            u, v = kernel.seeded_nodes(b1.to_numpy()[at], b2.to_numpy()[at], n, seed)
            out[at] = (cells[u] != cells[v]).astype(int) ^ flip
        return pd.Series(out)

    spark.udf.register(name, ask)


def set_of_key(key: str, shards: int, name: str = "set_of_bases") -> str:
    """SQL text that asks the registered function for a key expression."""
    h = lambda tail: f"cast(conv(substring(md5(cast(concat({key}, '{tail}') as binary)), 1, 15), 16, 10) as bigint)"
    return f"{name}(cast(pmod({h('|s')}, {shards}) as int), pmod({h(f'|0|{hashing.SALT}')}, {hashing.PRIME}), pmod({h(f'|1|{hashing.SALT}')}, {hashing.PRIME}))"


@F.udtf(returnType="plane int, positive boolean")
class PlaneEdges:
    """The w signed edges of a set id, most significant bit first."""

    def eval(self, set_id: int, w: int):
        for j in range(w):
            yield j, bool(set_id >> (w - 1 - j) & 1)

"""Universes: any table becomes (key, set_id) with a dictionary of set labels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SEPARATOR = "|"


def key_text(df: DataFrame, columns: list[str]) -> Column:
    """Canonical text of a key: parts joined by SEPARATOR; binary as hex, structs and arrays as JSON; doubles are refused."""
    parts = []
    for name in columns:
        kind = df.schema[name].dataType
        if isinstance(kind, (T.DoubleType, T.FloatType)):
            raise TypeError(f"{name} is a floating-point column; cast it to make a key")
        if isinstance(kind, T.BinaryType):
            parts.append(F.hex(name))
        elif isinstance(kind, (T.StructType, T.ArrayType, T.MapType)):
            parts.append(F.to_json(name))
        else:
            parts.append(F.col(name).cast("string"))
    return F.concat_ws(SEPARATOR, *parts) if len(parts) > 1 else parts[0]


def labelled_keys(df: DataFrame, columns: list[str], label: str) -> DataFrame:
    """(key, label) by a SQL expression for the label."""
    return df.select(key_text(df, columns).alias("key"), F.expr(label).cast("string").alias("label"))


def set_dictionary(labelled: DataFrame) -> DataFrame:
    """(set_id, label, n_keys): labels in order, numbered from 0. As many rows as sets."""
    from pyspark.sql import Window as W

    counts = labelled.groupBy("label").agg(F.count(F.lit(1)).alias("n_keys"))
    return counts.select((F.row_number().over(W.orderBy("label")) - 1).cast("int").alias("set_id"), "label", "n_keys")


def normalise_sets(df: DataFrame, columns: list[str], label: str) -> tuple[DataFrame, DataFrame]:
    """(keyed: key, set_id; dictionary). The dictionary is broadcast if the planner finds it small: sets may be as many as hosts or users."""
    labelled = labelled_keys(df, columns, label)
    names = set_dictionary(labelled)
    keyed = labelled.join(names.select("label", "set_id"), labelled["label"].eqNullSafe(names["label"])).select("key", "set_id")
    return keyed, names


def disjointness_violations(keyed: DataFrame, column: str = "set_id") -> DataFrame:
    """Keys that occur more than once, with their numbers of rows and sets."""
    return keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n_rows"), F.count_distinct(column).alias("n_sets")).where("n_rows > 1")


def check_universe(keyed: DataFrame) -> None:
    """Refuses null keys, null sets and keys in two sets, naming some."""
    bad = keyed.where("key IS NULL OR set_id IS NULL").limit(3).collect()
    if bad:
        raise ValueError(f"null keys or sets: {bad}")
    bad = disjointness_violations(keyed).limit(3).collect()
    if bad:
        raise ValueError(f"keys that are not unique: {bad}")

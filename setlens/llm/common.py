"""Shared pieces: the session's checkpoint folder, Arrow plumbing and vectorised tokenising of UTF-8 bytes."""

from __future__ import annotations

import gc
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE_BYTES = 1 << 20

#: Odd multiplier of the rolling polynomial; its inverse modulo 2**64 lets a substring's hash be read off prefix sums.
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cut(df: DataFrame) -> DataFrame:
    """df with its lineage cut, kept in the folder that the cluster names in spark.checkpoint.dir.

    What led to it isn't needed any more; Spark deletes shuffle files of plans that neither side still holds, so both
    sides are asked to collect their garbage."""
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        path, master = spark.conf.get("spark.checkpoint.dir", None), context.master
        if path is None and master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(path or tempfile.mkdtemp(prefix="checkpoint-"))
    out = renewed(df.checkpoint(eager=True))
    del df
    release(spark)
    return out


def renewed(df: DataFrame) -> DataFrame:
    """A checkpointed frame without the size that the planner inherits: a join's is the product of its sides', which loops square round by round until planning itself takes minutes."""
    session = df.sparkSession
    return DataFrame(session._jsparkSession.internalCreateDataFrame(df._jdf.queryExecution().toRdd(), df._jdf.schema(), False), session)


def release(spark: SparkSession) -> None:
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def crc_remainder(column: str, modulus: int):
    """crc32 of an id's decimal text, modulo; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def map_arrow(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch | list[pa.RecordBatch]]], schema: str) -> DataFrame:
    """mapInArrow over slices of at most SLICE_BYTES of text or one row; make() runs once in each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            for part in sliced(batch):
                out = step(part)
                yield from out if isinstance(out, list) else [out]

    return df.mapInArrow(run, schema)


def sliced(batch: pa.RecordBatch, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    sizes = np.zeros(batch.num_rows, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_large_string(column.type):
            sizes += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, start = np.cumsum(sizes), 0
    while start < batch.num_rows:
        done = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, done + most, "right")))
        yield batch.slice(start, stop - start)
        start = stop


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all texts, offsets of each); a null text is empty."""
    column = pc.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], np.int64, count=len(column) + 1, offset=8 * column.offset)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None and column.buffers()[2].size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i modulo 2**64 for i below n."""
    if len(_powers.get("up", ())) < n:
        size = max(n, 2 * SLICE_BYTES)
        for name, base in (("up", BASE), ("down", INVERSE)):
            row = np.full(size, base, np.uint64)
            row[0] = 1
            _powers[name] = np.multiply.accumulate(row)
    return _powers["up"], _powers["down"]


def letters(fold: bool) -> np.ndarray:
    """A fixed odd 64-bit number for each byte; with fold, A-Z count as a-z."""
    numbers = np.random.default_rng(20).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    if fold:
        numbers[65:91] = numbers[97:123]
    return numbers


LETTERS, FOLDED = letters(False), letters(True)


def prefix_sums(data: np.ndarray, numbers: np.ndarray | None) -> np.ndarray:
    """Of the numbers that data points to, or of data itself."""
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data if numbers is None else numbers[data]) * powers(len(data) + 1)[0][: len(data)], out=sums[1:])
    return sums


def scramble(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser, so that low and high bits are alike."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def byte_set(pattern: str) -> np.ndarray:
    """Which bytes are word bytes: 'space' for [^\\x20\\x09-\\x0D], 'alnum' for [^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F] after folding A-Z."""
    inside = np.ones(256, bool)
    if pattern == "space":
        inside[[32, 9, 10, 11, 12, 13]] = False
    else:
        inside[:128] = False
        inside[48:58] = inside[97:123] = inside[65:91] = True
    return inside


SPACE_WORDS = byte_set("space")


def word_bounds(data: np.ndarray, offsets: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words, and for each text the index of its first word (one more at the end)."""
    mask = inside[data]
    edges = np.zeros(len(data) + 1, bool)
    edges[offsets] = True
    start, end = mask.copy(), mask.copy()
    if len(mask):
        start[1:] &= ~mask[:-1] | edges[1:-1]
        end[:-1] &= ~mask[1:] | edges[1:-1]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(column: pa.Array, inside: np.ndarray = SPACE_WORDS, fold: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts, and for each text the index of its first word (one more at the end)."""
    data, offsets = flat(column)
    starts, ends, firsts = word_bounds(data, offsets, inside)
    sums = prefix_sums(data, FOLDED if fold else LETTERS)
    return scramble((sums[ends] - sums[starts]) * powers(len(data) + 1)[1][starts] + (ends - starts).astype(np.uint64)), firsts


def ids_as_text(column: pa.Array) -> list[str | None]:
    return column.cast(pa.string()).to_pylist()

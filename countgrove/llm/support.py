"""What the text operators share: storage for intermediate tables, Arrow text blocks and word hashes.

Texts are handled as UTF-8 bytes in blocks of about half a megabyte (one text is never divided), so a
Python worker's memory follows the block size and the longest text, not the partition.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

__all__ = ["blocks", "join_hot", "keep", "mix", "per_row_sum", "segment_hash", "shared_dir", "ship", "shingles", "sort_rows", "utf8", "word_spans"]

BLOCK_BYTES = 1 << 19
_U = np.uint64


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only one machine's own session (master `local`) may go without it."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = os.path.join(tempfile.gettempdir(), "countgrove-checkpoints")
    return base.rstrip("/")


def keep(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def join_hot(left: DataFrame, right: DataFrame, on: list[str], weight: str, how: str = "inner", hot: int = 1_000, salts: int = 64) -> DataFrame:
    """Joins rows to a written table of one row a key, whose `weight` tells how many rows of `left` hold the key.

    Keys that hold more than one row in `hot` (there can be no more than `hot` of them, so their list is broadcast) are dealt over `salts`
    tasks, their rows of `right` copied to each; null keys, which meet nothing, are dealt as well.
    """
    total = right.agg(F.sum(weight)).first()[0] or 0
    many = (F.col(weight) * hot > total) & (F.col(weight) > salts)
    known = F.broadcast(right.where(many).select(*on, F.lit(True).alias("__hot")))
    spread = F.when(F.col("__hot") | F.greatest(*[F.col(c).isNull() for c in on], F.lit(False)), F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int")).otherwise(0)
    dealt = left.join(known, on, "left").withColumn("__salt", spread).drop("__hot")
    copied = right.withColumn("__salt", F.explode(F.when(many, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))))
    return dealt.join(copied, [*on, "__salt"], how).drop("__salt")


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a text column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    n = len(column)
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64, count=column.offset + n + 1)[column.offset :] if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(column: pa.Array, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of consecutive rows, of about `limit` bytes each."""
    data, offsets = utf8(column)
    n, at = len(offsets) - 1, 0
    while at < n:
        end = min(n, max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1))
        yield at, end, data[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at]
        at = end


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of the public SplitMix64 generator."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


_rng = np.random.default_rng(20240229)
_SYMBOL = _rng.integers(0, 2**64, 256, dtype=np.uint64)
_SYMBOL_FOLDED = _SYMBOL.copy()
_SYMBOL_FOLDED[65:91] = _SYMBOL[97:123]
_STEP = int(_rng.integers(0, 2**63, dtype=np.uint64)) | 1
_STEP_BACK = pow(_STEP, -1, 2**64)
_LANES = (_rng.integers(0, 2**63, 16, dtype=np.uint64) << _U(1)) | _U(1)
_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, np.uint64), np.ones(1, np.uint64))

#: The ASCII white space that separates words.
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        size = max(n, BLOCK_BYTES + 1)
        out = []
        for base in (_STEP, _STEP_BACK):
            row = np.full(size, base, np.uint64)
            row[0] = 1
            out.append(np.cumprod(row))
        if size > 4 * BLOCK_BYTES:
            return out[0], out[1]
        _powers = (out[0], out[1])
    return _powers


def segment_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold_case: bool = True) -> np.ndarray:
    """64-bit hashes of byte segments of a block, all at once, from one running sum over the bytes."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    forward, back = _power_tables(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((_SYMBOL_FOLDED if fold_case else _SYMBOL)[data] * forward[: len(data)], out=total[1:])
    return mix((total[ends] - total[starts]) * back[starts] + (ends - starts).astype(np.uint64) * _LANES[15])


def word_spans(data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word of a block, and the number of words before each row (length rows + 1)."""
    if not len(data):
        zero = np.zeros(0, np.int64)
        return zero, zero, np.zeros(len(offsets), np.int64)
    inside = ~separators[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    first = inside & (edge[:-1] | ~np.concatenate(([False], inside[:-1])))
    last = inside & (edge[1:] | ~np.concatenate((inside[1:], [False])))
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def shingles(words: np.ndarray, before: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of k-word shingles of each row, and the number of them before each row.

    A row with fewer than k words but at least one has its whole sequence as its one shingle.
    """
    counts = np.diff(before)
    n = np.where(counts >= k, counts - k + 1, (counts > 0).astype(np.int64))
    out_before = np.concatenate(([0], np.cumsum(n)))
    out = np.zeros(out_before[-1], np.uint64)
    if not len(out):
        return out, out_before
    row = np.repeat(np.arange(len(counts)), n)
    at = before[row] + np.arange(len(out)) - out_before[row]
    full = counts[row] >= k
    for j in range(k):
        there = full | (j < counts[row])
        out[there] += words[at[there] + j] * _LANES[j]
    out += np.minimum(counts[row], k).astype(np.uint64) * _LANES[14]
    return mix(out), out_before


def sort_rows(values: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each row in ascending order, and the number of them before each row."""
    values = values.copy()
    for a, b in zip(before[:-1].tolist(), before[1:].tolist()):
        if b - a > 1:
            values[a:b].sort()
    if not len(values):
        return values, before
    fresh = np.ones(len(values), bool)
    fresh[1:] = values[1:] != values[:-1]
    fresh[before[:-1][before[:-1] < len(values)]] = True
    seen = np.concatenate(([0], np.cumsum(fresh)))
    return values[fresh], seen[before]


def per_row_sum(values: np.ndarray, before: np.ndarray) -> np.ndarray:
    """Sum of each row's values (0 for an empty row); wraps for unsigned integers."""
    total = np.zeros(len(values) + 1, values.dtype)
    np.cumsum(values, out=total[1:])
    return total[before[1:]] - total[before[:-1]]

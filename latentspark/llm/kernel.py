"""Whole-array text kernels shared by the operators of this package.

Texts arrive as Arrow string columns.  Everything here works on the column's UTF-8 bytes with numpy,
a slice of a few megabytes at a time, so no Python string is made for each word or line.  A single
text longer than the slice is handled alone, whole.
"""

from __future__ import annotations

import gc
import os
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

U = np.uint64
SLICE = 1 << 20

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = True
LETTER[128:] = True

_BYTE = np.random.default_rng(20240611).integers(1, 2**63, 256, dtype=np.uint64) | U(1)
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def fold_case(data: np.ndarray) -> np.ndarray:
    """Lower case for A-Z and for the Latin-1 letters, which keep their length in UTF-8."""
    out = LOWER[data]
    if len(data) > 1:
        second = (data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97)
        out[1:][second] += 32
    return out


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (shift-multiply rounds); a bijection, so it adds no collisions."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "up" not in _powers or len(_powers["up"]) < n:
        size = max(n, SLICE + 1)
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            a = np.full(size, base, np.uint64)
            a[0] = 1
            _powers[name] = np.multiply.accumulate(a)
    return _powers["up"][:n], _powers["down"]


class Spans:
    """Hashes of any byte ranges of one buffer, from one pass of prefix sums."""

    def __init__(self, data: np.ndarray):
        up, self.down = _power(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_BYTE[data] * up[: len(data)], out=self.sums[1:])

    def hash(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        h = (self.sums[ends] - self.sums[starts]) * self.down[starts]
        return mix(h + (ends - starts).astype(np.uint64) * U(0xD6E8FEB86659FD93))


def column(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; a null counts as the empty text."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if array.null_count:
        array = array.fill_null("")
    wide = pa.types.is_large_string(array.type)
    _, offs, data = array.buffers()
    n = len(array)
    if n == 0 or data is None:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    o = np.frombuffer(offs, np.int64 if wide else np.int32)[array.offset : array.offset + n + 1].astype(np.int64)
    return np.frombuffer(data, np.uint8)[o[0] : o[-1]], o - o[0]


def slices(array: pa.Array, limit: int = SLICE):
    """(first row, last row + 1, bytes, offsets) for runs of rows of at most ``limit`` bytes, or one row."""
    data, offs = column(array)
    lo, n = 0, len(offs) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, hi, data[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row of every maximal run of bytes that are not white space."""
    w = ~SPACE[data]
    if not len(w):
        z = np.zeros(0, np.int64)
        return z, z, z
    full = offs[1:] > offs[:-1]
    before = np.empty_like(w)
    before[0] = False
    before[1:] = w[:-1]
    before[offs[:-1][full]] = False
    after = np.empty_like(w)
    after[-1] = False
    after[:-1] = w[1:]
    after[offs[1:][full] - 1] = False
    starts = np.flatnonzero(w & ~before)
    ends = np.flatnonzero(w & ~after) + 1
    return starts, ends, np.searchsorted(offs[1:], starts, "right")


def code_points(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Running count of code points, one longer than the data."""
    n = np.zeros(len(data) + 1, np.int64)
    np.cumsum((data & 0xC0) != 0x80, out=n[1:])
    return n


def per_row(row: np.ndarray, n: int) -> np.ndarray:
    """Where each row's items begin, n + 1 entries; ``row`` ascends."""
    return np.searchsorted(row, np.arange(n + 1))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from the session's spark.checkpoint.dir.

    Where that is unset, a session that runs in one process keeps its files below its warehouse; on a cluster this is an error,
    as executors would each write to a folder of their own.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/checkpoints"
    return base.rstrip("/")


def materialise(df: DataFrame) -> DataFrame:
    """Cut the lineage: write to the shared folder and read back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/llm-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Let the driver notice which shuffles nothing refers to any more: their files go only after it has collected its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


os.environ.setdefault("PYARROW_IGNORE_TIMEZONE", "1")

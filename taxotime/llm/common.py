"""Shared pieces of the text operators: the shared folder, staged tables and array-at-a-time token tools.

Staged tables are Parquet files in the folder that the session names in ``spark.checkpoint.dir`` (a folder all
executors see); a lost executor therefore never loses a staged result. Only where that setting is absent and the
master is local, as in tests, a temporary folder of the driver is used.
"""

from __future__ import annotations

import atexit
import functools
import shutil
import tempfile
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_local: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not _local:
        _local.append(tempfile.mkdtemp(prefix="taxotime-"))
        atexit.register(shutil.rmtree, _local[0], True)
    return "file://" + _local[0]


def staged(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` as a table in the shared folder and reads it back: cuts lineage, survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/tables/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """One of the given tables, pruned to ``cols``."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) with null texts as empty; columns of other names, clashing or not, are left behind."""
    return docs.select(docs[id_col].cast("long").alias("doc_id"), F.coalesce(docs[text_col], F.lit("")).alias("text"))


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z and nothing else."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def summed_blocks(blocks: DataFrame, add: Callable, kind: type) -> dict[int, np.ndarray]:
    """Blocks (block, part, cells) of all tasks put together, in two steps, so that no group has a row for every task.

    Meant for tables of a fixed number of cells; the result goes to the driver.
    """
    import pandas as pd

    shape = "block int, part int, cells binary"

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        total = functools.reduce(add, (np.frombuffer(c, kind) for c in pdf["cells"]))
        return pd.DataFrame({"block": pdf["block"][:1], "part": 0, "cells": [total.tobytes()]})

    some = blocks.groupBy("block", "part").applyInPandas(one, shape)
    return {r["block"]: np.frombuffer(r["cells"], kind) for r in some.groupBy("block").applyInPandas(one, shape).collect()}


def trim() -> None:
    """Gives freed memory of a Python worker back to the system, where the C library can; workers live on between tasks."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def planes(x: np.ndarray) -> bytes:
    """An array byte by byte: the first byte of all numbers, then the second; near numbers so take less when packed."""
    return x.view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def from_planes(data: bytes, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(size, -1).T).view(kind).ravel()


# --- arrays of tokens ---------------------------------------------------------------------------------------------

#: Bytes that part words: space and 0x09 to 0x0D.
WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
#: Folds A-Z to a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BASE, _INVERSE = 0x9E3779B97F4A7C15, pow(0x9E3779B97F4A7C15, -1, 1 << 64)
#: Bytes looked at together, so that the work arrays stay small; a longer text is one slice by itself.
SLICE = 1 << 20


@functools.lru_cache(maxsize=4)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    def run(base: int) -> np.ndarray:
        out = np.full(size, base, np.uint64)
        out[0] = 1
        return np.multiply.accumulate(out)

    return run(_BASE), run(_INVERSE)


def powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    return _powers(max(SLICE + 1, 1 << (size - 1).bit_length()) if size > SLICE + 1 else SLICE + 1)


def mix(h: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values (the finaliser of a public 64-bit hash)."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def text_buffer(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows; a null row is empty."""
    col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    if col.null_count:
        col = col.fill_null("")
    if not len(col):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, ends, data = col.buffers()
    kind = np.int64 if pa.types.is_large_string(col.type) else np.int32
    offsets = np.frombuffer(ends, kind)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    bytes_ = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return bytes_[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, most: int = SLICE):
    """Row ranges whose texts have at most ``most`` bytes together (or one row)."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def tokens(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words of a buffer; words never span two rows."""
    solid = ~WHITE[data]
    before = np.empty(len(data) + 1, bool)
    before[0] = before[-1] = False
    before[1:-1] = solid[:-1]
    starts = solid.copy()
    inner = offsets[1:-1]
    inner = inner[inner < len(data)]
    cut = np.zeros(len(data), bool)
    cut[inner] = True
    starts &= ~before[:-1] | cut
    ends = np.empty(len(data), bool)
    if len(data):
        ends[:-1] = solid[:-1] & (~solid[1:] | cut[1:])
        ends[-1] = solid[-1]
    return np.flatnonzero(starts), np.flatnonzero(ends) + 1


def token_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of every word: a polynomial by prefix sums modulo 2**64, and XXH64 for words above 256 bytes, since
    long strings of some structure have one polynomial value whatever its base."""
    up, down = powers(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=sums[1:])
    out = mix((sums[ends] - sums[starts]) * down[starts])
    for k in np.flatnonzero(ends - starts > 256).tolist():
        out[k] = xxhash.xxh64_intdigest(data[starts[k] : ends[k]].tobytes())
    return out

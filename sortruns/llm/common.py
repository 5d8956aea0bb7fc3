"""What the corpus operators share: shared-folder checkpoints, size-checked joins, Arrow text views.

Every helper takes only the columns it needs, so tables may hold further columns of any name.
"""

from __future__ import annotations

import ctypes
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

try:
    _trim = ctypes.CDLL(None).malloc_trim
except (OSError, AttributeError):  # not glibc
    _trim = None

#: Ids that a size-checked semi or anti join broadcasts at most (8 bytes each).
BROADCAST_IDS = 1_000_000


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one is set only where none is configured."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="sortruns-ckpt-"))
    return sc.getCheckpointDir()


def materialize(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint: it survives lost executors."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def by_ids(df: DataFrame, ids: DataFrame, key: str = "doc_id", keep: bool = True, limit: int = BROADCAST_IDS) -> DataFrame:
    """Rows of df whose key is (keep) or isn't (not keep) in ids.

    `ids` must be materialised and have the one column `key`. It is broadcast only if counted at
    no more than `limit` rows; beyond that both sides are shuffled by the key.
    """
    small = ids.limit(limit + 1).count() <= limit
    return df.join(F.broadcast(ids) if small else ids, key, "left_semi" if keep else "left_anti")


def held_out(doc_id) -> F.Column:
    """Whether crc32 of the id as text leaves remainder 2 by 4; a null id isn't held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def utf8(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string or binary array, nulls as empty, and the n + 1 offsets of its values."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if not len(arr):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    if arr.null_count:
        arr = pc.fill_null(arr, b"" if pa.types.is_binary(arr.type) or pa.types.is_large_binary(arr.type) else "")
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, offsets, data = arr.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    return np.frombuffer(data if data is not None else b"", np.uint8)[off[0] : off[-1]], off - off[0]


def slices(arr: pa.Array, most: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Bounds of consecutive row ranges of at most `most` bytes of text each, or of one longer row."""
    _, off = utf8(arr)
    at = 0
    while at < len(arr):
        to = max(at + 1, int(np.searchsorted(off, off[at] + most, "right")) - 1)
        yield at, min(to, len(arr))
        at = to


def tidy() -> None:
    """Give freed memory back to the system; a worker lives on through stages that need none of it."""
    pa.default_memory_pool().release_unused()
    if _trim:
        _trim(0)


_held: dict = {}


def held(key, make):
    """make(), made once and held by this process until something else is: a worker lives on through stages that need
    other models, and two at a time would add up."""
    if key not in _held:
        _held.clear()
        tidy()
        _held[key] = make()
    return _held[key]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BASE = 0x9E3779B97F4A7C15
_POWERS: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base ** 0, base ** 1, ... modulo 2 ** 64, at least n of them; kept per process."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        size = 1 << max(16, int(n - 1).bit_length())
        steps = np.full(size, base, np.uint64)
        steps[0] = 1
        have = _POWERS[base] = np.cumprod(steps, dtype=np.uint64)
    return have


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """c with c[j] - c[i] = the sum of (byte k + 1) * base ** k for i <= k < j, modulo 2 ** 64."""
    c = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * powers(_BASE, len(data))[: len(data)], out=c[1:])
    return c


def range_hash(c: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Position-free, scrambled hash of each byte range, from prefix_hash's array."""
    back = powers(pow(_BASE, -1, 1 << 64), len(c))
    return mix64((c[end] - c[start]) * back[start] + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def sliding_hash(c: np.ndarray, width: int) -> np.ndarray:
    """range_hash of every range of this width."""
    back = powers(pow(_BASE, -1, 1 << 64), len(c))
    return mix64((c[width:] - c[:-width]) * back[: len(c) - width] + np.uint64(width * 0xD6E8FEB86659FD93 % (1 << 64)))


def words(data: np.ndarray, off: np.ndarray, separator: np.ndarray, fold: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word (maximal run without separator bytes, inside a row) and word offsets by row."""
    if not len(data):
        return np.empty(0, np.uint64), np.zeros(len(off), np.int64)
    inside = ~separator[data]
    first = np.zeros(len(data) + 1, bool)
    first[off] = True
    start = inside.copy()
    start[1:] &= ~inside[:-1] | first[1:-1]
    end = inside.copy()
    end[:-1] &= ~inside[1:] | first[1:-1]
    s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
    return range_hash(prefix_hash(fold[data]), s, e), np.searchsorted(s, off)


#: A-Z to a-z, other bytes as they are.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Space, and tab to carriage return.
BLANK = np.zeros(256, bool)
BLANK[[32, *range(9, 14)]] = True

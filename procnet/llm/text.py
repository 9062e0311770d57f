"""Byte-level text kernels shared by the operators: words, hashes and blocks of rows in numpy.

A text is handled as the UTF-8 bytes that Arrow already holds; a word is a maximal run of bytes other than
0x20 and 0x09-0x0D (those bytes never occur inside a multi-byte character).
"""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import zstandard

U = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Odd multipliers of two independent polynomial hashes modulo 2**64, and their inverses.
BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
#: Bytes that a kernel handles at a time; its arrays take some 50 times as many.
CHUNK = 1 << 18
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def trim() -> None:
    """Gives freed memory back to the system, where the C library can."""
    _POWERS.clear()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


#: By operator: what empties the caches that it keeps from task to task.
FORGET: dict[str, Callable[[], None]] = {}


def tidy(run, owner: str = ""):
    """The same function of a task's batches. Its worker lives on for later tasks: it is trimmed at the task's end, and what
    other operators keep there goes when a task of this one begins."""

    @wraps(run)
    def wrapped(batches):
        for name, forget in FORGET.items():
            if name != owner:
                forget()
        try:
            yield from run(batches)
        finally:
            trim()

    return wrapped


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x ^= x >> U(33)
    x *= U(0xC4CEB9FE1A85EC53)
    x ^= x >> U(33)
    return x


def powers(which: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of a base and of its inverse."""
    have = _POWERS.get(which)
    if have is None or len(have[0]) < n:
        n = max(n, CHUNK + 1)
        made = []
        for base in (BASES[which], pow(BASES[which], -1, 1 << 64)):
            p = np.full(n, base, U)
            p[0] = 1
            made.append(np.multiply.accumulate(p))
        have = _POWERS[which] = (made[0], made[1])
        if n > 4 * CHUNK:  # not kept for later texts
            del _POWERS[which]
    return have[0][:n], have[1][:n]


def column(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; null counts as empty."""
    col = batch.column(batch.schema.get_field_index(name))
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    if not len(col):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = col.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[off[0] : off[-1]], off - off[0]


def squeeze(batches):
    """Replaces the column ``text`` of each batch by its compressed bytes: less to shuffle than what Spark's own codec leaves."""
    pack = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        at = batch.schema.get_field_index("text")
        buf, off = column(batch, "text")
        z = pa.array([pack.compress(buf[a:b].tobytes()) for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)], pa.binary())
        yield pa.RecordBatch.from_arrays([*batch.columns[:at], z, *batch.columns[at + 1 :]], [*batch.schema.names[:at], "z", *batch.schema.names[at + 1 :]])


def opened(batch: pa.RecordBatch, name: str = "z"):
    """The texts of a compressed column as arrays of bytes."""
    unpack = zstandard.ZstdDecompressor()
    for z in batch.column(batch.schema.get_field_index(name)):
        yield np.frombuffer(unpack.decompress(z.as_py()), np.uint8)


def longs(batch: pa.RecordBatch, name: str, null: int = -(1 << 63)) -> np.ndarray:
    col = batch.column(batch.schema.get_field_index(name)).cast(pa.int64())
    return np.asarray(col.fill_null(null) if col.null_count else col)


def blocks(offsets: np.ndarray, most: int = 2 * CHUNK) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes; a longer row stands alone."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1
        j = min(n, max(i + 1, j))
        yield i, j
        i = j


def words(buf: np.ndarray, offsets: np.ndarray, space: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and where each row's words begin (one more entry than rows)."""
    inside = ~space[buf]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cut = offsets[1:-1]
    cut = cut[cut < len(buf)]
    begins[cut] = inside[cut]  # no word crosses rows
    starts = np.flatnonzero(begins)
    stops = np.zeros(len(buf) + 1, bool)
    stops[1:-1] = inside[:-1] & (~inside[1:] | begins[1:])
    if len(buf):
        stops[-1] = inside[-1]
    ends = np.flatnonzero(stops)
    return starts, ends, np.searchsorted(starts, offsets)


def hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
    """A 64-bit hash of each word's bytes."""
    out = np.empty(len(starts), U)
    i = 0
    while i < len(starts):
        lo = int(starts[i])
        j = max(i + 1, int(np.searchsorted(ends, lo + CHUNK, "right")))
        hi = int(ends[j - 1])
        up, down = powers(which, hi - lo + 1)
        total = np.zeros(hi - lo + 1, U)
        np.cumsum((buf[lo:hi].astype(U) + U(1)) * up[: hi - lo], out=total[1:])
        s, e = starts[i:j] - lo, ends[i:j] - lo
        out[i:j] = (total[e] - total[s]) * down[s] + (e - s).astype(U) * U(0xA24BAED4963EE407)
        i = j
    return mix(out)


def grams(h: np.ndarray, n: int, which: int = 0) -> np.ndarray:
    """A hash of each run of n items, in order; positions whose run leaves the array are absent."""
    m = max(0, len(h) - n + 1)
    out = np.zeros(m, U)
    base = U(BASES[1 - which])
    for k in range(n):
        out *= base
        out += h[k : k + m]
    return mix(out)


def within(first: np.ndarray, n: int, total: int) -> np.ndarray:
    """Which of the runs of n items, by start, stay inside one row; first: each row's first item, then the end."""
    ok = np.zeros(max(0, total - n + 1), bool)
    if len(ok):
        step = np.zeros(total + 1, np.int32)
        lengths = np.diff(first)
        rows = np.flatnonzero(lengths >= n)
        np.add.at(step, first[rows], 1)
        np.add.at(step, first[rows] + lengths[rows] - n + 1, -1)
        ok = np.cumsum(step)[: len(ok)] > 0
    return ok


def owner(first: np.ndarray) -> np.ndarray:
    """The row of each item."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def runs(mask: np.ndarray) -> np.ndarray:
    """The maximal runs of True as rows of (start, end)."""
    edge = np.flatnonzero(np.diff(np.concatenate(([0], mask.view(np.int8), [0]))))
    return edge.reshape(-1, 2)


def cover(starts: np.ndarray, n: int, total: int) -> np.ndarray:
    """Which of ``total`` items lie in a run of n items that begins at one of the starts."""
    step = np.zeros(total + 1, np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(starts + n, total), -1)
    return np.cumsum(step[:-1]) > 0


def stored(df):
    """The frame as a compressed table in the shared checkpoint folder: lineage ends, and disk holds a third of a checkpoint."""
    path = f"{df.sparkSession.sparkContext.getCheckpointDir()}/stored-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def bytes_of(df) -> int:
    """Bytes of a frame as the planner estimates them from file sizes; no job runs."""
    try:
        n = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    except Exception:  # noqa: BLE001  a session without JVM access
        n = 1 << 62
    return n if n < 1 << 57 else 1 << 30


def partitions(df, per: int = 32 << 20) -> int:
    """Shuffle partitions for this frame's rows: the session's number, or more for a large input."""
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-bytes_of(df) // per))

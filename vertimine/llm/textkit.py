"""Vectorised word and shingle kernels over Arrow text columns.

One Arrow batch is cut into slices of a few megabytes of text; everything below
works on the raw UTF-8 buffer of a slice with numpy, so memory stays a small
multiple of the slice (or of one document, if that is longer).
"""

from __future__ import annotations

import ctypes
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

U = np.uint64
SLICE_BYTES = 2 << 20
SENT_ROWS = 1 << 16
BLOCK = 1 << 15

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: bytes of a word when only ASCII white space separates words
NON_BLANK = np.ones(256, bool)
NON_BLANK[[0x20, *range(0x09, 0x0E)]] = False
#: bytes of a word made of ASCII letters, digits and everything beyond ASCII (after lower-casing)
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = ALNUM[0x41:0x5B] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True

#: odd multipliers of the polynomial hashes, one pair (bytes, words) for each lane
LANES = ((0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93), (0xC2B2AE3D27D4EB4F, 0xA0761D6478BD642F))
_powers: dict[tuple[int, bool], np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def powers(base: int, n: int, inverse: bool = False) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, or those of its inverse."""
    have = _powers.get((base, inverse))
    if have is None or len(have) < n:
        step = pow(base, -1, 1 << 64) if inverse else base
        size = max(n, BLOCK + 1)
        have = np.full(size, step, U)
        have[0] = 1
        have = np.cumprod(have, dtype=U)
        if size <= 1 << 22:
            _powers[base, inverse] = have
    return have[:n]


def slices(batch: pa.RecordBatch, column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in row ranges of about ``limit`` bytes of text each."""
    if not batch.num_rows:
        return
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    part = np.cumsum(size.astype(np.int64)) // limit
    cuts = np.flatnonzero(np.diff(part)) + 1
    for a, b in zip([0, *cuts], [*cuts, batch.num_rows]):
        yield batch.slice(int(a), int(b - a))


class Words:
    """The words of a text column: byte spans in ``data`` and the first word of each row."""

    def __init__(self, column: pa.Array, table: np.ndarray = NON_BLANK, lower: bool = False):
        column = pc.fill_null(column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column, "")
        if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
            kind = np.int64
        else:
            kind = np.int32
        n = len(column)
        _, offsets, data = column.buffers()
        off = np.frombuffer(offsets, kind, count=n + 1, offset=column.offset * kind().itemsize).astype(np.int64) if n else np.zeros(1, np.int64)
        raw = np.frombuffer(data, np.uint8)[off[0]:off[-1]] if data is not None and off[-1] > off[0] else np.zeros(0, np.uint8)
        off = off - off[0]
        inside = table[raw]
        before = np.empty_like(inside)
        before[1:] = inside[:-1]
        after = np.empty_like(inside)
        after[:-1] = inside[1:]
        if len(raw):
            before[0] = after[-1] = False
            full = off[:-1][off[1:] > off[:-1]]
            before[full] = False
            after[off[1:][off[1:] > off[:-1]] - 1] = False
        self.rows, self.byte_offsets, self.raw = n, off, raw
        self.data = LOWER[raw] if lower else raw
        self.start = np.flatnonzero(inside & ~before)
        self.end = np.flatnonzero(inside & ~after) + 1
        self.first = np.searchsorted(self.start, off)
        self.count = np.diff(self.first)

    def __len__(self) -> int:
        return len(self.start)

    def hashes(self, lane: int = 0) -> np.ndarray:
        """A 64-bit hash of each word's bytes."""
        base, n = LANES[lane][0], len(self.start)
        out = np.empty(n, U)
        i = 0
        while i < n:
            at = self.start[i]
            j = max(i + 1, int(np.searchsorted(self.end, at + BLOCK, side="right")))
            j = min(j, n)
            block = self.data[at:self.end[j - 1]].astype(U) + U(1)
            total = np.empty(len(block) + 1, U)
            total[0] = 0
            np.cumsum(block * powers(base, len(block)), out=total[1:])
            s, e = self.start[i:j] - at, self.end[i:j] - at
            out[i:j] = (total[e] - total[s]) * powers(base, len(block) + 1, True)[s] + (e - s).astype(U)
            i = j
        return mix(out)

    def row_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.rows), self.count)

    def position(self) -> np.ndarray:
        """Each word's index in its row."""
        return np.arange(len(self.start)) - np.repeat(self.first[:-1], self.count)

    def room(self) -> np.ndarray:
        """For each word, how many words its row has from it on."""
        return np.repeat(self.first[1:], self.count) - np.arange(len(self.start))

    def word(self, i: int) -> bytes:
        return self.data[self.start[i]:self.end[i]].tobytes()


def windows(words: np.ndarray, size: int, lane: int = 0) -> np.ndarray:
    """Hash of ``size`` consecutive word hashes from each index on (meaningless where they cross a row's end)."""
    base, n = LANES[lane][1], len(words)
    if n < size:
        return np.zeros(0, U)
    if size <= 8:
        out = words[:n - size + 1].copy()
        for k in range(1, size):
            out = out * U(base) + words[k:n - size + 1 + k]
        return mix(out)
    total = np.empty(n + 1, U)
    total[0] = 0
    np.cumsum(words * powers(base, n), out=total[1:])
    return mix((total[size:] - total[:-size]) * powers(base, n - size + 1, True))


def sort_rows(values: np.ndarray, border: np.ndarray) -> np.ndarray:
    """A copy with each row's values ascending; a row lies between two borders. Rows are sorted one by one, which costs less than one sort under row numbers unless they are short."""
    if len(values) < 16 * len(border):
        return values[np.lexsort((values, np.repeat(np.arange(len(border) - 1), np.diff(border))))]
    out = values.copy()
    many = np.flatnonzero(np.diff(border) > 1)
    for a, b in zip(border[many].tolist(), border[many + 1].tolist()):
        out[a:b].sort()
    return out


def text_tag(words: Words) -> np.ndarray:
    """32 bits of each row's bytes: tells rows apart that repeat a doc_id."""
    out = np.zeros(words.rows, np.int64)
    for r in range(words.rows):
        a, b = words.byte_offsets[r:r + 2]
        out[r] = _crc(words.raw[a:b])
    return out


def _crc(x: np.ndarray) -> int:
    import zlib

    return zlib.crc32(x)


def whole_groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[dict[str, np.ndarray]]:
    """Sorted batches as numpy columns, cut so that no group of equal keys is split.

    Only the last group of a batch is carried over, so memory is one batch and one group."""
    carry: dict[str, np.ndarray] | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        now = {k: batch.column(k).to_numpy(zero_copy_only=False) for k in batch.schema.names}
        if carry is not None:
            now = {k: np.concatenate([carry[k], v]) for k, v in now.items()}
        changed = np.zeros(len(next(iter(now.values()))) - 1, bool)
        for k in keys:
            changed |= now[k][1:] != now[k][:-1]
        cut = np.flatnonzero(changed)
        if not len(cut):
            carry = now
            continue
        at = int(cut[-1]) + 1
        yield {k: v[:at] for k, v in now.items()}
        carry = {k: v[at:] for k, v in now.items()}
    if carry is not None:
        yield carry


def give_back() -> None:
    """Freed memory goes back to the system; an allocator would keep it for as long as the worker lives, and a worker serves all later tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc has it
    if trim:
        trim(0)


def lean(run):
    """A task's function that hands on at most ``SENT_ROWS`` rows at once and gives freed memory back after larger batches and at its end."""
    @wraps(run)
    def out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()  # what the task before left when its last rows were sent
        for batch in run(batches):
            rows = batch.num_rows
            for at in range(0, rows, SENT_ROWS):
                yield batch.slice(at, SENT_ROWS)
            if rows > SENT_ROWS:
                batch = None
                give_back()
        batch = None
        give_back()

    return out


def group_starts(columns: dict[str, np.ndarray], keys: list[str]) -> np.ndarray:
    n = len(columns[keys[0]])
    new = np.ones(n, bool)
    if n:
        new[1:] = False
        for k in keys:
            new[1:] |= columns[k][1:] != columns[k][:-1]
    return np.flatnonzero(new)


_shipped: set[str] = set()


def ship(spark) -> None:
    """Makes this package importable on executors that don't have it on their path."""
    import vertimine

    root = os.path.dirname(os.path.dirname(os.path.abspath(vertimine.__file__)))
    app = spark.sparkContext.applicationId
    if app in _shipped or root in os.environ.get("PYTHONPATH", "").split(":"):
        return
    where = tempfile.mkdtemp()
    spark.sparkContext.addPyFile(shutil.make_archive(os.path.join(where, "vertimine_package"), "zip", root, "vertimine"))
    _shipped.add(app)


def checkpoint_folder(spark) -> str:
    """The shared folder the cluster names. Only a local session without one, as in tests, gets a folder of its own."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        context = spark.sparkContext._jsc.sc().getCheckpointDir()
        if context.isDefined():
            where = context.get()
        elif spark.sparkContext.master.startswith("local"):
            where = tempfile.mkdtemp(prefix="checkpoint-")
            spark.sparkContext.setCheckpointDir(where)
        else:
            raise RuntimeError("spark.checkpoint.dir must name a shared folder")
    return where


_scopes: list[list[DataFrame]] = []


@contextmanager
def temporary():
    """Deletes the tables written inside at its end, when nothing reads them any more."""
    _scopes.append([])
    try:
        yield
    finally:
        drop(*_scopes.pop())


def written(spark, df: DataFrame, name: str = "table") -> DataFrame:
    """A copy as a Parquet table in the shared folder: its readers don't depend on executors or on the plan before it.

    The table's place is in ``written_at``, for ``drop``."""
    where = f"{checkpoint_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(where)
    out = spark.read.schema(df.schema).parquet(where)
    out.written_at = where
    if _scopes:
        _scopes[-1].append(out)
    return out


def drop(*tables: DataFrame) -> None:
    """Deletes written tables that nothing will read again."""
    for table in tables:
        where = getattr(table, "written_at", None)
        if where:
            path = table.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
            path.getFileSystem(table.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def at_most(rows: DataFrame, rank: Column, tie: Column, limit: int) -> DataFrame:
    """The rows of the highest ranks, at most ``limit`` of them (and all if there are no more).

    Where a rank crosses the limit, rows with the smallest hash ``tie`` (a long) are taken. What comes to the driver is a
    count for each rank (callers keep ranks few) and counts for 4,096 ranges of hashes at a time, never rows."""
    taken, open_, left = F.lit(False), None, limit
    for r in sorted(rows.groupBy(rank.alias("r")).count().collect(), key=lambda r: -r.r):
        if r["count"] > left:
            open_ = rank == r.r
            break
        left -= r["count"]
        taken = rank >= r.r
    for shift in (52, 40, 28, 16, 4):
        if open_ is None or left <= limit >> 7:
            break
        digit = F.shiftrightunsigned(tie, shift).bitwiseAND(F.lit(4095))
        counts = sorted((r.d, r["count"]) for r in rows.where(open_).groupBy(digit.alias("d")).count().collect())
        cut = 4096
        for d, n in counts:
            if n > left:
                cut = d
                break
            left -= n
        taken, open_ = taken | (open_ & (digit < cut)), open_ & (digit == cut) if cut < 4096 else None
    return rows.where(taken)

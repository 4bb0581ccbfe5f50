"""Vectorised text primitives shared by the operators of this subpackage.

Arrow string columns are read as their raw UTF-8 buffers, so splitting and hashing cost a
few numpy passes over the bytes instead of a Python object per word.

A *word* is a maximal run of bytes other than space and the controls 9-13; every such
separator is ASCII, so byte positions and code-point positions cut words alike.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_SALT = np.random.Generator(np.random.PCG64(20011)).integers(1, 2**63, 256, dtype=np.uint64) | U64(1)


def powers(n: int, base: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, by doubling."""
    out = np.ones(max(n, 1), U64)
    have, step = 1, base
    while have < n:
        m = min(have, n - have)
        out[have : have + m] = out[:m] * U64(step)
        have += m
        step = step * step % 2**64
    return out


_POW = powers(64, _BASE)
HASH_BYTES, GATHER_ITEMS = 1 << 18, 1 << 18
BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 2 << 20


def lean(run: Callable) -> Callable:
    """A mapInArrow function whose worker gives freed memory back when a partition ends, as workers stay for later stages."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
            trim(0)

    return over


def map_batches(df: DataFrame, run: Callable, schema: T.StructType | str) -> DataFrame:
    """df.mapInArrow(lean(run), schema) over batches of about BATCH_BYTES.

    Batches of 10,000 whole texts take tens of MB each, several times over: in the worker, and in the executor's native
    memory, which keeps what such buffers leave behind.  The size is read when the plan runs, which is the caller's
    doing, so it stays set in the session; one that the session has set already is left.
    """
    conf = df.sparkSession.conf
    if conf.get(BATCH, None) is None:
        conf.set(BATCH, str(BATCH_BYTES))
    return df.mapInArrow(lean(run), schema)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit values."""
    h = h ^ (h >> U64(33))
    h = h * U64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> U64(33))
    h = h * U64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> U64(33))


def slices(batch: pa.RecordBatch, column: str, max_bytes: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that a slice holds about max_bytes of text; a longer text stands alone."""
    col = batch.column(batch.schema.get_field_index(column))
    off = offsets(col)
    at, n = 0, batch.num_rows
    while at < n:
        to = int(np.searchsorted(off, off[at] + max_bytes, "right")) - 1
        to = min(n, max(at + 1, to))
        yield batch.slice(at, to - at)
        at = to


def _wide(col: pa.Array) -> bool:
    return pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)


def offsets(col: pa.Array) -> np.ndarray:
    kind = np.int64 if _wide(col) else np.int32
    raw = np.frombuffer(col.buffers()[1], kind, len(col) + 1, col.offset * np.dtype(kind).itemsize) if len(col) else np.zeros(1, kind)
    return raw.astype(np.int64)


def payload(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The column's bytes and its row offsets into them, from 0; a null row is empty."""
    off = offsets(col)
    data = col.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and len(col) else np.zeros(0, np.uint8)
    off = off - off[0]
    if col.null_count:
        size = np.diff(off) * np.asarray(col.is_valid())
        if size.sum() != off[-1]:
            keep = np.repeat(np.asarray(col.is_valid()), np.diff(off))
            raw = raw[keep]
            off = np.concatenate([[0], np.cumsum(size)])
    return raw, off


def word_spans(raw: np.ndarray, off: np.ndarray, space: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of every word; rows are separate even without a separator between."""
    n = len(raw)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, z
    word = ~space[raw]
    head = word.copy()
    head[1:] &= ~word[:-1]
    tail = word.copy()
    tail[:-1] &= ~word[1:]
    cut = off[:-1][off[:-1] < off[1:]]
    head[cut] |= word[cut]
    last = cut[cut > 0] - 1
    tail[last] |= word[last]
    start = np.flatnonzero(head)
    end = np.flatnonzero(tail) + 1
    row = np.searchsorted(off, start, "right") - 1
    return start, end, row


def span_hash(raw: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of each byte span [start, end); temporaries are held for HASH_BYTES at a time, or for one longer span."""
    if not len(start):
        return np.zeros(0, U64)
    ends = np.cumsum(end - start)
    cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, ends[-1], HASH_BYTES)), [0, len(start)]))
    return np.concatenate([_span_hash(raw, start[a:b], end[a:b], seed) for a, b in zip(cuts[:-1], cuts[1:])])


def _span_hash(raw: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int) -> np.ndarray:
    size = end - start
    total = int(size.sum())
    first = np.concatenate([[0], np.cumsum(size)[:-1]])
    within = np.arange(total, dtype=np.int64) - np.repeat(first, size)
    longest = int(size.max())
    table = _POW if longest <= len(_POW) else powers(longest, _BASE)
    gathered = raw[within + np.repeat(start, size)]
    terms = _SALT[gathered] * table[within]
    out = np.zeros(len(start), U64)
    if total:
        out[size > 0] = np.add.reduceat(terms, first[size > 0])
    return mix(out ^ mix(size.astype(U64) + U64(seed)))


def row_starts(row: np.ndarray, n_rows: int) -> np.ndarray:
    """Where the items of each row begin, for items in row order; n_rows + 1 entries."""
    return np.searchsorted(row, np.arange(n_rows + 1))


def shingle_hash(word: np.ndarray, row: np.ndarray, n_rows: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and row of every run of width words; a row with fewer words (but one) gives one run of all."""
    if not len(word):
        return word, row
    at = row_starts(row, n_rows)
    count = np.diff(at)
    h = mix(word + U64(1))
    step = U64(_BASE)
    m = len(word) - width + 1
    out, rows = np.zeros(0, U64), np.zeros(0, np.int64)
    if m > 0:
        acc = np.zeros(m, U64)
        for k in range(width):
            acc = mix(acc * step + h[k : k + m])
        ok = row[:m] == row[width - 1 :]
        out, rows = acc[ok], row[:m][ok]
    short = np.flatnonzero((count > 0) & (count < width))
    if len(short):
        acc, left = np.zeros(len(short), U64), count[short]
        for k in range(width - 1):
            more = left > k
            acc[more] = mix(acc[more] * step + h[at[:-1][short[more]] + k])
        acc = mix(acc + left.astype(U64))
        out, rows = np.concatenate([out, acc]), np.concatenate([rows, short])
        order = np.argsort(rows, kind="stable")
        out, rows = out[order], rows[order]
    return out, rows


def distinct_by_row(value: np.ndarray, row: np.ndarray, n_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each row, ascending within it, and row offsets; input rows ascend."""
    at = row_starts(row, n_rows)
    parts, sizes = [], np.zeros(n_rows + 1, np.int64)
    for r in range(n_rows):
        if at[r] < at[r + 1]:
            v = np.sort(value[at[r] : at[r + 1]])
            v = v[np.concatenate([[True], v[1:] != v[:-1]])]
            parts.append(v)
            sizes[r + 1] = len(v)
    return (np.concatenate(parts) if parts else np.zeros(0, value.dtype)), np.cumsum(sizes)


def gather(source: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """source[start:start+size] for each pair, joined; temporaries are held for GATHER_ITEMS at a time, or for one longer pair."""
    ends = np.cumsum(size)
    total = int(ends[-1]) if len(ends) else 0
    if not total:
        return source[:0]
    out = np.empty(total, source.dtype)
    cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, total, GATHER_ITEMS)), [0, len(ends)]))
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        lo, hi = int(ends[a] - size[a]), int(ends[b - 1])
        at = np.repeat(start[a:b] - (ends[a:b] - size[a:b]), size[a:b])
        at += np.arange(lo, hi)
        out[lo:hi] = source[at]
    return out

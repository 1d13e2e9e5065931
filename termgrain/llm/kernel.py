"""Vectorised text kernel shared by the Arrow operators.

Text arrives in Arrow batches.  ``blocks`` cuts a batch into runs of rows that hold a bounded number of
text bytes, and the functions here work on the raw UTF-8 bytes of such a block with numpy, so memory
follows the block size (or the single longest text), never the batch or the partition.

Nulls count as empty texts everywhere in this module.
"""

from __future__ import annotations

import ctypes
import sys
import types
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 2_500_000
_HASH_BYTES = 250_000

_U = np.uint64
_MASK = (1 << 64) - 1
_P = 0x9E3779B97F4A7C15 | 1
_Q = 0xD6E8FEB86659FD93 | 1
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


def worker_cache() -> dict:
    """A dict that outlives one task in a Python worker, even where this package is pickled by value."""
    name = "_termgrain_worker_cache"
    if name not in sys.modules:
        sys.modules[name] = types.ModuleType(name)
        sys.modules[name].store = {}
    return sys.modules[name].store


def release() -> None:
    """Gives freed memory back to the system; idle workers of earlier stages else keep it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def _powers(base: int, n: int, key: str) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64; grown by doubling and kept in the worker."""
    cache = worker_cache()
    have = cache.get(key)
    if have is None:
        have = np.ones(1, dtype=_U)
    while len(have) < n:
        step = _U(pow(base, len(have), 1 << 64))
        have = np.concatenate([have, have * step])
    cache[key] = have
    return have[:n]


def _byte_values() -> np.ndarray:
    return np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.int64).astype(_U) | _U(1)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser over uint64."""
    x = x.astype(_U, copy=True)
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: np.ndarray | None = None) -> np.ndarray:
    """64-bit hashes of the byte spans, which are sorted and don't overlap; ``fold`` maps bytes first."""
    out = np.empty(len(starts), dtype=_U)
    values = _byte_values()
    if fold is not None:
        values = values[fold]
    inverse = pow(_P, -1, 1 << 64)
    at = 0
    while at < len(starts):
        to = max(at + 1, int(np.searchsorted(ends, starts[at] + _HASH_BYTES, "right")))
        lo, hi = int(starts[at]), int(ends[to - 1])
        n = hi - lo
        sums = np.empty(n + 1, dtype=_U)
        sums[0] = 0
        np.cumsum(values[data[lo:hi]] * _powers(_P, n, "p"), out=sums[1:])
        s = starts[at:to] - lo
        e = ends[at:to] - lo
        out[at:to] = (sums[e] - sums[s]) * _powers(inverse, n + 1, "pi")[s] + (e - s).astype(_U)
        at = to
    return mix(out)


def distinct_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first, which): one index for every distinct span, and each span's place among those.

    Spans are sorted and don't overlap.  They are grouped by hash and then compared byte by byte with the first of
    their group; should a hash ever deceive, all are compared as byte strings."""
    _, first, which = np.unique(span_hashes(data, starts, ends), return_index=True, return_inverse=True)
    leader = first[which]
    length = ends - starts
    if (length == length[leader]).all():
        begin = np.cumsum(length) - length
        place = np.arange(int(length.sum()))
        if (data[place + np.repeat(starts - begin, length)] == data[place + np.repeat(starts[leader] - begin, length)]).all():
            return first, which
    seen: dict[bytes, int] = {}
    firsts, places = [], np.empty(len(starts), dtype=np.int64)
    for i, (a, b) in enumerate(zip(starts.tolist(), ends.tolist(), strict=True)):
        places[i] = seen.setdefault(data[a:b].tobytes(), len(seen))
        if places[i] == len(firsts):
            firsts.append(i)
    return np.array(firsts, dtype=np.int64), places


@dataclass
class Words:
    """Words of a block: byte spans, the row each belongs to, and for each row the range of its words."""

    starts: np.ndarray
    ends: np.ndarray
    row: np.ndarray
    first: np.ndarray  # rows + 1 entries


def words_of(data: np.ndarray, offsets: np.ndarray, separator: np.ndarray = SPACE) -> Words:
    """Maximal runs of non-separator bytes inside each row."""
    inside = ~separator[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[offsets] = True
    before = np.empty(len(data), dtype=bool)
    if len(data):
        before[0] = False
        before[1:] = inside[:-1]
        before[edge[:-1]] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.zeros(len(data), dtype=bool)
    if len(data):
        after[:-1] = inside[1:]
        after[edge[1:]] = False
    ends = np.flatnonzero(inside & ~after) + 1
    first = np.searchsorted(starts, offsets, "left")
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    return Words(starts, ends, row, first)


def windows(hashes: np.ndarray, row: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all windows of k consecutive words of one row, and the index of each window's first word."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.empty(0, dtype=_U), np.empty(0, dtype=np.int64)
    sums = np.empty(len(hashes) + 1, dtype=_U)
    sums[0] = 0
    np.cumsum(hashes * _powers(_Q, len(hashes), "q"), out=sums[1:])
    at = np.flatnonzero(row[:n] == row[k - 1 :])
    return mix((sums[at + k] - sums[at]) * _powers(pow(_Q, -1, 1 << 64), n, "qi")[at]), at


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string or binary column and its row offsets, which start at 0."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    kind = np.int64 if wide else np.int32
    _, where, body = column.buffers()
    if len(column) == 0 or where is None:
        return np.empty(0, dtype=np.uint8), np.zeros(len(column) + 1, dtype=np.int64)
    offsets = np.frombuffer(where, dtype=kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(body, dtype=np.uint8) if body is not None else np.empty(0, dtype=np.uint8)
    data = data[offsets[0] : offsets[-1]]
    return data, offsets - offsets[0]


def blocks(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = BLOCK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(rows, bytes, offsets) for runs of rows of at most ``limit`` text bytes, one row at least."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        data, offsets = text_buffers(batch.column(batch.schema.get_field_index(text)))
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1)
            to = min(to, batch.num_rows)
            yield batch.slice(at, to - at), data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
            at = to
        del batch, data
    release()


def per_row(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Number of set flags between consecutive offsets."""
    sums = np.zeros(len(flags) + 1, dtype=np.int64)
    np.cumsum(flags, out=sums[1:])
    return np.diff(sums[offsets])


def repeated(keys: np.ndarray) -> np.ndarray:
    """For each key, whether it occurs more than once."""
    out = np.zeros(len(keys), dtype=bool)
    if len(keys) < 2:
        return out
    order = np.argsort(keys)
    same = keys[order[1:]] == keys[order[:-1]]
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def lower_ascii() -> np.ndarray:
    fold = np.arange(256, dtype=np.uint8)
    fold[65:91] += 32
    return fold

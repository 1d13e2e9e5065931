"""Sorted runs of packed arrays: the unit in which the fingerprint and n-gram operators move and store data.

A mapper gathers fixed-width records, sorts them, cuts them by shard (the top bits of the leading 64-bit
key) and sends one binary row per shard; a reducer meets the rows of its shards one shard at a time.
Unlike one row per record this moves little more than the keys themselves.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

RUN = "shard int, run binary"


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of one length, as one buffer; integers are stored byte plane by byte plane, so that shuffle
    compression finds the empty ones."""
    n = len(arrays[0])
    parts = [np.array([n, len(arrays)], dtype=np.int64).tobytes(), "".join(a.dtype.char for a in arrays).encode().ljust(8)]
    for a in arrays:
        parts.append(np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(n, a.dtype.itemsize).T).tobytes())
    return b"".join(parts)


def unpack(buffer) -> list[np.ndarray]:
    n, k = np.frombuffer(buffer, dtype=np.int64, count=2).tolist()
    kinds = bytes(memoryview(buffer)[16:24]).decode().strip()
    out, at = [], 24
    for kind in kinds[:k]:
        dtype = np.dtype(kind)
        planes = np.frombuffer(buffer, dtype=np.uint8, count=n * dtype.itemsize, offset=at)
        out.append(np.ascontiguousarray(planes.reshape(dtype.itemsize, n).T).view(dtype).reshape(n))
        at += dtype.itemsize * n
    return out


def flat_pack(arrays: list[np.ndarray]) -> list[bytes]:
    """Arrays of any lengths, in a layout that ``flat_open`` reads without copying."""
    head = [len(arrays)]
    for a in arrays:
        head += [len(a), ord(a.dtype.char)]
    parts = [np.array(head, dtype=np.int64).tobytes()]
    for a in arrays:
        body = np.ascontiguousarray(a).tobytes()
        parts.append(body + bytes(-len(body) % 8))
    return parts


def flat_open(buffer) -> list[np.ndarray]:
    k = int(np.frombuffer(buffer, dtype=np.int64, count=1)[0])
    head = np.frombuffer(buffer, dtype=np.int64, count=2 * k, offset=8).reshape(k, 2)
    out, at = [], 8 + 16 * k
    for n, kind in head.tolist():
        dtype = np.dtype(chr(kind))
        out.append(np.frombuffer(buffer, dtype=dtype, count=n, offset=at))
        at += -(-n * dtype.itemsize // 8) * 8
    return out


#: Beyond these many shards, shards grow to the greatest size before there are more of them.
_MANY, _LARGEST = 1 << 16, 256 << 20


def shard_count(df: DataFrame, bytes_each: int = 2 << 20, least: int = 256) -> int:
    """A power of two that follows the input's size, as Spark's own statistics give it; where they don't know it
    (rows that came from the driver or a checkpoint) the texts' bytes are summed.

    Shards of ``bytes_each`` input bytes keep tasks small; from 65,536 shards on they grow up to 256 MB first, since
    every mapper sends a row a shard."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size >= 1 << 55:
        size = df.agg(F.sum(F.octet_length(F.col("text").cast("string")))).first()[0] or 0
    n = least
    while n * (bytes_each if n < _MANY else _LARGEST) < size:
        n *= 2
    return n


def shard_of(key: np.ndarray, shards: int) -> np.ndarray:
    return (key >> np.uint64(64 - (shards.bit_length() - 1))).astype(np.int32)


def cut(key: np.ndarray, shards: int) -> np.ndarray:
    """Where each shard begins in keys sorted ascending; shards + 1 entries."""
    return np.searchsorted(key >> np.uint64(64 - (shards.bit_length() - 1)), np.arange(shards + 1, dtype=np.uint64))


def rows(ids: list[int], blobs: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary())], names=["shard", "run"])


def send(sorted_arrays: list[np.ndarray], shards: int) -> Iterator[pa.RecordBatch]:
    """One row per shard present; the first array is the sorted key."""
    edges = cut(sorted_arrays[0], shards)
    present = np.flatnonzero(np.diff(edges))
    for at in range(0, len(present), 4096):
        own = present[at : at + 4096]
        yield rows(own.tolist(), [pack(*(a[edges[s] : edges[s + 1]] for a in sorted_arrays)) for s in own.tolist()])


def send_to(shard: np.ndarray, arrays: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """One row per shard present; ``shard`` is ascending."""
    begin = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]])) if len(shard) else np.empty(0, dtype=np.int64)
    end = np.append(begin[1:], len(shard))
    for at in range(0, len(begin), 4096):
        own = [(int(shard[b]), b, e) for b, e in zip(begin[at : at + 4096].tolist(), end[at : at + 4096].tolist(), strict=True)]
        yield rows([s for s, _, _ in own], [pack(*(a[b:e] for a in arrays)) for _, b, e in own])


def gathered(batches: Iterator[list[np.ndarray]], limit: int) -> Iterator[list[np.ndarray]]:
    """Concatenates parallel arrays until they hold ``limit`` records."""
    held: list[list[np.ndarray]] = []
    n = 0
    for got in batches:
        if len(got[0]):
            held.append(got)
            n += len(got[0])
        if n >= limit:
            yield [np.concatenate(x) for x in zip(*held, strict=True)]
            held, n = [], 0
    if held:
        yield [np.concatenate(x) for x in zip(*held, strict=True)]


def dealt(df: DataFrame, shards: int, neighbours: int = 0) -> DataFrame:
    """Rows of one shard in one partition, next to each other; four shards a partition, or as many ``neighbours`` as are
    asked for.  Without these, shard numbers may run on beyond ``shards`` for records of another kind."""
    if neighbours:
        return df.repartitionById(shards // neighbours, F.floor(F.col("shard") / neighbours).cast("int")).sortWithinPartitions("shard")
    n = max(1, shards // 4)
    return df.repartitionById(n, F.pmod("shard", F.lit(n)).cast("int")).sortWithinPartitions("shard")


def by_shard(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[list[np.ndarray]]]]:
    """(shard, its runs) from rows sorted by shard; one shard is held at a time."""
    now, held = None, []
    for batch in batches:
        for shard, run in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if shard != now:
                if held:
                    yield now, held
                now, held = shard, []
            held.append(unpack(run.as_buffer()))
    if held:
        yield now, held
    held = []
    K.release()


def merged(runs: list[list[np.ndarray]]) -> list[np.ndarray]:
    return [np.concatenate(x) for x in zip(*runs, strict=True)]


def reduced(df: DataFrame, shards: int, function: Callable, schema: str) -> DataFrame:
    """Applies function(shard, runs) -> record batches to every shard."""

    def run(batches):
        for shard, held in by_shard(batches):
            yield from function(shard, held)

    return dealt(df, shards).mapInArrow(run, schema)

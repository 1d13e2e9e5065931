"""Near-duplicates by SimHash fingerprints, linked through a segment-popcount embedding.

A 64-bit fingerprint maps to the number of set bits in each of its 16 four-bit segments.  The Manhattan
distance of two such vectors never exceeds the fingerprints' Hamming distance, so fingerprints that
differ in at most two bits have vectors at distance two at most, and then some grid point lies within
distance one of both.  Each distinct fingerprint is therefore sent to the grid points around its vector
(33 at most); those that meet at a point are candidates.

Candidates are verified exactly and in linear time: two fingerprints differ in at most two bits if and
only if flipping at most one bit in each can make them equal.  Members of a point's group are flipped,
equal flips name verified links, and only a spanning set of links leaves the task, so a group of any size
gives fewer links than it has members and no pair list is ever formed.

Links and components are between fingerprints, not documents; a component's name is found afterwards.

Cases: null and wordless texts have fingerprint zero and are linked like any other; a null doc_id gets a
fingerprint, is never a component's name unless all its members' are null, and repeated doc_ids are judged
row by row; an empty table gives an empty result; other input columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .components import components
from .store import free_name, written

SEED = 42
SHINGLE = 3
BITS = 2
_KEYS_AT_ONCE = 1_000_000
#: A fingerprint of over this share of all rows is hot; so there are at most so many hot ones.
_HOT = 10_000


def _majority(digests: bytes) -> int:
    """The bits set in over half of the big-endian 64-bit values."""
    values = np.frombuffer(digests, dtype=np.uint8).reshape(-1, 8)
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(values), 1 << 16):
        ones += np.unpackbits(values[at : at + (1 << 16)], axis=1).sum(axis=0, dtype=np.int32)
    return int.from_bytes(np.packbits(2 * ones > len(values)).tobytes(), "big")


def fingerprint(text: bytes) -> int:
    from xxhash import xxh64_digest

    words = text.lower().split()
    if not words:
        return 0
    if len(words) < SHINGLE:
        return int.from_bytes(xxh64_digest(b" ".join(words), SEED), "big")
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    return _majority(b"".join([xxh64_digest(line[a:b], SEED) for a, b in zip(starts[: -SHINGLE + 1].tolist(), ends[SHINGLE - 1 :].tolist(), strict=True)]))


def _fingerprints(batches):
    for rows, data, offsets in K.blocks(batches):
        raw = data.tobytes()
        got = np.array([fingerprint(raw[a:b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)], dtype=np.uint64)
        yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index("doc_id")), pa.array(got.view(np.int64))], names=["doc_id", "fp"])


def _keyed_fingerprints(batches):
    for rows, data, offsets in K.blocks(batches):
        raw = data.tobytes()
        got = np.array([fingerprint(raw[a:b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)], dtype=np.uint64)
        yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index(c)) for c in ("doc_id", "key")] + [pa.array(got.view(np.int64))], names=["doc_id", "key", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (the fingerprint's 64 bits as a long): one row per input row."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_fingerprints, "doc_id long, fp long")


def grid_points(classes: DataFrame) -> DataFrame:
    """(point, fp, id): every fingerprint at its popcount vector and at the vectors one step away.

    The vector is one long with a four-bit field for each segment's count."""
    ones = F.lit(0x1111111111111111)
    vector = sum((F.shiftrightunsigned("fp", i).bitwiseAND(ones) for i in (1, 2, 3)), F.col("fp").bitwiseAND(ones))
    around = F.expr(
        "concat(array(vector),"
        " transform(filter(sequence(0, 15), i -> (shiftrightunsigned(vector, 4 * i) & 15L) < 4), i -> vector + shiftleft(1L, 4 * i)),"
        " transform(filter(sequence(0, 15), i -> (shiftrightunsigned(vector, 4 * i) & 15L) > 0), i -> vector - shiftleft(1L, 4 * i)))"
    )
    return classes.withColumn("vector", vector).select(F.explode(around).alias("point"), "fp", "id")


def _spanning(fp: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Verified links among the fingerprints (distinct), as (larger owner, smaller owner) rows of a forest."""
    if not len(fp):
        return np.empty((0, 2), dtype=np.int64)
    parent = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    flips = np.concatenate([[0], np.uint64(1) << np.arange(64, dtype=np.uint64)]).astype(np.uint64)
    parts = max(1, -(-len(fp) * 65 // _KEYS_AT_ONCE))
    step = max(1, _KEYS_AT_ONCE // 65)
    for part in range(parts):
        keys, whose = [], []
        for at in range(0, len(fp), step):
            k = (fp[at : at + step, None] ^ flips[None]).ravel()
            w = np.repeat(np.arange(at, min(len(fp), at + step)), 65)
            own = K.mix(k) % np.uint64(parts) == part if parts > 1 else slice(None)
            keys.append(k[own])
            whose.append(w[own])
        k, w = np.concatenate(keys), np.concatenate(whose)
        order = np.argsort(k, kind="stable")
        same = np.flatnonzero(k[order[1:]] == k[order[:-1]])
        for a, b in zip(w[order[same]].tolist(), w[order[same + 1]].tolist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
                out.append((a, b))
    pairs = owner[np.array(out, dtype=np.int64).reshape(-1, 2)]
    return np.stack([pairs.max(axis=1), pairs.min(axis=1)], 1) if len(pairs) else pairs


def _links(batches):
    """Rows come sorted by point; a batch's last group waits for the next batch."""
    rest = None

    def emit(point, fp, owner):
        edge = np.flatnonzero(point[1:] != point[:-1]) + 1
        begin, size = np.concatenate([[0], edge]), np.diff(np.concatenate([[0], edge, [len(point)]]))
        met = np.repeat(size > 1, size)
        fp, first = np.unique(fp[met], return_index=True)
        found = _spanning(fp, owner[met][first])
        return pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1])], names=["u", "v"])

    for batch in batches:
        got = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)]
        got[1] = got[1].view(np.uint64)
        if rest is not None:
            got = [np.concatenate([a, b]) for a, b in zip(rest, got, strict=True)]
        if not len(got[0]):
            continue
        last = int(np.searchsorted(got[0], got[0][-1], "left"))
        rest = [x[last:] for x in got]
        if last:
            yield emit(*(x[:last] for x in got))
    if rest is not None and len(rest[0]):
        yield emit(*rest)


def links(classes: DataFrame) -> DataFrame:
    """(u, v): a spanning set of the verified links between the classes (fp, id; fp distinct)."""
    dealt = grid_points(classes).repartition("point").sortWithinPartitions("point")
    return dealt.mapInArrow(_links, "u long, v long")


def _with_component(prints: DataFrame, named: DataFrame, rows: int) -> DataFrame:
    """``prints`` with the columns of ``named`` (fp, its number of rows ``n``, ...) for their fingerprint.

    Fingerprints held by over one in ``_HOT`` of all rows, at most ``_HOT`` of them, are joined by broadcast, so that
    no task meets all rows of one; the rest are shuffled."""
    hot = F.col("n") > max(100, rows // _HOT)
    few = F.broadcast(named.where(hot).withColumn("_hot", F.lit(True)))
    seen = prints.join(few, "fp", "left")
    columns = [*prints.columns, *(c for c in named.columns if c not in ("fp", "n"))]
    cold = prints.join(few.select("fp"), "fp", "left_anti").join(named.where(~hot), "fp")
    return seen.where("_hot").select(*columns).unionByName(cold.select(*columns))


def _linked(prints: DataFrame) -> DataFrame:
    """``prints`` with ``root``, the smallest fingerprint (as a signed long) that its own is linked to."""
    classes = written(prints.groupBy("fp").agg(F.count("*").alias("n")), "fingerprint-classes")
    roots = components(links(classes.select("fp", F.col("fp").alias("id"))))
    named = classes.join(roots, classes["fp"] == roots["node"], "left").select("fp", "n", F.coalesce("root", "fp").alias("root"))
    return _with_component(prints, written(named, "fingerprint-roots"), prints.count())


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fp, component_id: one row per input row."""
    linked = written(_linked(written(fingerprints(docs), "fingerprints")), "linked-fingerprints")
    sizes = linked.groupBy("root").agg(F.count("*").alias("n"), F.min("doc_id").alias("component_id"))
    named = written(sizes.withColumnRenamed("root", "fp"), "components")
    return _with_component(linked.select("doc_id", F.col("fp").alias("own"), F.col("root").alias("fp")), named, linked.count()).select("doc_id", F.col("own").alias("fp"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of each component, all its columns: that of the smallest doc_id, null ones last, and among rows of
    this doc_id the one whose text has the smallest hash; of rows with the same doc_id and text the smallest by all
    columns, as JSON.  Every row is judged by its own text, whether or not others share its doc_id."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    key = F.xxhash64(text)
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), key.alias("key"))
    prints = written(keyed.mapInArrow(_keyed_fingerprints, "doc_id long, key long, fp long"), "fingerprints")
    linked = _linked(prints)
    order = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "key")
    best = linked.groupBy("root").agg(F.min(order).alias("b")).select("b.doc_id", "b.key")
    best = written(best, "kept-rows")
    mine, mark = free_name(docs, "kept_id"), free_name(docs, "kept_key")
    named = best.select(F.col("doc_id").alias(mine), F.col("key").alias(mark))
    kept = docs.join(named, (key == F.col(mark)) & F.col("doc_id").cast("long").eqNullSafe(F.col(mine)), "left_semi")
    # rows that repeat a doc_id and its text: rare, and found without the texts
    twice = prints.groupBy("doc_id", "key").count().where("count > 1").join(best.withColumnRenamed("doc_id", "b_id").withColumnRenamed("key", "b_key"), F.expr("doc_id <=> b_id and key = b_key"), "left_semi")
    twice = written(twice.select(F.col("doc_id").alias(mine), F.col("key").alias(mark)), "repeated-rows")
    if twice.isEmpty():
        return kept
    same = (key == F.col(mark)) & F.col("doc_id").cast("long").eqNullSafe(F.col(mine))
    whole, first = free_name(docs, "whole_row"), free_name(docs, "first_row")
    copies = kept.join(twice, same).withColumn(whole, F.struct(F.to_json(F.struct(*(docs[c] for c in docs.columns))).alias("j"), F.struct(*(docs[c] for c in docs.columns)).alias("r")))
    single = copies.groupBy(mine, mark).agg(F.min_by(F.col(f"{whole}.r"), F.col(f"{whole}.j")).alias(first)).select(f"{first}.*")
    return kept.join(twice, same, "left_anti").unionByName(single)

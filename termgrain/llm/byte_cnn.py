"""Byte-level convolutional quality classifier in numpy.

A filter of width 4 over bytes is four tables of 256 values (the product of a learned byte embedding and
the filter's weights); adjacent tables are merged into tables over byte pairs, so a response costs two
look-ups.  A document is cut into overlapping chunks (256 bytes, step 128) that cover all of it, each
filter is max-pooled in each chunk, and the mean and the maximum over chunks feed one logistic unit.

Cases: null and empty texts give the score of a chunk of padding; texts of any length are read whole, in
memory that follows the block or the single longest text; repeated rows score alike; an empty table gives
an empty result; without labels of both classes the score is the share of label 1 (0.5 if none).
Only ``text`` is an input of the score; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

WIDTH = 4
HALF = 128


@dataclass
class ByteCnn:
    tables: np.ndarray | None  # WIDTH x 256 x filters
    bias: np.ndarray | None
    out: np.ndarray | None  # 2 x filters
    out_bias: float

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        a, b, c, d = self.tables
        f = self.tables.shape[2]
        return (a[:, None] + b[None]).reshape(65536, f) + self.bias, (c[:, None] + d[None]).reshape(65536, f)


def _padded(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows laid out in whole half-chunks, at least one spare byte group apart; and each row's first half-chunk."""
    length = np.diff(offsets)
    halves = np.maximum((length + WIDTH - 1 + HALF - 1) // HALF, 2)
    first = np.concatenate([[0], np.cumsum(halves)])
    out = np.zeros(first[-1] * HALF + WIDTH, dtype=np.uint8)
    out[np.arange(len(data)) + np.repeat(first[:-1] * HALF - offsets[:-1], length)] = data
    return out, first


def _beyond(first: np.ndarray) -> np.ndarray:
    """Positions at the end of every row from which a filter would read into the next one; no text begins there."""
    return (first[1:, None] * HALF - np.arange(WIDTH - 1, 0, -1)).ravel()


def _chunks(halves: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indices of the first half of every chunk, and where each row's chunks begin."""
    whole = np.ones(len(halves), dtype=bool)
    whole[first[1:] - 1] = False
    return np.flatnonzero(whole), first[:-1] - np.arange(len(first) - 1)


def _scores(model: ByteCnn, tables, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    padded, first = _padded(data, offsets)
    code = padded[:-1].astype(np.uint16) << np.uint16(8) | padded[1:]
    n = first[-1] * HALF
    f = model.bias.shape[0]
    halves = np.empty((first[-1], f), dtype=np.float32)
    step = 512 * HALF
    beyond = _beyond(first)
    for at in range(0, n, step):
        to = min(n, at + step)
        response = tables[0][code[at:to]]
        response += tables[1][code[at + 2 : to + 2]]
        response[beyond[np.searchsorted(beyond, at) : np.searchsorted(beyond, to)] - at] = -1e30
        halves[at // HALF : to // HALF] = response.reshape(-1, HALF, f).max(axis=1)
    index, begin = _chunks(halves, first)
    pooled = np.maximum(np.maximum(halves[index], halves[index + 1]), 0)
    total = np.add.reduceat(pooled, begin, axis=0, dtype=np.float64) / np.diff(np.append(begin, len(index)))[:, None]
    top = np.maximum.reduceat(pooled, begin, axis=0)
    z = total @ model.out[0].astype(np.float64) + top @ model.out[1].astype(np.float64) + model.out_bias
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def train(texts: list[bytes], labels: list[int], filters: int = 16, embedding: int = 8, rounds: int = 14, batch: int = 32, rate: float = 0.01, seed: int = 7) -> ByteCnn:
    """Back-propagation with Adam; the gradient of a pooled maximum goes to the position that attained it."""
    y = np.asarray(labels, dtype=np.float64)
    if len(set(labels)) < 2:
        share = (y.sum() + 1) / (len(y) + 2) if len(y) else 0.5
        return ByteCnn(None, None, None, float(np.log(share / (1 - share))))
    rng = np.random.default_rng(seed)
    weights = {
        "embed": rng.normal(0, 0.5, (256, embedding)),
        "filter": rng.normal(0, 0.3, (WIDTH, embedding, filters)),
        "bias": np.zeros(filters),
        "out": rng.normal(0, 0.3, (2, filters)),
        "out_bias": np.zeros(1),
    }
    m = {k: np.zeros_like(v) for k, v in weights.items()}
    v2 = {k: np.zeros_like(v) for k, v in weights.items()}
    balance = np.where(y == 1, len(y) / (2 * y.sum()), len(y) / (2 * (len(y) - y.sum())))
    step = 0
    for epoch in range(rounds):
        lr = rate * (1 - epoch / rounds) + 0.001
        order = rng.permutation(len(texts))
        for at in range(0, len(order), batch):
            own = order[at : at + batch]
            data = np.frombuffer(b"".join(texts[i] for i in own), dtype=np.uint8)
            offsets = np.concatenate([[0], np.cumsum([len(texts[i]) for i in own])])
            padded, first = _padded(data, offsets)
            tables = np.einsum("bd,wdf->wbf", weights["embed"], weights["filter"]).astype(np.float32)
            a, b, c, d = tables
            pair0 = (a[:, None] + b[None]).reshape(65536, filters)
            pair1 = (c[:, None] + d[None]).reshape(65536, filters)
            code = padded[:-1].astype(np.uint16) << np.uint16(8) | padded[1:]
            n = first[-1] * HALF
            response = pair0[code[:n]]
            response += pair1[code[2 : n + 2]]
            response[_beyond(first)] = -1e30
            response = response.reshape(-1, HALF, filters)
            where = response.argmax(axis=1)
            halves = np.take_along_axis(response, where[:, None], 1)[:, 0] + weights["bias"]
            where = where + np.arange(first[-1])[:, None] * HALF
            index, begin = _chunks(halves, first)
            count = np.diff(np.append(begin, len(index)))
            right = halves[index + 1] > halves[index]
            best = np.where(right, where[index + 1], where[index])
            raw = np.where(right, halves[index + 1], halves[index])
            pooled = np.maximum(raw, 0)
            mean = np.add.reduceat(pooled, begin, axis=0) / count[:, None]
            top = np.maximum.reduceat(pooled, begin, axis=0)
            z = mean @ weights["out"][0] + top @ weights["out"][1] + weights["out_bias"][0]
            p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
            gz = (p - y[own]) * balance[own] / len(own)
            doc = np.repeat(np.arange(len(own)), count)
            is_top = pooled == top[doc]
            gp = gz[doc, None] * (weights["out"][0] / count[doc, None] + weights["out"][1] * is_top / np.maximum(np.add.reduceat(is_top, begin, axis=0, dtype=np.int64)[doc], 1))
            gp = np.where(raw > 0, gp, 0)
            grads = {"out": np.stack([gz @ mean, gz @ top]), "out_bias": np.array([gz.sum()]), "bias": gp.sum(axis=0)}
            gt = np.zeros((WIDTH, 256, filters))
            column = np.broadcast_to(np.arange(filters), best.shape)
            for k in range(WIDTH):
                flat = padded[best + k].astype(np.int64) * filters + column
                gt[k] = np.bincount(flat.ravel(), weights=gp.ravel(), minlength=256 * filters).reshape(256, filters)
            grads["embed"] = np.einsum("wbf,wdf->bd", gt, weights["filter"])
            grads["filter"] = np.einsum("wbf,bd->wdf", gt, weights["embed"])
            step += 1
            for k, g in grads.items():
                g = g + 1e-4 * weights[k]
                m[k] = 0.9 * m[k] + 0.1 * g
                v2[k] = 0.999 * v2[k] + 0.001 * g * g
                weights[k] -= lr * (m[k] / (1 - 0.9**step)) / (np.sqrt(v2[k] / (1 - 0.999**step)) + 1e-8)
    tables = np.einsum("bd,wdf->wbf", weights["embed"], weights["filter"]).astype(np.float32)
    return ByteCnn(tables, weights["bias"].astype(np.float32), weights["out"], float(weights["out_bias"][0]))


def labelled_sample(docs: DataFrame, labels: DataFrame, per_class: int, longest: int) -> list[DataFrame]:
    """For label 0 and 1, (label, text) of at most ``per_class`` rows of at most ``longest`` characters.

    The 2 * per_class labels of a class that come first by a hash of doc_id are looked up in one scan; being
    so few, they are broadcast, so no text is shuffled but the sample's own."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("label").cast("int").alias("label"))
    out = []
    for label in (0, 1):
        first = known.where(F.col("label") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(2 * per_class)
        own = texts.join(F.broadcast(first), "doc_id").where(F.length("text") <= longest)
        out.append(own.orderBy(F.xxhash64("doc_id"), "doc_id", "text").limit(per_class).select("label", "text"))
    return out


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 1500, longest: int = 40_000) -> ByteCnn:
    """Fits on a bounded sample: of each class the first ``per_class`` labelled rows (doc_id, label) by a hash of
    doc_id, among texts of at most ``longest`` characters.  Bounds: 3,000 rows, 120 MB."""
    rows = [r for part in labelled_sample(docs, labels, per_class, longest) for r in part.collect()]
    return train([r["text"].encode() for r in rows], [int(r["label"]) for r in rows])


def score(docs: DataFrame, model: ByteCnn) -> DataFrame:
    """doc_id, score: one row per input row."""

    def run(batches):
        tables = model.pairs() if model.tables is not None else None
        for rows, data, offsets in K.blocks(batches):
            if tables is None:
                got = np.full(rows.num_rows, 1 / (1 + np.exp(-model.out_bias)))
            else:
                got = _scores(model, tables, data, offsets)
            yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index("doc_id")), pa.array(got)], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")


def keep_clean(docs: DataFrame, model: ByteCnn, least: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all their columns, that score at least ``least``; filtered in the same pass."""

    def run(batches):
        tables = model.pairs() if model.tables is not None else None
        for rows, data, offsets in K.blocks(batches):
            if tables is None:
                ok = np.full(rows.num_rows, 1 / (1 + np.exp(-model.out_bias)) >= least)
            else:
                ok = _scores(model, tables, data, offsets) >= least
            yield rows.filter(pa.array(ok))

    return docs.mapInArrow(run, docs.schema)


def in_fold(doc_id, mod: int, remainder: int):
    """Whether crc32 of doc_id as text leaves this remainder; false for a null doc_id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % mod == remainder, F.lit(False))

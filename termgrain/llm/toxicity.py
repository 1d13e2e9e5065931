"""Toxicity by a factorization machine over hashed terms.

Terms are a text's lower-cased letter runs and their first five bytes, hashed into 2**20 buckets; each
counts once per document.  A document scores
    bias + sum w_i + 1/2 sum_f [(sum_i v_if)**2 - sum_i v_if**2],
so a pair of terms (an insult and a group's mention) can weigh more, or less, than the two alone.

All terms of the training sample take part, with a weight and factors; terms it lacks weigh zero.

Cases: null and empty texts score by the bias alone; whole texts are read; repeated rows score alike; an
empty table gives an empty result; without labels of both classes the score is the share of label 1
(0.5 if none).  Only ``text`` is an input of the score.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .byte_cnn import labelled_sample

BUCKETS = 1 << 20
PREFIX = 5


def _separators() -> np.ndarray:
    out = np.ones(256, dtype=bool)
    out[65:91] = out[97:123] = False
    out[128:] = False
    return out


def terms(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, bucket) of every term occurrence."""
    fold = K.lower_ascii()
    w = K.words_of(data, offsets, _separators())
    whole = K.span_hashes(data, w.starts, w.ends, fold)
    long = np.flatnonzero(w.ends - w.starts > PREFIX)
    head = K.span_hashes(data, w.starts[long], w.starts[long] + PREFIX, fold)
    bucket = np.concatenate([whole, K.mix(head + np.uint64(77))]) & np.uint64(BUCKETS - 1)
    return np.concatenate([w.row, w.row[long]]), bucket.astype(np.int64)


def _distinct(row: np.ndarray, term: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    key = np.unique(row * np.int64(BUCKETS) + term)
    return key // BUCKETS, key % BUCKETS


@dataclass
class Machine:
    bias: float
    slot: np.ndarray | None  # bucket -> 1 + position in weights, 0: no part
    linear: np.ndarray | None
    factors: np.ndarray | None

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        n = len(offsets) - 1
        z = np.full(n, self.bias)
        if self.slot is not None:
            row, term = terms(data, offsets)
            at = self.slot[term]
            row, at = _distinct(row[at > 0], at[at > 0].astype(np.int64))
            at = at - 1
            z += np.bincount(row, weights=self.linear[at], minlength=n)
            for v in self.factors.T:
                z += 0.5 * (np.bincount(row, weights=v[at], minlength=n) ** 2 - np.bincount(row, weights=v[at] ** 2, minlength=n))
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _sums(values: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """Sums of the rows of ``values`` between consecutive edges."""
    out = np.add.reduceat(np.concatenate([values, np.zeros_like(values[:1])]), edges[:-1], axis=0)
    out[edges[:-1] == edges[1:]] = 0
    return out


class _Steps:
    """Adam's averages, with a step that divides by a mixture of the greatest second moment and the own one.

    Dividing by the own one alone would let rare terms, whose gradients are noise, move as far as the others."""

    def __init__(self, shape, rate: float, mixture: float):
        self.m, self.s, self.n = np.zeros(shape, dtype=np.float32), np.zeros(shape, dtype=np.float32), 0
        self.rate, self.mixture = rate, mixture

    def of(self, grad: np.ndarray, share: float = 1.0) -> np.ndarray:
        self.n += 1
        self.m += 0.1 * (grad - self.m)
        self.s += 0.01 * (grad * grad - self.s)
        s = self.s / (1 - 0.99**self.n)
        return self.rate * share * (self.m / (1 - 0.9**self.n)) / (np.sqrt(self.mixture * s.max() + (1 - self.mixture) * s) + 1e-8)


def train(rows: list[np.ndarray], labels: list[int], factors: int = 4, alone: int = 50, rounds: int = 70, rate: float = 0.1, pair_rate: float = 0.06, start: float = 0.01, decay: float = 4e-3, pair_decay: float = 3e-3, seed: int = 11) -> Machine:
    """``rows``: each document's distinct buckets.  The full sample's logistic loss, classes balanced.

    Every bucket of the sample gets a weight and factors; none is chosen by its own association with the label.
    The first ``alone`` rounds fit the weights, and the ``rounds`` after them both, so that factors learn what the
    weights leave over."""
    y = np.asarray(labels, dtype=np.float32)
    if len(set(labels)) < 2:
        share = (y.sum() + 1) / (len(y) + 2) if len(y) else 0.5
        return Machine(float(np.log(share / (1 - share))), None, None, None)
    n = len(rows)
    size = [len(r) for r in rows]
    doc = np.repeat(np.arange(n, dtype=np.int32), size)
    known, at = np.unique(np.concatenate(rows).astype(np.int64), return_inverse=True)
    by_doc = np.concatenate([[0], np.cumsum(size)])
    doc_of = doc[np.argsort(at, kind="stable")]  # the documents of each term, term after term
    by_term = np.concatenate([[0], np.cumsum(np.bincount(at, minlength=len(known)))])
    rng = np.random.default_rng(seed)
    w, v, bias = np.zeros(len(known), dtype=np.float32), rng.normal(0, start, (len(known), factors)).astype(np.float32), np.zeros(1, dtype=np.float32)
    weight = np.where(y == 1, n / (2 * y.sum()), n / (2 * (n - y.sum()))).astype(np.float32)
    steps_w, steps_v, steps_b = _Steps(w.shape, rate, 0.01), _Steps(v.shape, pair_rate, 1.0), _Steps(1, rate, 0.0)
    for step in range(alone + rounds):
        share = min(1.0, (alone + rounds - step) / max(rounds, 1))  # steps shrink towards the end
        z = bias[0] + _sums(w[at], by_doc)
        if step >= alone:
            own = v[at]
            sums = _sums(own, by_doc)
            z += 0.5 * ((sums**2).sum(1) - _sums(np.einsum("ij,ij->i", own, own), by_doc))
        g = ((1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * weight / n).astype(np.float32)
        total = _sums(g[doc_of], by_term)
        if step >= alone:
            # of a factor: the sum of g times what the document's other terms add up to
            v -= steps_v.of(_sums((g[:, None] * sums)[doc_of], by_term) - total[:, None] * v + pair_decay * v, share)
        w -= steps_w.of(total + decay * w, share)
        bias -= steps_b.of(g.sum(keepdims=True), share)
    slot = np.zeros(BUCKETS, dtype=np.int32)
    slot[known] = np.arange(1, len(known) + 1)
    return Machine(float(bias[0]), slot, w, v)


def _term_lists(batches):
    for rows, data, offsets in K.blocks(batches):
        row, term = _distinct(*terms(data, offsets))
        cut = np.searchsorted(row, np.arange(rows.num_rows + 1)).astype(np.int32)
        yield pa.RecordBatch.from_arrays(
            [rows.column(rows.schema.get_field_index("label")), pa.ListArray.from_arrays(pa.array(cut), pa.array(term.astype(np.int32)))], names=["label", "terms"]
        )


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 4000, longest: int = 40_000) -> Machine:
    """Fits on a bounded sample: of each class the ``per_class`` labelled rows (doc_id, label) that come first
    by a hash of doc_id, among texts of at most ``longest`` characters."""
    rows, kinds = [], []
    for part in labelled_sample(docs, labels, per_class, longest):
        got = part.mapInArrow(_term_lists, "label int, terms array<int>").toArrow()
        cut = got.column("terms").combine_chunks()
        flat, offsets = np.asarray(cut.flatten()), np.asarray(cut.offsets)
        rows += [flat[offsets[i] - offsets[0] : offsets[i + 1] - offsets[0]] for i in range(len(cut))]
        kinds += got.column("label").to_pylist()
    return train(rows, kinds)


def score(docs: DataFrame, model: Machine) -> DataFrame:
    """doc_id, score: one row per input row."""

    def run(batches):
        for rows, data, offsets in K.blocks(batches):
            yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index("doc_id")), pa.array(model.score(data, offsets))], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")

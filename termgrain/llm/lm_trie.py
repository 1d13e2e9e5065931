"""Trigram language model in an Elias-Fano trie.

Counting.  Three passes over the training texts send sorted runs of counts, by shard, to reducers: words,
then word pairs as pairs of word ids, then triples as (index of the first pair in the trie, place of the
last word among the successors of the middle one).  Nothing is sampled or capped: all words, pairs and triples
are kept.  (With ``least`` above 1, ``build`` leaves out pairs and triples seen less often, their mass going to the
lower order; no query asks for that.)  Distinct words must be fewer than 2**32; pairs and triples may be any number.

Trie.  Level 1 holds the words' hashes and counts.  Levels 2 and 3 hold, for each context, the successors
as one Elias-Fano sequence, offset by context so that the whole level is monotone; monotone pointers, also
Elias-Fano, say where each context's successors begin.  A query searches its successor only between two
pointers.  On level 3 a successor's id is its place among the successors of the middle word, which is far
smaller than its word id.  Probabilities and back-off weights are logarithms in one byte.  Every level is
cut by ranges of contexts into files in the shared folder, which scoring tasks map into memory.  A reducer takes
one shard at a time, yet packs up to sixteen neighbours into one file, since a block asks every file.

Smoothing is absolute discounting: an entry has (count - d) / count of context, with d = n1 / (n1 + 2 n2)
from the numbers of pairs seen once and twice; what remains in a context is spread as the lower order
says; the lowest order is (c + 0.5) / (N + 0.5 (V + 1)).  Each text starts in the context of a start sign and
ends with an end sign, which counts as a token.

Cases: null texts count as empty: one token, the end sign; words are lower-cased (A-Z) runs between ASCII
white space; repeated rows count and score each on their own; a null doc_id falls into the training part;
an empty training part scores every token alike (N = V = 0); other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from . import runs as R
from .elias_fano import EliasFano
from .store import cached_file, fresh_path, map_file, put_file, written

END = np.uint64(0x5E4D0FE4D0FE4D0F)  # stands for the end sign among word hashes
_DECADES = 8.0


def to_code(p: np.ndarray) -> np.ndarray:
    """Byte code of probabilities in (0, 1]: 0.0315 decades a step, 0 for 1, 254 for 1e-8 and less; 255: none."""
    return np.round(np.clip(-np.log10(np.maximum(p, 1e-12)), 0, _DECADES) / _DECADES * 254).astype(np.uint8)


def from_code(code: np.ndarray) -> np.ndarray:
    table = 10.0 ** (-_DECADES * np.arange(256) / 254)
    table[255] = 0.0
    return table[code]


def _key(i: np.ndarray, j: np.ndarray) -> np.ndarray:
    return (i.astype(np.uint64) << np.uint64(32)) | j.astype(np.uint64)


def _halves(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (key >> np.uint64(32)).astype(np.int64), (key & np.uint64(0xFFFFFFFF)).astype(np.int64)


def _distinct_pairs(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct (i, j), sorted, and for every given pair its place among them; j is below 2**32, i of any size."""
    if not len(i) or int(i.max()) < 1 << 32:
        distinct, which = np.unique(_key(i, j), return_inverse=True)
        return *_halves(distinct), which
    own, place = np.unique(i, return_inverse=True)
    distinct, which = np.unique(_key(place, j), return_inverse=True)
    a, b = _halves(distinct)
    return own[a], b, which


def _runs_of(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ones of ascending values, and the place of each value among them."""
    new = np.ones(len(values), dtype=bool)
    new[1:] = values[1:] != values[:-1]
    return values[new], np.cumsum(new) - 1


def _summed(key: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(key, kind="stable")
    key, count = key[order], count[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, dtype=np.int64)
    return key[first], np.add.reduceat(count, first) if len(first) else count


def _send_counts(keys, shards: int, limit: int):
    """Counts the keys of many blocks together, mixes them over the shards and sends them as differences."""
    for (key,) in R.gathered(keys, limit):
        key, count = np.unique(key, return_counts=True)
        shard = R.shard_of(K.mix(key), shards)
        order = np.argsort(shard, kind="stable")
        shard, key, count = shard[order], key[order], count[order].astype(np.uint32)
        begin = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]]))
        step = key.copy()
        step[1:] -= key[:-1]
        step[begin] = key[begin]
        yield from R.send_to(shard, [step, count])


def _received(held: list[list[np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    return _summed(np.concatenate([np.cumsum(x[0], dtype=np.uint64) for x in held]), np.concatenate([x[1] for x in held]).astype(np.int64))


@dataclass
class Trie:
    """What every task needs to know of the model; the levels are files under ``path``."""

    path: str
    shards: int
    base: np.ndarray  # first word id of every file of level 1
    n_types: int = 0
    n_tokens: int = 0
    n_docs: int = 0
    discount: float = 0.5
    base2: np.ndarray | None = None  # first entry index of every file of level 2
    least: int = 1

    @property
    def files(self) -> int:
        """Files of a level; each holds as many neighbouring shards."""
        return max(1, min(self.shards // 4, 32), self.shards // 16)

    @property
    def each(self) -> int:
        return self.shards // self.files

    def range_of(self, i: np.ndarray, total: int) -> np.ndarray:
        """The shard of a context index; ranges of equal width."""
        return (i * self.shards // max(total, 1)).astype(np.int64)

    def range_begin(self, shard: int, total: int) -> int:
        return -(-shard * max(total, 1) // self.shards)

    def file_of(self, i: np.ndarray, total: int) -> np.ndarray:
        return self.range_of(i, total) // self.each

    def file_begin(self, file: int, total: int) -> int:
        return self.range_begin(file * self.each, total)

    @property
    def contexts(self) -> int:
        return self.n_types + 1  # the start sign follows all words

    @property
    def n_pairs(self) -> int:
        return int(self.base2[-1]) if self.base2 is not None else 0


def _opened(uri: str):
    if uri.rpartition("/")[2].startswith("1-"):
        return cached_file(uri, R.flat_open)
    return cached_file(uri, lambda buffer: Level(R.flat_open(buffer)))


class Level:
    """One file of level 2 or 3: pointers, successors, codes of probabilities and of back-off weights."""

    def __init__(self, arrays: list[np.ndarray]):
        n = EliasFano.parts(int(arrays[0][1]))
        self.pointers = EliasFano(arrays[:n])
        m = EliasFano.parts(int(arrays[n][1]))
        self.successors = EliasFano(arrays[n : n + m])
        self.prob, self.weight = arrays[n + m], arrays[n + m + 1]

    def bounds(self, context: np.ndarray):
        """begin, end and the offset of the successors of each context."""
        begin, end = self.pointers.access(context), self.pointers.access(context + 1)
        offset = np.zeros(len(context), dtype=np.int64)
        later = np.flatnonzero((begin > 0) & (begin < end))
        offset[later] = self.successors.access(begin[later] - 1) + 1
        return begin, end, offset


class LevelFile:
    """What becomes a file of level 2 or 3, taken in shard by shard; entries are held in five bytes each until all are known."""

    def __init__(self, trie: Trie, file: int, total: int):
        self.edges = [trie.range_begin(s, total) for s in range(file * trie.each, (file + 1) * trie.each + 1)]
        self.first = file * trie.each
        self.sizes, self.successors, self.prob, self.weight = [], [], [], []

    def add(self, shard: int, context: np.ndarray, successor: np.ndarray, prob: np.ndarray) -> None:
        """``context`` (from the shard's first one, ascending) and ``successor`` (ascending in a context) of every entry."""
        self._skip(shard)
        n = self.edges[shard - self.first + 1] - self.edges[shard - self.first]
        self.sizes.append(np.bincount(context, minlength=n).astype(np.uint32))
        self.successors.append(successor.astype(np.uint32))
        self.prob.append(to_code(prob))
        self.weight.append(_left_over(context, n, prob))

    def _skip(self, shard: int) -> None:
        none = np.empty(0, dtype=np.int64)
        while self.first + len(self.sizes) < shard:
            self.add(self.first + len(self.sizes), none, none, none)

    def _lasts(self):
        """For each shard: the entries of every context, the ends of those, and the greatest successor plus one."""
        for size, successor in zip(self.sizes, self.successors, strict=True):
            end = np.cumsum(size, dtype=np.int64)
            last = np.zeros(len(size), dtype=np.int64)
            some = np.flatnonzero(size)
            last[some] = successor[end[some] - 1].astype(np.int64) + 1
            yield size, end, last

    def _pointers(self):
        at = 0
        for size, end, _ in self._lasts():
            yield at + end - size
            at += int(end[-1]) if len(end) else 0
        yield np.array([at])

    def _values(self):
        at = 0
        for (size, _, last), successor in zip(self._lasts(), self.successors, strict=True):
            yield successor + np.repeat(at + np.cumsum(last) - last, size)
            at += int(last.sum())

    def arrays(self) -> list[np.ndarray]:
        self._skip(self.first + len(self.edges) - 1)
        n = sum(map(len, self.successors))
        greatest = max(0, sum(int(last.sum()) for *_, last in self._lasts()) - 1)
        pointers = EliasFano.arrays_from(self._pointers(), self.edges[-1] - self.edges[0] + 1, n)
        return [*pointers, *EliasFano.arrays_from(self._values(), n, greatest), np.concatenate(self.prob), np.concatenate(self.weight)]


def _by_file(trie: Trie, df: DataFrame, function, schema: str) -> DataFrame:
    """Applies function(file, its (shard, runs) one after another) -> record batches to every file."""

    def run(batches):
        for file, own in groupby(R.by_shard(batches), lambda x: x[0] // trie.each):
            yield from function(file, own)

    return R.dealt(df, trie.shards, trie.each).mapInArrow(run, schema)


def _count_words(rows, data, offsets):
    w = K.words_of(data, offsets)
    return w, K.span_hashes(data, w.starts, w.ends, K.lower_ascii())


def _words_map(shards: int):
    def hashes(batches):
        for rows, data, offsets in K.blocks(batches):
            _, h = _count_words(rows, data, offsets)
            key, count = np.unique(np.concatenate([h, np.full(rows.num_rows, END)]), return_counts=True)
            yield [key, count]

    def run(batches):
        for key, count in R.gathered(hashes(batches), 1_500_000):
            key, count = _summed(key, count)
            yield from R.send([key, count.astype(np.uint32)], shards)

    return run


def _words_reduce(trie: Trie):
    def run(file, shards):
        own = []
        for _, held in shards:
            key, count = R.merged(held)
            own.append(_summed(key, count.astype(np.int64)))
        key, count = R.merged(own)
        put_file(f"{trie.path}/1-{file:07d}", R.flat_pack([key, count]))
        yield pa.RecordBatch.from_arrays([pa.array([file], pa.int32()), pa.array([len(key)]), pa.array([int(count.sum())])], names=["file", "n", "total"])

    return run


def _lookup(trie: Trie, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(id, count) of sorted distinct word hashes; -1 and 0 for unknown ones."""
    ids, counts = np.full(len(h), -1, dtype=np.int64), np.zeros(len(h), dtype=np.int64)
    edges = R.cut(h, trie.files)
    for s in np.flatnonzero(np.diff(edges)).tolist():
        got = _opened(f"{trie.path}/1-{s:07d}")
        if got is None:
            continue
        own = slice(edges[s], edges[s + 1])
        at = np.minimum(np.searchsorted(got[0], h[own]), len(got[0]) - 1)
        same = got[0][at] == h[own]
        ids[own] = np.where(same, trie.base[s] + at, -1)
        counts[own] = np.where(same, got[1][at], 0)
    return ids, counts


@dataclass
class Tokens:
    """The tokens of a block, each text's end sign included: text, distinct word, and whether a text begins."""

    row: np.ndarray
    which: np.ndarray
    first: np.ndarray
    ids: np.ndarray  # of the distinct words
    counts: np.ndarray


def _tokens(trie: Trie, rows, data, offsets) -> Tokens:
    w, h = _count_words(rows, data, offsets)
    n = rows.num_rows
    size = np.diff(w.first) + 1
    begin = np.concatenate([[0], np.cumsum(size)[:-1]])
    row = np.repeat(np.arange(n), size)
    all_hashes = np.full(len(row), END)
    all_hashes[np.arange(len(h)) + w.row] = h
    distinct, which = np.unique(all_hashes, return_inverse=True)
    first = np.zeros(len(row), dtype=bool)
    first[begin] = True
    ids, counts = _lookup(trie, distinct)
    return Tokens(row, which, first, ids, counts)


def _previous(values: np.ndarray, first: np.ndarray, start: int) -> np.ndarray:
    out = np.empty_like(values)
    out[1:] = values[:-1]
    out[first] = start
    return out


def _pairs_map(trie: Trie):
    def keys(batches):
        for rows, data, offsets in K.blocks(batches):
            t = _tokens(trie, rows, data, offsets)
            ids = t.ids[t.which]
            yield [_key(_previous(ids, t.first, trie.n_types), ids)]

    def run(batches):
        yield from _send_counts(keys(batches), trie.shards, 2_000_000)

    return run


def _pairs_reduce(trie: Trie):
    """Entries seen often enough go on to the shard of their context; a last row (shard -1) has n1 and n2."""

    def run(batches):
        seen = np.zeros(2, dtype=np.int64)

        def entries():
            for _, held in R.by_shard(batches):
                key, count = _received(held)
                seen[:] += (count == 1).sum(), (count == 2).sum()
                yield [key[count >= trie.least], count[count >= trie.least].astype(np.uint32)]

        for key, count in R.gathered(entries(), 1_000_000):
            order = np.argsort(key)
            key, count = key[order], count[order]
            yield from R.send_to(trie.range_of(_halves(key)[0], trie.contexts).astype(np.int32), [key, count])
        yield R.rows([-1], [R.pack(seen)])

    return run


def _id_counts(trie: Trie, begin: int, end: int) -> np.ndarray:
    """Counts of the word ids begin..end-1 as contexts; the start sign has one for each text."""
    out = np.full(end - begin, max(trie.n_docs, 1), dtype=np.int64)
    for s in range(max(0, int(np.searchsorted(trie.base, begin, "right")) - 1), trie.files):
        if trie.base[s] >= end:
            break
        got = _opened(f"{trie.path}/1-{s:07d}")
        if got is None:
            continue
        a, b = max(begin, int(trie.base[s])), min(end, int(trie.base[s]) + len(got[1]))
        if a < b:
            out[a - begin : b - begin] = got[1][a - int(trie.base[s]) : b - int(trie.base[s])]
    return out


def _left_over(context: np.ndarray, n_contexts: int, prob: np.ndarray) -> np.ndarray:
    """Code of what each context leaves to the lower order."""
    return to_code(np.clip(1.0 - np.bincount(context, weights=prob, minlength=n_contexts), 1e-7, 1.0))


def _level2(trie: Trie):
    def run(file, shards):
        level, counts = LevelFile(trie, file, trie.contexts), []
        for shard, held in shards:
            key, count = R.merged(held)
            order = np.argsort(key)
            first, second = _halves(key[order])
            count = count[order]
            begin, end = trie.range_begin(shard, trie.contexts), trie.range_begin(shard + 1, trie.contexts)
            context = first - begin
            level.add(shard, context, second, (count - trie.discount) / _id_counts(trie, begin, end)[context])
            counts.append(count)
        put_file(f"{trie.path}/2-{file:07d}", R.flat_pack(level.arrays()))
        put_file(f"{trie.path}/c-{file:07d}", [c.tobytes() for c in counts])
        yield pa.RecordBatch.from_arrays([pa.array([file], pa.int32()), pa.array([sum(map(len, counts))])], names=["file", "n"])

    return run


def _ranges(shard: np.ndarray):
    """(shard, its slice) of ascending shard numbers."""
    if not len(shard):
        return
    begin = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]]))
    for b, e in zip(begin, [*begin[1:], len(shard)], strict=True):
        yield int(shard[b]), slice(int(b), int(e))


def _pair_entries(trie: Trie, context: np.ndarray, word: np.ndarray):
    """For sorted distinct (context id, word id), both known: entry index or -1, place among the successors,
    probability, and back-off weight of the context (1 where it has no entries)."""
    index, place = np.full(len(word), -1, dtype=np.int64), np.zeros(len(word), dtype=np.int64)
    prob, weight = np.zeros(len(word)), np.ones(len(word))
    for s, own in _ranges(trie.file_of(context, trie.contexts)):
        level = _opened(f"{trie.path}/2-{s:07d}")
        if level is None:
            continue
        local = context[own] - trie.file_begin(s, trie.contexts)
        distinct, which = _runs_of(local)
        begin, end, offset = (x[which] for x in level.bounds(distinct))
        at = level.successors.find(word[own] + offset, begin, end)
        hit = at >= 0
        index[own] = np.where(hit, at + trie.base2[s], -1)
        place[own] = at - begin
        prob[own] = np.where(hit, from_code(level.prob[np.maximum(at, 0)]), 0.0) if len(level.prob) else 0.0
        weight[own] = from_code(level.weight[local])
    return index, place, prob, weight


@dataclass
class Pairs:
    which: np.ndarray  # of every token: its distinct pair
    index: np.ndarray
    place: np.ndarray
    prob: np.ndarray
    weight: np.ndarray


def _pairs(trie: Trie, t: Tokens) -> Pairs:
    ids = t.ids[t.which]
    before = _previous(ids, t.first, trie.n_types)
    distinct, which = np.unique(_key(before + 1, ids + 1), return_inverse=True)
    context, word = (x - 1 for x in _halves(distinct))
    index, place, prob, weight = np.full(len(word), -1, dtype=np.int64), np.zeros(len(word), dtype=np.int64), np.zeros(len(word)), np.ones(len(word))
    # an unknown word has no entry, yet its known context still has a weight
    known = np.flatnonzero(context >= 0)
    index[known], place[known], prob[known], weight[known] = _pair_entries(trie, context[known], np.where(word[known] < 0, 0xFFFFFFFF, word[known]))
    return Pairs(which, index, place, prob, weight)


def _triples(t: Tokens, p: Pairs) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(token, entry of the pair before it, place of the token among its predecessor's successors), where both are."""
    index = p.index[p.which]
    before = _previous(index, t.first, -1)
    at = np.flatnonzero((before >= 0) & (index >= 0))
    return at, before[at], p.place[p.which[at]]


def _triples_map(trie: Trie):
    def keys(batches):
        for rows, data, offsets in K.blocks(batches):
            t = _tokens(trie, rows, data, offsets)
            _, context, place = _triples(t, _pairs(trie, t))
            yield [context, place]

    def run(batches):
        for context, place in R.gathered(keys(batches), 2_000_000):
            context, place, which = _distinct_pairs(context, place)
            count = np.bincount(which, minlength=len(context))
            shard = trie.range_of(context, trie.n_pairs)
            begin = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]]))
            # inside a shard contexts count from its first one
            first = np.array([trie.range_begin(int(s), trie.n_pairs) for s in shard[begin]], dtype=np.int64)
            key = _key(context - np.repeat(first, np.diff(np.append(begin, len(shard)))), place)
            step = key.copy()
            step[1:] -= key[:-1]
            step[begin] = key[begin]
            yield from R.send_to(shard.astype(np.int32), [step, count.astype(np.uint32)])

    return run


def _pair_counts(trie: Trie, begin: int, end: int) -> np.ndarray:
    out = np.ones(end - begin, dtype=np.int64)
    for s in range(max(0, int(np.searchsorted(trie.base2, begin, "right")) - 1), trie.files):
        if trie.base2[s] >= end:
            break
        a, b = max(begin, int(trie.base2[s])), min(end, int(trie.base2[s + 1]))
        if a < b:
            got = np.frombuffer(map_file(f"{trie.path}/c-{s:07d}"), dtype=np.uint32)
            out[a - begin : b - begin] = got[a - int(trie.base2[s]) : b - int(trie.base2[s])]
    return out


def _level3(trie: Trie):
    def run(file, shards):
        level = LevelFile(trie, file, trie.n_pairs)
        for shard, held in shards:
            key, count = _received(held)
            key, count = key[count >= trie.least], count[count >= trie.least]
            begin, end = trie.range_begin(shard, trie.n_pairs), trie.range_begin(shard + 1, trie.n_pairs)
            context, place = _halves(key)
            level.add(shard, context, place, (count - trie.discount) / np.maximum(_pair_counts(trie, begin, end)[context], count))
        put_file(f"{trie.path}/3-{file:07d}", R.flat_pack(level.arrays()))
        yield pa.RecordBatch.from_arrays([pa.array([file], pa.int32()), pa.array([sum(map(len, level.successors))])], names=["file", "n"])

    return run


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def build(docs: DataFrame, least: int = 1) -> Trie:
    """Counts all of ``docs`` and writes the trie into the shared folder; the driver learns three numbers a file."""
    texts = _texts(docs).select("text")
    shards = R.shard_count(docs, bytes_each=4 << 20, least=64)
    path = fresh_path(docs.sparkSession, "trie")
    trie = Trie(path, shards, np.zeros(1, dtype=np.int64), least=least)
    sizes = np.zeros((trie.files, 2), dtype=np.int64)
    for r in _by_file(trie, texts.mapInArrow(_words_map(shards), R.RUN), _words_reduce(trie), "file int, n long, total long").collect():
        sizes[r["file"]] = r["n"], r["total"]
    trie.base = np.concatenate([[0], np.cumsum(sizes[:, 0])])
    trie.n_types, trie.n_tokens = int(sizes[:, 0].sum()), int(sizes[:, 1].sum())
    if trie.n_types >= 1 << 32:
        raise ValueError("more than 2**32 distinct words")
    if trie.n_tokens:
        trie.n_docs = int(_lookup(trie, np.array([END]))[1][0])
    # pairs: counted by shard, then sent to the file of their context
    counted = R.dealt(texts.mapInArrow(_pairs_map(trie), R.RUN), shards, trie.each).mapInArrow(_pairs_reduce(trie), R.RUN)
    counted = written(counted, "pair-counts")
    seen = [R.unpack(bytes(r["run"]))[0] for r in counted.where("shard = -1").select("run").collect()]
    once, twice = (int(sum(x[i] for x in seen)) for i in (0, 1))
    trie.discount = once / (once + 2 * twice) if once and twice else 0.5
    sizes = np.zeros(trie.files, dtype=np.int64)
    for r in _by_file(trie, counted.where("shard >= 0"), _level2(trie), "file int, n long").collect():
        sizes[r["file"]] = r["n"]
    trie.base2 = np.concatenate([[0], np.cumsum(sizes)])
    if trie.n_pairs:
        _by_file(trie, texts.mapInArrow(_triples_map(trie), R.RUN), _level3(trie), "file int, n long").agg(F.sum("n")).collect()
    return trie


def _block_scores(trie: Trie, rows, data, offsets):
    t = _tokens(trie, rows, data, offsets)
    p = _pairs(trie, t)
    n = rows.num_rows
    lowest = (t.counts + 0.5) / (trie.n_tokens + 0.5 * (trie.n_types + 1))
    base = lowest[t.which]
    prob = p.prob[p.which] + p.weight[p.which] * base
    if trie.n_pairs:
        # the context of a triple needs an entry; its last pair may lack one and then gets the weight alone
        index = p.index[p.which]
        context = _previous(index, t.first, -1)
        at = np.flatnonzero(context >= 0)
        place = np.where(index[at] >= 0, p.place[p.which[at]], 0xFFFFFFFF)
        c, s, which = _distinct_pairs(context[at], place)
        found, weight = np.zeros(len(c)), np.ones(len(c))
        for shard, own in _ranges(trie.file_of(c, trie.n_pairs)):
            level = _opened(f"{trie.path}/3-{shard:07d}")
            if level is None:
                continue
            local = c[own] - trie.file_begin(shard, trie.n_pairs)
            distinct, of = _runs_of(local)
            begin, end, offset = (x[of] for x in level.bounds(distinct))
            entry = level.successors.find(s[own] + offset, begin, end)
            if len(level.prob):
                found[own] = np.where(entry >= 0, from_code(level.prob[np.maximum(entry, 0)]), 0.0)
            weight[own] = from_code(level.weight[local])
        prob[at] = found[which] + weight[which] * prob[at]
    return (
        np.bincount(t.row, minlength=n),
        np.bincount(t.row, weights=(t.counts > 0)[t.which], minlength=n).astype(np.int64),
        np.bincount(t.row, weights=np.log10(lowest)[t.which], minlength=n),
        np.bincount(t.row, weights=np.log10(np.minimum(prob, 1.0)), minlength=n),
    )


def score(docs: DataFrame, trie: Trie) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score: one row per input row."""

    def run(batches):
        for rows, data, offsets in K.blocks(batches):
            n, known, base, own = _block_scores(trie, rows, data, offsets)
            yield pa.RecordBatch.from_arrays(
                [rows.column(rows.schema.get_field_index("doc_id")), pa.array(n), pa.array(known), pa.array(np.full(len(n), trie.n_tokens, dtype=np.int64)), pa.array(base), pa.array(own)],
                names=["doc_id", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
            )

    return _texts(docs).mapInArrow(run, "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double")

"""Substring deduplication on a log-structured fingerprint index.

A window of 20 words is represented by the smallest hash among its 13 runs of 8 words; equal windows have
equal representatives, and about one window in seven brings a new one.  The index stores the
representatives of all documents added so far, each with every document that owns it, as immutable sorted
runs, one per batch, cut into shards by hash.  Adding a batch
  1. sorts the batch's representatives into a run and merge-joins it, shard by shard, with the runs of
     the index; representatives met before, or twice in the batch, are "shared";
  2. groups every window with a shared representative, of the batch and of the earlier documents that
     own a match, by two independent hashes of its words (96 bits); all but the earliest of a group become
     segments: a range of words, and the place of an earlier document where the same words should stand;
  3. verifies the segments on the words themselves: the places they name are read once into passage files,
     in which each document's task looks its segments up; words that differ stay;
  4. leaves the batch's run in the index.  ``compact`` merges runs.
Words covered by a verified window are removed.

Owners, segments and passages are small sorted files by document, which the tasks that read texts map into
memory; no text is shuffled but the passages.  Mappers resolve what they can among their own windows and send
only the first of equals, so a passage held by a third of all documents reaches its reducer once per mapper.

Cases: null and short texts have no windows and lose nothing; repeated words make overlapping windows,
judged on the input; doc_id must be unique within the index (rows that repeat a doc_id and a text lose
the same words and nothing to each other); null doc_ids count as one document after all others; an empty
batch adds an empty run; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from . import runs as R
from .store import cached_file, fresh_path, put_file

WINDOW = 20
GRAM = 8
#: How many batches the queries add a table in.
BATCHES = 3
_NO_ID = np.iinfo(np.int64).max


def _ids(rows: pa.RecordBatch) -> np.ndarray:
    return rows.column(rows.schema.get_field_index("doc_id")).fill_null(_NO_ID).to_numpy(zero_copy_only=False)


def _representatives(hashes: np.ndarray, row: np.ndarray):
    """For every window: its representative, the position of it, and the window's first word."""
    span = WINDOW - GRAM + 1
    grams, at = K.windows(hashes, row, GRAM)
    if not len(grams):
        return grams, at, at
    # gram j of a row starts at word at[j]; a row with n words has n - 7 grams and n - 19 windows
    n = len(grams) - span + 1
    if n <= 0:
        return grams[:0], at[:0], at[:0]
    ok = np.flatnonzero(row[at[:n]] == row[at[span - 1 :]])
    two = np.minimum(grams[:-1], grams[1:])
    four = np.minimum(two[:-2], two[2:])
    eight = np.minimum(four[:-4], four[4:])
    least = np.minimum(eight[:n], eight[span - 8 : span - 8 + n])
    where = np.zeros(n, dtype=np.int64)
    for j in range(span - 1, -1, -1):
        np.copyto(where, j, where=grams[j : j + n] == least)
    where += np.arange(n)
    return least[ok], at[where[ok]], at[ok]


def _hashes(data: np.ndarray, offsets: np.ndarray):
    w = K.words_of(data, offsets)
    return w, K.span_hashes(data, w.starts, w.ends)


def _owned(key: np.ndarray, doc: np.ndarray, twice: np.ndarray | None = None):
    """Sorted distinct (key, doc), and for each whether its key was given more than once, or as ``twice``."""
    order = np.lexsort((doc, key))
    key, doc = key[order], doc[order]
    if not len(key):
        return key, doc, np.empty(0, dtype=bool)
    first = np.concatenate([[True], key[1:] != key[:-1]])
    begin = np.flatnonzero(first)
    many = np.diff(np.append(begin, len(key))) > 1
    if twice is not None:
        many |= np.logical_or.reduceat(twice[order], begin)
    new = first | np.concatenate([[True], doc[1:] != doc[:-1]])
    return key[new], doc[new], many[np.cumsum(first) - 1][new]


def _map_anchors(shards: int):
    def anchors(batches):
        for rows, data, offsets in K.blocks(batches):
            w, hashes = _hashes(data, offsets)
            least, where, _ = _representatives(hashes, w.row)
            new = np.ones(len(least), dtype=bool)
            new[1:] = where[1:] != where[:-1]
            yield [least[new], _ids(rows)[w.row[where[new]]]]

    def run(batches):
        for key, doc in R.gathered(anchors(batches), 800_000):
            key, doc, twice = _owned(key, doc)
            yield from R.send([key, doc, twice], shards)

    return run


def _run_file(run: str, shard: int) -> str:
    return f"{run}/{shard:07d}"


def _opened(uri: str) -> list[np.ndarray] | None:
    """The arrays of a shard file, or None where there is none."""
    return cached_file(uri, R.flat_open)


#: Spreads documents over the shards.
def _doc_key(doc: np.ndarray) -> np.ndarray:
    return K.mix(doc.view(np.uint64) + np.uint64(0x51))


def _join_anchors(history: list[str], own: str, shared: str, shards: int):
    """Writes the batch's run and its shared representatives; sends the earlier documents that own a match."""

    def run(batches):
        for shard, held in R.by_shard(batches):
            key, doc, twice = _owned(*R.merged(held))
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            distinct, many = key[first], twice[first]
            owners = []
            for old in history:
                got = _opened(_run_file(old, shard))
                if got is None or not len(got[0]):
                    continue
                at = np.minimum(np.searchsorted(distinct, got[0]), len(distinct) - 1)
                met = distinct[at] == got[0]
                many[at[met]] = True
                owners.append(got[1][met])
            put_file(_run_file(own, shard), R.flat_pack([key, doc]))
            if many.any():
                put_file(_run_file(shared, shard), R.flat_pack([distinct[many]]))
            if owners:
                found = np.unique(np.concatenate(owners))
                order = np.argsort(_doc_key(found))
                yield from R.send([_doc_key(found)[order], found[order]], shards)

    return run


def _written_rows(n: int) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([n])], names=["n"])


def _store_ids(path: str):
    def run(shard, held):
        ids = np.unique(R.merged(held)[1])
        put_file(_run_file(path, shard), R.flat_pack([ids]))
        yield _written_rows(len(ids))

    return run


def _spans_of(path: str, shards: int, ids: np.ndarray):
    """For every id: the file of its shard under ``path``, which begins with sorted ids, and the range of its rows."""
    out = [(None, 0, 0)] * len(ids)
    shard = R.shard_of(_doc_key(ids), shards)
    for s in np.unique(shard).tolist():
        got = _opened(_run_file(path, s))
        if got is None:
            continue
        own = np.flatnonzero(shard == s)
        lo, hi = np.searchsorted(got[0], ids[own], "left"), np.searchsorted(got[0], ids[own], "right")
        for i, a, b in zip(own.tolist(), lo.tolist(), hi.tolist(), strict=True):
            out[i] = got, a, b
    return out


def _members(path: str, shards: int, ids: np.ndarray) -> np.ndarray:
    return np.array([a < b for _, a, b in _spans_of(path, shards, ids)], dtype=bool)


def _is_shared(key: np.ndarray, shared: str, shards: int) -> np.ndarray:
    """Which keys (sorted, distinct) the batch's shared-representative files hold."""
    out = np.zeros(len(key), dtype=bool)
    edges = R.cut(key, shards)
    for s in np.flatnonzero(np.diff(edges)).tolist():
        got = _opened(_run_file(shared, s))
        if got is not None:
            own = key[edges[s] : edges[s + 1]]
            out[edges[s] : edges[s + 1]] = got[0][np.minimum(np.searchsorted(got[0], own), len(got[0]) - 1)] == own
    return out


def _order_windows(key, check, fresh, doc, pos):
    """Sorts by window, then earliest first; whether each record is the first of its window, the index of that first
    one, and whether the record comes later."""
    order = np.lexsort((pos, doc, fresh, check, key))
    key, check, fresh, doc, pos = (x[order] for x in (key, check, fresh, doc, pos))
    new = np.ones(len(key), dtype=bool)
    new[1:] = (key[1:] != key[:-1]) | (check[1:] != check[:-1])
    head = np.maximum.accumulate(np.where(new, np.arange(len(key)), 0))
    # repeated rows share doc_id and position with the first and stay with it
    later = (doc != doc[head]) | (pos != pos[head]) | (fresh != fresh[head])
    return key, check, fresh, doc, pos, new, head, later


def _segments(doc, pos, head, head_pos):
    """(doc, begin, end, head, begin there) of runs of later windows that stand at one displacement from their firsts."""
    pos, head_pos = pos.astype(np.int64), head_pos.astype(np.int64)
    shift = pos - head_pos
    order = np.lexsort((pos, shift, head, doc))
    doc, pos, head, head_pos, shift = (x[order] for x in (doc, pos, head, head_pos, shift))
    new = np.ones(len(doc), dtype=bool)
    new[1:] = (doc[1:] != doc[:-1]) | (head[1:] != head[:-1]) | (shift[1:] != shift[:-1]) | (pos[1:] > pos[:-1] + WINDOW)
    begin = np.flatnonzero(new)
    end = np.append(begin[1:], len(doc)) - 1 if len(doc) else begin
    return doc[begin], pos[begin].astype(np.uint32), (pos[end] + WINDOW).astype(np.uint32), head[begin], head_pos[begin].astype(np.uint32)


def _send_by_doc(arrays, shards: int, beyond: int = 0):
    """Sends records by their first array, a document; ``beyond`` is added to the shard numbers."""
    key = _doc_key(arrays[0])
    order = np.argsort(key, kind="stable")
    for batch in R.send([key[order], *(a[order] for a in arrays)], shards):
        yield R.rows([s + beyond for s in batch.column(0).to_pylist()], batch.column(1)) if beyond else batch


def _map_windows(shared: str, owners: str, shards: int):
    """Windows with a shared representative, of fresh rows and of earlier ones that own a match.  Segments found here
    travel under shard numbers beyond those of windows."""

    def relevant(batches):
        for batch in batches:
            fresh = batch.column(batch.schema.get_field_index("fresh")).to_numpy(zero_copy_only=False)
            if not fresh.all():
                keep = fresh.astype(bool)
                keep[~keep] = _members(owners, shards, _ids(batch)[~keep])
                batch = batch.filter(pa.array(keep))
            yield batch

    def found(batches):
        for rows, data, offsets in K.blocks(relevant(batches)):
            w, hashes = _hashes(data, offsets)
            least, _, at = _representatives(hashes, w.row)
            if not len(least):
                continue
            distinct, which = np.unique(least, return_inverse=True)
            at = at[_is_shared(distinct, shared, shards)[which]]
            key, first = K.windows(hashes, w.row, WINDOW)
            own = np.zeros(len(hashes), dtype=bool)
            own[at] = True
            own = own[first]
            check, _ = K.windows(hashes ^ np.uint64(0x5DEECE66D1234567), w.row, WINDOW)
            first = first[own]
            fresh = rows.column(rows.schema.get_field_index("fresh")).to_numpy(zero_copy_only=False).astype(np.uint8)[w.row[first]]
            yield [key[own], (check[own] >> np.uint64(32)).astype(np.uint32), fresh, _ids(rows)[w.row[first]], (first - w.first[w.row[first]]).astype(np.uint32)]

    def run(batches):
        for got in R.gathered(found(batches), 500_000):
            key, check, fresh, doc, pos, new, head, later = _order_windows(*got)
            gone = later & (fresh == 1)
            yield from R.send([x[new] for x in (key, check, fresh, doc, pos)], shards)
            yield from _send_by_doc(_segments(doc[gone], pos[gone], doc[head[gone]], pos[head[gone]]), shards, shards)

    return run


def _join_windows(shards: int):
    def segments(batches):
        for shard, held in R.by_shard(batches):
            if shard >= shards:
                yield R.merged(held)[1:]
                continue
            _, _, fresh, doc, pos, _, head, later = _order_windows(*R.merged(held))
            gone = later & (fresh == 1)
            yield list(_segments(doc[gone], pos[gone], doc[head[gone]], pos[head[gone]]))

    def run(batches):
        for got in R.gathered(segments(batches), 500_000):
            yield from _send_by_doc(got, shards)

    return run


def _unions(doc, begin, end):
    """Sorted (doc, begin, end) with overlapping ranges of a document merged."""
    order = np.lexsort((begin, doc))
    doc, begin, end = doc[order], begin[order].astype(np.int64), end[order].astype(np.int64)
    if not len(doc):
        return doc, begin, end
    first = np.concatenate([[True], doc[1:] != doc[:-1]])
    # ends grow along a document once they carry its number in front
    which = np.cumsum(first) - 1
    reach = np.maximum.accumulate(end + (which << 33))
    new = first.copy()
    new[1:] |= begin[1:] + (which[1:] << 33) > reach[:-1]
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(doc)) - 1
    return doc[at], begin[at], reach[last] - (which[last] << 33)


def _store_segments(path: str, shards: int):
    """Writes each shard's segments, sorted by document; sends the places they name."""

    def run(batches):
        for shard, held in R.by_shard(batches):
            _, doc, begin, end, head, there = R.merged(held)
            order = np.lexsort((there, head, end, begin, doc))
            doc, begin, end, head, there = (x[order] for x in (doc, begin, end, head, there))
            put_file(_run_file(path, shard), R.flat_pack([doc, begin, end, head, there]))
            yield from _send_by_doc(_unions(head, there, there + (end - begin)), shards)

    return run


def _store_wanted(path: str):
    def run(shard, held):
        put_file(_run_file(path, shard), R.flat_pack(list(_unions(*R.merged(held)[1:]))))
        yield _written_rows(1)

    return run


def _map_passages(wanted: list[str], shards: int):
    """Sends, by document, the words of the wanted ranges, joined by spaces; for few blocks together."""

    def packed(found):
        ids = np.array([f[0] for f in found], dtype=np.int64)
        shard = R.shard_of(_doc_key(ids), shards)
        for s in np.unique(shard).tolist():
            own = [found[i] for i in np.flatnonzero(shard == s).tolist()]
            body = b"".join(f[3] for f in own)
            edges = np.concatenate([[0], np.cumsum([len(f[3]) for f in own])])
            arrays = [np.array([f[k] for f in own], dtype=np.int64) for k in range(3)]
            yield R.rows([s], [b"".join(R.flat_pack([*arrays, edges, np.frombuffer(body, dtype=np.uint8)]))])

    def run(batches):
        found, size = [], 0
        for rows, data, offsets in K.blocks(batches):
            ids = _ids(rows)
            for path in wanted:
                for i, (got, a, b) in enumerate(_spans_of(path, shards, ids)):
                    if a == b:
                        continue
                    words = data[offsets[i] : offsets[i + 1]].tobytes().split()
                    for begin, end in zip(got[1][a:b].tolist(), got[2][a:b].tolist(), strict=True):
                        if end <= len(words):  # else another row of this doc_id is meant
                            found.append((int(ids[i]), begin, end, b" ".join(words[begin:end])))
                            size += len(found[-1][3])
            if size > 4_000_000:
                yield from packed(found)
                found, size = [], 0
        if found:
            yield from packed(found)

    return run


def _store_passages(path: str):
    def run(batches):
        now, held = None, []

        def store():
            doc, begin, end = (np.concatenate([h[k] for h in held]) for k in range(3))
            size = np.concatenate([np.diff(h[3]) for h in held])
            edges = np.concatenate([[0], np.cumsum(size)])
            order = np.lexsort((begin, doc))
            body = np.concatenate([h[4] for h in held]).tobytes()
            cut = b"".join(body[edges[i] : edges[i + 1]] for i in order.tolist())
            put_file(_run_file(path, now), R.flat_pack([doc[order], begin[order], end[order], np.concatenate([[0], np.cumsum(size[order])]), np.frombuffer(cut, dtype=np.uint8)]))
            return _written_rows(len(doc))

        for batch in batches:
            for shard, run_ in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if shard != now:
                    if held:
                        yield store()
                    now, held = shard, []
                held.append(R.flat_open(run_.as_buffer()))
        if held:
            yield store()
        held = []
        K.release()

    return run


@dataclass(frozen=True)
class Removals:
    """Where the segments of some batches and the passages they name are."""

    segments: tuple[str, ...]
    passages: str
    shards: int

    def _earlier(self, spans, begin: int, end: int, split: dict) -> list[list[bytes]]:
        """The words begin..end-1 of an earlier document; of each, where several rows share its doc_id."""
        got, a, b = spans
        out = []
        for k in range(a, b):
            first = int(got[1][k])
            if first <= begin and end <= got[2][k]:
                key = id(got), k
                if key not in split:
                    split[key] = got[4][got[3][k] : got[3][k + 1]].tobytes().split()
                out.append(split[key][begin - first : end - first])
        return out

    def of(self, ids: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> list[bytes | None]:
        """For every row its verified ranges as pairs [begin, end) of int32, or None."""
        own: dict[int, list[np.ndarray]] = {}
        for path in self.segments:
            for i, (got, a, b) in enumerate(_spans_of(path, self.shards, ids)):
                if a < b:
                    own.setdefault(i, []).append(np.stack([x[a:b].astype(np.int64) for x in got[1:]], 1))
        out: list[bytes | None] = [None] * len(ids)
        if not own:
            return out
        rows = {i: np.concatenate(x) for i, x in own.items()}
        heads = np.unique(np.concatenate([x[:, 2] for x in rows.values()]))
        places = dict(zip(heads.tolist(), _spans_of(self.passages, self.shards, heads), strict=True))
        split: dict = {}
        for i, segments in rows.items():
            words = data[offsets[i] : offsets[i + 1]].tobytes().split()
            gone = np.zeros(len(words) + 1, dtype=bool)
            # long ones first: what they cover needs no second look
            for begin, end, head, there in segments[np.argsort(segments[:, 0] - segments[:, 1], kind="stable")].tolist():
                if end > len(words) or gone[begin:end].all():
                    continue
                mine = words[begin:end]
                for earlier in self._earlier(places[head], there, there + end - begin, split):
                    if mine == earlier:
                        gone[begin:end] = True
                        break
                    same = np.array([x == y for x, y in zip(mine, earlier, strict=True)], dtype=np.int64)
                    whole = np.flatnonzero(np.convolve(same, np.ones(WINDOW, dtype=np.int64), "valid") == WINDOW)
                    for k in whole.tolist():
                        gone[begin + k : begin + k + WINDOW] = True
            edge = np.flatnonzero(np.diff(np.concatenate([[False], gone]).astype(np.int8)))
            if len(edge):
                out[i] = edge.astype(np.int32).tobytes()
        return out


@dataclass
class FingerprintIndex:
    """runs: folders of sorted shard files, oldest first.  shards is fixed when the first batch is added."""

    path: str
    shards: int = 0
    runs: list[str] = field(default_factory=list)
    added: int = 0

    def find(self, docs: DataFrame, history: DataFrame | None = None) -> tuple[str, str]:
        """Adds a batch (doc_id, text); returns the folders of its unverified segments and of the places they name."""
        if self.runs and history is None:
            raise ValueError("the index holds earlier batches: their documents are needed as history")
        texts = _texts(docs)
        self.shards = self.shards or R.shard_count(docs)
        n, shards = self.added, self.shards
        self.added += 1
        own, shared, owners, segments, wanted = (f"{self.path}/{kind}-{n}" for kind in ("run", "shared", "owners", "segments", "wanted"))
        joined = R.dealt(texts.mapInArrow(_map_anchors(shards), R.RUN), shards).mapInArrow(_join_anchors(list(self.runs), own, shared, shards), R.RUN)
        R.reduced(joined, shards, _store_ids(owners), "n long").agg(F.sum("n")).collect()
        windows = texts.withColumn("fresh", F.lit(True))
        if self.runs:
            windows = windows.unionByName(_texts(history).withColumn("fresh", F.lit(False)))
        self.runs.append(own)
        sent = R.dealt(windows.mapInArrow(_map_windows(shared, owners, shards), R.RUN), shards).mapInArrow(_join_windows(shards), R.RUN)
        stored = R.dealt(sent, shards).mapInArrow(_store_segments(segments, shards), R.RUN)
        R.reduced(stored, shards, _store_wanted(wanted), "n long").agg(F.sum("n")).collect()
        return segments, wanted

    def removals(self, found: list[tuple[str, str]], docs: DataFrame) -> Removals:
        """Reads the places that some batches' segments name from ``docs``, all documents up to those batches."""
        passages = f"{self.path}/passages-{hashlib.md5(repr(found).encode()).hexdigest()[:12]}"
        sent = _texts(docs).mapInArrow(_map_passages([w for _, w in found], self.shards), R.RUN)
        R.dealt(sent, self.shards).mapInArrow(_store_passages(passages), "n long").agg(F.sum("n")).collect()
        return Removals(tuple(s for s, _ in found), passages, self.shards)

    def add(self, docs: DataFrame, history: DataFrame | None = None) -> DataFrame:
        """Adds a batch (doc_id, text); returns (gone_id, ranges) of its documents that lose words.

        ``history``: the documents of all earlier batches, from which those that own a match are read again,
        required unless the batch is the first; every earlier batch counts as earlier.  The returned table is lazy and reads the batch again."""
        found = self.find(docs, history)
        removals = self.removals([found], _texts(docs) if history is None else _texts(docs).unionByName(_texts(history)))

        def run(batches):
            for rows, data, offsets in K.blocks(batches):
                got = removals.of(_ids(rows), data, offsets)
                keep = [i for i, r in enumerate(got) if r]
                yield pa.RecordBatch.from_arrays([pa.array(_ids(rows)[keep]), pa.array([got[i] for i in keep], pa.binary())], names=["gone_id", "ranges"])

        return _texts(docs).mapInArrow(run, "gone_id long, ranges binary")

    def compact(self, spark) -> None:
        """Merges all runs into one, with all owners of every representative."""
        if len(self.runs) < 2:
            return
        runs, into = list(self.runs), f"{self.path}/compact-{len(self.runs)}-{hashlib.md5(''.join(self.runs).encode()).hexdigest()[:8]}"

        def merge(batches):
            for batch in batches:
                for shard in batch.column(0).to_pylist():
                    got = [x for x in (_opened(_run_file(r, shard)) for r in runs) if x is not None]
                    if got:
                        key, doc, _ = _owned(*R.merged(got))
                        put_file(_run_file(into, shard), R.flat_pack([key, doc]))
                    yield _written_rows(len(got))

        spark.range(self.shards, numPartitions=max(1, self.shards // 4)).mapInArrow(merge, "n long").agg(F.sum("n")).collect()
        self.runs = [into]


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def new_index(spark, shards: int = 0) -> FingerprintIndex:
    return FingerprintIndex(fresh_path(spark, "fingerprints"), shards)


def index_in_batches(docs: DataFrame, batches: int = BATCHES) -> Removals:
    """Adds ``docs`` to a new index in batches of ascending doc_ids (null ones last), compacting it before the last
    batch, as a growing corpus would be; the removals are those of one batch."""
    index = new_index(docs.sparkSession, R.shard_count(docs))
    at = F.col("doc_id").cast("long")
    cuts = docs.agg(F.percentile_approx(at, [k / batches for k in range(1, batches)], 1000)).first()[0] if batches > 1 else None
    cuts = sorted(set(cuts or []))
    found = []
    for k in range(len(cuts) + 1):
        after = docs if k == 0 else docs.where(at.isNull() | (at > cuts[k - 1]))
        own = after if k == len(cuts) else after.where(at <= cuts[k])
        if k == len(cuts):
            index.compact(docs.sparkSession)
        found.append(index.find(own, docs.where(at <= cuts[k - 1]) if k else None))
    return index.removals(found, docs)


def kept_words(text: bytes, ranges: bytes | None) -> tuple[list[bytes], int]:
    """The words of a text outside the ranges, and how many words it had."""
    words = text.split()
    if not ranges:
        return words, len(words)
    keep, at = [], 0
    for a, b in np.frombuffer(ranges, dtype=np.int32).reshape(-1, 2).tolist():
        keep += words[at:a]
        at = b
    return keep + words[at:], len(words)


def kept_digests(docs: DataFrame, batches: int = BATCHES) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256: one row per input row."""
    removals = index_in_batches(docs, batches)

    def run(batches):
        for rows, data, offsets in K.blocks(batches):
            raw = data.tobytes()
            total, gone, digest = [], [], []
            for a, b, r in zip(offsets[:-1].tolist(), offsets[1:].tolist(), removals.of(_ids(rows), data, offsets), strict=True):
                kept, n = kept_words(raw[a:b], r)
                total.append(n)
                gone.append(n - len(kept))
                digest.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index("doc_id")), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(digest)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return _texts(docs).mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def without_repeats(docs: DataFrame, batches: int = BATCHES) -> DataFrame:
    """The rows of ``docs``, all columns.  Texts that lose words become their kept words, joined by spaces; the rest
    stay unchanged, and so does a column ``n_chars`` except that it follows the new text."""
    removals = index_in_batches(docs, batches)

    def run(batches):
        for rows, data, offsets in K.blocks(batches):
            at = rows.schema.get_field_index("text")
            ids = rows.column(rows.schema.get_field_index("doc_id")).cast(pa.int64()).fill_null(_NO_ID).to_numpy(zero_copy_only=False)
            held = removals.of(ids, data, offsets)
            if any(held):
                raw, old = data.tobytes(), rows.column(at).to_pylist()
                texts = [b" ".join(kept_words(raw[a:b], r)[0]).decode() if r else t for a, b, r, t in zip(offsets[:-1].tolist(), offsets[1:].tolist(), held, old, strict=True)]
                rows = rows.set_column(at, rows.schema.field(at), pa.array(texts, rows.schema.field(at).type))
            yield rows

    out = docs.mapInArrow(run, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out

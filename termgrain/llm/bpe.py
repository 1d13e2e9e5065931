"""Byte-level BPE encoding and decoding as recursive DuckDB queries inside each partition.

Texts are cut by the vocabulary's splitting pattern into words.  Distinct words that a worker hasn't met
go, as (word, position, token) rows of single bytes, to one recursive query: every step joins adjacent
tokens with the merge table, finds each word's leftmost pair of least rank, contracts it, and drops words
without a pair, until none is left.  A word that is itself a token is that token.  Decoding joins token ids
with the vocabulary and aggregates their bytes in order.

Words of over ``_LONG`` bytes contract many pairs a step, all of them the next ones of their surroundings.  What could
change a pair before its turn comes must end up in one token with one of its own, so it stands no farther off than
the longest token that the words hold.  A pair is contracted if none of lower rank stands so near, and none of the same rank
stands there before it whose contraction would make a pair of lower rank; where pairs of one rank overlap, every
second one from the left is.  A word of n bytes so takes steps by its densest surroundings, not n of them.  The
recursion stops after a few steps and begins again with its result, so that it doesn't hold every step.

Bounds: words go to DuckDB in batches of bounded bytes, a worker keeps the ids of a bounded number of
words, and DuckDB runs in memory on one thread.  Cases: null texts count as empty (no tokens; sha256 of
nothing); texts of any length are encoded whole; repeated rows alike; an empty table gives an empty
result; other columns are ignored.  Ids that the vocabulary lacks can't be decoded and raise.
"""

from __future__ import annotations

import base64
import hashlib
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .token_counts import vocabulary_path

FILE = "byte_bpe_multi_50k.tiktoken"
_KNOWN_WORDS = 700_000
_KEPT_WORDS = 200_000
_BLOCK_BYTES = 3_000_000
_WORDS_AT_ONCE = 60_000
_LONG = 64
_LONG_BYTES_AT_ONCE = 200_000
_SHORT_TOKEN = 9

#: A merge's code holds its rank, then the bytes of its left token; with the position between them, the
#: least code of a word names its leftmost pair of least rank and the token after it.
_STEPS = """
with recursive step(n, word, pos, tok, next) as (
  select 0, word, pos, tok, next from start
  union all
  select n + 1, word, pos, tok, lead(tok) over (partition by word order by pos)
  from (
    select s.n, s.word, s.pos, case when s.pos = b.best then b.made else s.tok end as tok
    from step s join (
      select word, min(code | (pos << 14)) as least, (least >> 14) & 4294967295 as best,
             best + (least & 16383) as gone, arg_min(made, code | (pos << 14)) as made
      from step join merges on lhs = tok and rhs = next
      group by word
    ) b using (word)
    where s.pos <> b.gone
  )
), last as (select word, max(n) as n from step group by word)
select word, tok from step join last using (word, n) order by word, pos
"""

#: As above for long words; ``place`` is the byte where a token begins.  ``left`` and ``right`` are the ranks of the pairs
#: that a contraction would make with its neighbours, ``own`` that of two tokens it makes.
_LONG_STEPS = """
with recursive step(n, word, place, tok) as (
  select 0, word, place, tok from start
  union all
  select n + 1, word, place, case when chosen then made else tok end
  from (
    select *, lag(chosen, 1, false) over (partition by word order by place) as gone, bool_or(chosen) over (partition by word) as more
    from (
      select *, ready and nth % 2 = 1 and sum((not ready)::int) over (partition by word, run order by place) = 0 as chosen
      from (
        select *, row_number() over (partition by word, run order by place) as nth
        from (
          select *, sum((least_code is null or before is null or least_code <> before)::int) over (partition by word order by place) as run,
                 coalesce(least_code = near and (risky is null or risky > least_code), false) as ready
          from (
            select *, lag(least_code) over (partition by word order by place) as before,
                   min(least_code) over (partition by word order by place range between {reach} preceding and size + {reach} following) as near,
                   min(case when least(left_code, right_code, own_code) < least_code then least_code end) over (partition by word order by place range between {reach} preceding and 1 preceding) as risky
            from (
              select s.n, s.word, s.place, s.tok, s.size, m.made, m.code >> 46 as least_code, l.code >> 46 as left_code, r.code >> 46 as right_code, o.code >> 46 as own_code
              from (
                select *, lead(tok) over (partition by word order by place) as next, lag(tok) over (partition by word order by place) as previous, lead(tok, 2) over (partition by word order by place) as later, coalesce(lead(place) over (partition by word order by place) - place, 0) as size
                from step where n < {steps}
              ) s
              left join merges m on m.lhs = s.tok and m.rhs = s.next
              left join merges l on l.lhs = s.previous and l.rhs = m.made
              left join merges r on r.lhs = m.made and r.rhs = s.later
              left join merges o on o.lhs = m.made and o.rhs = m.made
            )
          )
        )
      )
    )
  ) where more and not gone
), last as (select word, max(n) as n from step group by word)
select n, word, place, tok from step join last using (word, n) order by word, place
"""
#: Steps of one recursion over long words.
_STEPS_AT_ONCE = 6


class Codec:
    """Encodes words and decodes ids with the rank file at ``path``; one instance per worker."""

    def __init__(self, path: str, pattern: str):
        import duckdb
        import regex

        self.split = regex.compile(pattern)
        self.ranks = {}
        with open(path, "rb") as lines:
            for line in lines:
                if line.strip():
                    token, rank = line.split()
                    self.ranks[base64.b64decode(token)] = int(rank)
        self.known: dict[bytes, bytes] = {}  # words' ids as little-endian 32-bit integers
        self.db = duckdb.connect(":memory:", config={"threads": 1, "memory_limit": "700MB", "temp_directory": ""})
        lhs, rhs, made, code = [], [], [], []
        for token, rank in self.ranks.items():
            for k in range(1, len(token)):
                a, b = self.ranks.get(token[:k]), self.ranks.get(token[k:])
                if a is not None and b is not None:
                    lhs.append(a)
                    rhs.append(b)
                    made.append(rank)
                    code.append(rank << 46 | k)
        pairs = pa.table({"lhs": pa.array(lhs, pa.int32()), "rhs": pa.array(rhs, pa.int32()), "made": pa.array(made, pa.int32()), "code": pa.array(code, pa.int64())})
        self.db.execute("create table merges as select lhs, rhs, made, code from pairs")
        tokens = pa.table({"id": pa.array(list(self.ranks.values()), pa.int32()), "bytes": pa.array(list(self.ranks), pa.binary())})
        self.db.execute("create table vocabulary as select id, bytes from tokens")
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], dtype=np.int32)
        self.longest = sorted((t for t in self.ranks if len(t) > _SHORT_TOKEN), key=len, reverse=True)

    def learn(self, words: list[bytes]) -> None:
        """Adds the ids of the words, distinct and new, to ``known``."""
        open_words = []
        for w in words:
            rank = self.ranks.get(w)
            if rank is None:
                open_words.append(w)
            else:
                self.known[w] = rank.to_bytes(4, "little")
        self._learn_long([w for w in open_words if len(w) > _LONG])
        open_words = [w for w in open_words if len(w) <= _LONG]
        at = 0
        while at < len(open_words):
            to, size = at, 0
            while to < len(open_words) and to - at < _WORDS_AT_ONCE and (to == at or size + len(open_words[to]) < 8 * _WORDS_AT_ONCE):
                size += len(open_words[to])
                to += 1
            batch = open_words[at:to]
            lengths = np.fromiter(map(len, batch), dtype=np.int64, count=len(batch))
            raw = np.frombuffer(b"".join(batch), dtype=np.uint8)
            begin = np.concatenate([[0], np.cumsum(lengths)[:-1]])
            tok = self.single[raw]
            following = np.full(len(tok), -1, dtype=np.int32)
            following[:-1] = tok[1:]
            following[begin[1:] - 1] = following[-1] = -1  # -1 joins with nothing
            start = pa.table({"word": np.repeat(np.arange(len(batch), dtype=np.int32), lengths), "pos": np.arange(len(raw), dtype=np.int64) - np.repeat(begin, lengths), "tok": tok, "next": following})
            self.db.register("start", start)
            got = self.db.sql(_STEPS).to_arrow_table()
            self.db.unregister("start")
            word, ids = got.column("word").to_numpy(), got.column("tok").to_numpy().astype("<u4").tobytes()
            edges = [0, *(4 * (np.flatnonzero(np.diff(word)) + 1)).tolist(), len(ids)]
            self.known.update(zip(batch, [ids[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)], strict=True))
            at = to

    def _learn_long(self, words: list[bytes]) -> None:
        while words:
            to, size = 0, 0
            while to < len(words) and (to == 0 or size + len(words[to]) < _LONG_BYTES_AT_ONCE):
                size += len(words[to])
                to += 1
            batch, words = words[:to], words[to:]
            lengths = np.fromiter(map(len, batch), dtype=np.int64, count=len(batch))
            raw = np.frombuffer(b"".join(batch), dtype=np.uint8)
            at = np.arange(len(raw)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
            # no token longer than those that stand in the words can be made
            whole = b"\0".join(batch)
            reach = next((len(t) for t in self.longest if t in whole), _SHORT_TOKEN)
            steps = _LONG_STEPS.format(reach=reach, steps=_STEPS_AT_ONCE)
            start = pa.table({"word": np.repeat(np.arange(len(batch), dtype=np.int32), lengths), "place": at, "tok": self.single[raw]})
            while len(start):
                self.db.register("start", start)
                got = self.db.sql(steps).to_arrow_table()
                self.db.unregister("start")
                done = got.column("n").to_numpy() < _STEPS_AT_ONCE
                word, ids = got.column("word").to_numpy()[done], got.column("tok").to_numpy()[done].astype("<u4")
                cut = np.flatnonzero(np.diff(word)) + 1
                for k, own in zip(word[np.concatenate([[0], cut])].tolist() if len(word) else [], np.split(ids, cut), strict=False):
                    self.known[batch[k]] = own.tobytes()
                start = got.filter(pa.array(~done)).select(["word", "place", "tok"])

    def encode_pieces(self, texts: list[bytes], single: list[bool]) -> list[bytes]:
        """Token ids of each of the texts, distinct ones; those that aren't single words are cut by the pattern first."""
        if len(self.known) > _KNOWN_WORDS:
            self.forget()
        known = self.known
        out = [known.get(t) for t in texts]
        missing = [i for i, x in enumerate(out) if x is None]
        cut, todo = {}, set()
        for i in missing:
            if not single[i]:
                text = texts[i].decode()
                if not (text[1:] if text[0] == " " else text).isalpha():
                    words = [w.encode() for w in self.split.findall(text)]
                    if len(words) > 1:
                        cut[i] = words
                        todo.update(words)
                        continue
            todo.add(texts[i])
        self.learn(sorted(w for w in todo if w not in known))
        for i in missing:
            out[i] = b"".join([known[w] for w in cut[i]]) if i in cut else known[texts[i]]
        return out

    def forget(self) -> None:
        """Keeps only the words met first, which are the frequent ones; the worker may serve other stages next."""
        self.known = dict(islice(self.known.items(), _KEPT_WORDS))
        K.release()

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """The bytes of each run of ids, by ordered aggregation."""
        rows = pa.table({"place": np.arange(len(ids), dtype=np.int64), "row": np.repeat(np.arange(len(offsets) - 1, dtype=np.int32), np.diff(offsets)), "id": ids.astype(np.int32)})
        self.db.register("coded", rows)
        got = self.db.sql("select row, list(bytes order by place) as parts from coded left join vocabulary using (id) group by row").to_arrow_table().combine_chunks()
        self.db.unregister("coded")
        if not len(got):
            return [b""] * (len(offsets) - 1)
        lists = got.column("parts").chunk(0)
        parts = lists.flatten()
        if parts.null_count:
            raise ValueError("an id is not in the vocabulary")
        # the parts lie one after another, so a row's text is the bytes between its first and last part
        data, edges = K.text_buffers(parts)
        cut = edges[np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy())])].tolist()
        body = data.tobytes()
        out = [b""] * (len(offsets) - 1)
        for row, a, b in zip(got.column("row").to_pylist(), cut[:-1], cut[1:], strict=True):
            out[row] = body[a:b]
        return out


def _codec(path: str, pattern: str) -> Codec:
    cache = K.worker_cache()
    if ("codec", path, pattern) not in cache:
        cache["codec", path, pattern] = Codec(path, pattern)
    return cache["codec", path, pattern]


def _kinds() -> np.ndarray:
    """0 for bytes that aren't printable ASCII, 1 letters, 2 digits, 3 other marks, 4 the apostrophe, 5 the space."""
    out = np.zeros(256, dtype=np.uint8)
    out[33:127] = 3
    out[65:91] = out[97:123] = 1
    out[48:58] = 2
    out[39], out[32] = 4, 5
    return out


def words_of_pattern(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of pieces that no match of the pattern crosses, and whether each is a single match.

    Between printable ASCII characters the pattern ends a match before a single space, and where letters, digits and
    marks meet, except after an apostrophe, which may begin a contraction."""
    kind = _kinds()[data]
    cut = np.zeros(len(data) + 1, dtype=bool)
    if len(data) > 1:
        a, b = kind[:-1], kind[1:]
        cut[1:-1] = (a > 0) & (b > 0) & (a < 4) & (b < 5) & (a != b) & ~((a == 3) & (b == 4))
    if len(data) > 2:
        before, after = kind[:-2], kind[2:]
        cut[1:-2] |= (kind[1:-1] == 5) & (before > 0) & (before < 5) & (after > 0) & (after < 5)
    cut[offsets] = True
    edges = np.flatnonzero(cut)
    starts, ends = edges[:-1], edges[1:]
    odd = (kind == 0) | (kind >= 4)
    first = np.flatnonzero(kind[starts] == 5) if len(starts) else starts
    odd[starts[first[ends[first] - starts[first] > 1]]] = False  # a space before the piece's other characters
    sums = np.concatenate([[0], np.cumsum(odd)])
    return starts, ends, sums[ends] == sums[starts]


def encode_block(codec: Codec, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token ids of the rows, and where each row's begin.  Each distinct piece is encoded once."""
    starts, ends, single = words_of_pattern(data, offsets)
    if not len(starts):
        return np.empty(0, dtype=np.uint32), np.zeros(len(offsets), dtype=np.int64)
    first, which = K.distinct_spans(data, starts, ends)
    raw = data.tobytes()
    coded = codec.encode_pieces([raw[a:b] for a, b in zip(starts[first].tolist(), ends[first].tolist(), strict=True)], single[first].tolist())
    size = np.fromiter(map(len, coded), dtype=np.int64, count=len(coded)) // 4
    begin = np.concatenate([[0], np.cumsum(size)])
    flat = np.frombuffer(b"".join(coded), dtype="<u4")
    n = size[which]
    to = np.concatenate([[0], np.cumsum(n)])
    ids = flat[np.arange(to[-1]) + np.repeat(begin[which] - to[:-1], n)]
    return ids, to[np.searchsorted(starts, offsets, "left")]


def default_paths() -> tuple[str, str]:
    from termgrain import _tokenizer_assets

    return vocabulary_path(FILE), _tokenizer_assets.PATTERN


def _digests(path: str, pattern: str):
    def run(batches):
        codec = _codec(path, pattern)
        for rows, data, offsets in K.blocks(batches, limit=_BLOCK_BYTES):
            ids, at = encode_block(codec, data, offsets)
            decoded = codec.decode(ids, at)
            edges = at.tolist()
            yield pa.RecordBatch.from_arrays(
                [
                    rows.column(rows.schema.get_field_index("doc_id")),
                    pa.array(np.diff(at)),
                    pa.array([hashlib.sha256(ids[a:b].astype("<u4").tobytes()).hexdigest() for a, b in zip(edges[:-1], edges[1:], strict=True)]),
                    pa.array([hashlib.sha256(x).hexdigest() for x in decoded]),
                ],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )
        codec.forget()

    return run


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def round_trip(docs: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: every whole text encoded, and its ids decoded."""
    path, pattern = (path, pattern) if path else default_paths()
    return _texts(docs).mapInArrow(_digests(path, pattern), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids (array of int), round_trip (whether the ids decode to the text's bytes)."""
    path, pattern = (path, pattern) if path else default_paths()

    def run(batches):
        codec = _codec(path, pattern)
        for rows, data, offsets in K.blocks(batches, limit=_BLOCK_BYTES):
            ids, at = encode_block(codec, data, offsets)
            raw = data.tobytes()
            same = [raw[a:b] == x for a, b, x in zip(offsets[:-1].tolist(), offsets[1:].tolist(), codec.decode(ids, at), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [rows.column(rows.schema.get_field_index("doc_id")), pa.array(np.diff(at)), pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(ids.astype(np.int32))), pa.array(same, pa.bool_())],
                names=["doc_id", "n_tokens", "ids", "round_trip"],
            )
        codec.forget()

    return _texts(docs).mapInArrow(run, "doc_id long, n_tokens long, ids array<int>, round_trip boolean")


def decode(coded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, bytes: the byte strings of (doc_id, ids); null ids count as none."""
    path, pattern = (path, "") if path else default_paths()

    def run(batches):
        codec = _codec(path, pattern)
        for batch in batches:
            ids = batch.column(1)
            flat = [x or [] for x in ids.to_pylist()]
            at = np.concatenate([[0], np.cumsum([len(x) for x in flat])])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codec.decode(np.array([i for x in flat for i in x], dtype=np.uint32), at), pa.binary())], names=["doc_id", "bytes"])

    return coded.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("ids").cast("array<int>").alias("ids")).mapInArrow(run, "doc_id long, bytes binary")

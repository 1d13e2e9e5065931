"""Loops over words in Arrow batches with numpy: what depends on a word alone is done once for each distinct word of a batch.

Memory follows the batch.  Null rows stay null; a null word is a word of its own that no list holds.
"""

from __future__ import annotations

import os
import re
import uuid
from collections.abc import Callable, Iterator
from hashlib import md5

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def _flat(lists: pa.Array) -> tuple[np.ndarray, list, np.ndarray]:
    """(codes of all words, distinct words, offsets of the rows)."""
    lengths = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = lists.flatten().dictionary_encode(null_encoding="encode")
    codes = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    return codes, coded.dictionary.to_pylist(), np.concatenate([[0], np.cumsum(lengths)])


def _lists(values: pa.Array, offsets: np.ndarray, like: pa.Array) -> pa.Array:
    null = like.is_null() if like.null_count else None
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), values, mask=null)


def _distinct(values: np.ndarray) -> np.ndarray:
    """Each once, ascending; for many different numbers a sort is faster than numpy's hash table."""
    values = np.sort(values)
    return values[np.concatenate([[True], values[1:] != values[:-1]])] if len(values) else values


def number(word: str) -> int:
    """As ``functions.text.md5_number``."""
    return int(md5(word.encode()).hexdigest()[:8], 16)


def twins(tokens: pa.Array, parts: Callable[[str], list[str]]) -> pa.Array:
    """The ``parts`` of all words of a row in order; two neighbours, from the first on, become one where the sum of
    their numbers is a multiple of 11."""
    codes, words, offsets = _flat(tokens)
    of = [[None] if w is None else parts(w) for w in words]
    count = np.array([len(p) for p in of], np.int64)
    first = np.concatenate([[0], np.cumsum(count)])
    names = [p for ps in of for p in ps]
    hashes = np.array([-1 if p is None else number(p) for p in names], np.int64)
    each = count[codes]
    until = np.concatenate([[0], np.cumsum(each)])
    flat = np.repeat(first[codes] - until[:-1], each) + np.arange(until[-1])
    begin = until[offsets]
    row = np.repeat(np.arange(len(tokens)), np.diff(begin))
    at = np.arange(len(flat))
    left = np.flatnonzero(((at - begin[row]) % 2 == 0) & (at + 1 < begin[row + 1]))
    a, b = hashes[flat[left]], hashes[flat[left + 1]]
    joined = (a >= 0) & (b >= 0) & ((a + b) % 11 == 0)
    left = left[joined]
    pairs, which = np.unique(flat[left] * len(names) + flat[left + 1], return_inverse=True)
    keep = np.ones(len(flat), bool)
    keep[left + 1] = False
    flat[left] = len(names) + which
    names += [names[p // len(hashes)] + names[p % len(hashes)] for p in pairs.tolist()]
    values = pa.array(names, pa.string()).take(pa.array(flat[keep]))
    return _lists(values, np.concatenate([[0], np.cumsum(keep)])[begin], tokens)


def letters(tokens: pa.Array, langs: pa.Array, letter: Callable[[str, str], str]) -> pa.Array:
    """One letter (ASCII) a word, joined by row."""
    codes, words, offsets = _flat(tokens)
    lang = langs.dictionary_encode(null_encoding="encode")
    names = lang.dictionary.to_pylist()
    row = np.repeat(lang.indices.to_numpy(zero_copy_only=False).astype(np.int64), np.diff(offsets))
    kinds, which = np.unique(row * len(words) + codes, return_inverse=True)
    table = np.array([ord(letter(words[k % len(words)], names[k // len(words)])) for k in kinds.tolist()], np.uint8)
    data = table[which] if len(kinds) else np.zeros(0, np.uint8)
    out = pa.StringArray.from_buffers(len(tokens), pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data)))
    return pc.if_else(tokens.is_valid(), out, None) if tokens.null_count else out


def window_counts(langs: pa.Array, tokens: pa.Array, tags: pa.Array, pattern: str, least: int, most: int, known: dict, worth: dict | None = None, asked=None) -> list[tuple]:
    """(lang, term_key, n, f) of the batch's windows of ``least`` to ``most`` words whose tags match; ``known`` keeps what was
    asked of the pattern.  Each word must have one ASCII tag.

    With ``worth``, (lang, word) to a number: (lang, term_key, sum over the words next to all occurrences).  With ``asked``, a set of
    (lang, term_key): (lang, term_key, word) for each word that stands next to one of these."""
    codes, words, offsets = _flat(tokens)
    letter = np.frombuffer("".join(pc.fill_null(tags, "").to_pylist()).encode(), np.uint8)
    if len(letter) != len(codes):
        raise ValueError("every word needs one tag of one ASCII letter")
    lang = langs.dictionary_encode(null_encoding="encode")
    names = lang.dictionary.to_pylist()
    end = np.repeat(offsets[1:], np.diff(offsets))
    alphabet, place = np.unique(letter, return_inverse=True)
    k, starts, code = max(1, len(alphabet)), np.arange(len(codes)), place.astype(np.int64)
    hits = {}
    for n in range(1, most + 1):
        if n > 1:
            inside = starts + n <= end[starts]
            starts = starts[inside]
            code = code[inside] * k + place[starts + n - 1]
        if n < least or not len(starts):
            continue
        kinds, which = np.unique(code, return_inverse=True)
        good = np.zeros(len(kinds), bool)
        for j, c in enumerate(kinds.tolist()):
            text = "".join(chr(alphabet[c // k**p % k]) for p in reversed(range(n)))
            if text not in known:
                known[text] = re.search(pattern, text) is not None
            good[j] = known[text]
        hits[n] = starts[good[which]]
    reach = np.zeros(len(codes), np.int64)
    for n, found in hits.items():
        reach[found] = np.maximum(reach[found], n)
    out = []
    at = np.flatnonzero(reach)
    language = np.repeat(lang.indices.to_numpy(zero_copy_only=False).astype(np.int64), np.diff(offsets))
    begin = np.repeat(offsets[:-1], np.diff(offsets))
    if worth is not None:
        value = np.array([worth.get((lang, w), 0) for lang in names for w in words], np.int64)
    ident = np.full(len(codes), -1, np.int64)
    ident[at] = language[at] * len(words) + codes[at]
    for n in range(2, most + 1):
        at = at[reach[at] >= n]
        if not len(at):
            break
        _, which = np.unique(ident[at] * len(words) + codes[at + n - 1], return_inverse=True)
        ident[at] = which  # below the number of windows, so the product stays small
        if n in hits and len(hits[n]):
            found = hits[n]
            _, index, member, times = np.unique(ident[found], return_index=True, return_inverse=True, return_counts=True)
            if worth is not None or asked is not None:
                left, right = np.where(found > begin[found], codes[found - 1], -1), np.where(found + n < end[found], codes[np.minimum(found + n, len(codes) - 1)], -1)
                keys = [(names[language[s]], " ".join(w for c in codes[s : s + n].tolist() if (w := words[c]) is not None)) for s in found[index].tolist()]
            if asked is not None:
                wanted = np.array([k in asked for k in keys], bool)[member]
                for side in (left, right):
                    ok = wanted & (side >= 0)
                    pairs = np.unique(member[ok] * len(words) + side[ok])
                    out += [(*keys[p // len(words)], words[p % len(words)]) for p in pairs.tolist() if words[p % len(words)] is not None]
                continue
            if worth is not None:
                total = np.zeros(len(index), np.int64)
                for side in (left, right):
                    ok = side >= 0
                    np.add.at(total, member[ok], value[language[found[ok]] * len(words) + side[ok]])
                out += [(*k, t) for k, t in zip(keys, total.tolist(), strict=True) if t]
                continue
            for s, f in zip(found[index].tolist(), times.tolist(), strict=True):
                out.append((names[language[s]], " ".join(w for c in codes[s : s + n].tolist() if (w := words[c]) is not None), n, f))
    return out


def term_index(terms, mark: str, most: int) -> tuple:
    """(vocabulary, marked terms, most words, keys, targets, final): terms of two words to ``most`` as a trie in sorted arrays."""
    vocabulary, marked, steps, final = {}, [], {}, [-1]
    for term in terms:
        words = term.split(" ")
        if not 2 <= len(words) <= most:
            continue
        state = 0
        for w in words:
            key = state, vocabulary.setdefault(w, len(vocabulary))
            if key not in steps:
                steps[key] = len(final)
                final.append(-1)
            state = steps[key]
        final[state] = len(marked)
        marked.append(mark.join(words))
    keys = np.array([s * len(vocabulary) + w for s, w in steps], np.int64)
    order = np.argsort(keys)
    return vocabulary, marked, most, keys[order], np.array(list(steps.values()), np.int64)[order], np.array(final, np.int64)


def join_terms(index: tuple, tokens: pa.Array) -> pa.Array:
    """The leftmost-longest terms of each row become one marked word."""
    vocabulary, marked, most, keys, targets, final = index
    if not marked:
        return tokens
    codes, words, offsets = _flat(tokens)
    own = np.array([vocabulary.get(w, -1) for w in words], np.int64)[codes] if words else codes
    end = np.repeat(offsets[1:], np.diff(offsets))
    length, term = np.zeros(len(codes), np.int64), np.zeros(len(codes), np.int64)
    at = np.arange(len(codes))
    state = np.zeros(len(at), np.int64)
    for n in range(1, most + 1):
        inside = at + n <= end[at]
        at, state = at[inside], state[inside]
        word = own[at + n - 1]
        key = state * len(vocabulary) + word
        pos = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        met = (word >= 0) & (keys[pos] == key)
        at, state = at[met], targets[pos[met]]
        whole = final[state] >= 0
        length[at[whole]], term[at[whole]] = n, final[state[whole]]
    places = np.flatnonzero(length)
    taken, free = [], 0
    for s, n in zip(places.tolist(), length[places].tolist(), strict=True):
        if s >= free:
            taken.append(s)
            free = s + n
    taken = np.array(taken, np.int64)
    keep = np.ones(len(codes), bool)
    for j in range(1, most):
        keep[taken[length[taken] > j] + j] = False
    codes[taken] = len(words) + term[taken]
    values = pa.concat_arrays([pa.array(words, pa.string()), pa.array(marked, pa.string())]).take(pa.array(codes[keep]))
    return _lists(values, np.concatenate([[0], np.cumsum(keep)])[offsets], tokens)


def inner_terms(index: tuple, tokens: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(row, term): the terms of the index inside each row, each once a row; not those that are the whole row."""
    vocabulary, marked, most, keys, targets, final = index
    codes, words, offsets = _flat(tokens)
    if not marked or not len(codes):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    own = np.array([vocabulary.get(w, -1) for w in words], np.int64)[codes]
    lengths = np.diff(offsets)
    row, end = np.repeat(np.arange(len(lengths)), lengths), np.repeat(offsets[1:], lengths)
    at = np.arange(len(codes))
    state, found = np.zeros(len(at), np.int64), []
    for n in range(1, most + 1):
        inside = at + n <= end[at]
        at, state = at[inside], state[inside]
        word = own[at + n - 1]
        key = state * len(vocabulary) + word
        pos = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        met = (word >= 0) & (keys[pos] == key)
        at, state = at[met], targets[pos[met]]
        part = (final[state] >= 0) & (lengths[row[at]] > n)
        found.append(row[at[part]] * len(marked) + final[state[part]])
    both = _distinct(np.concatenate(found))
    return both // len(marked), both % len(marked)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def _sets(draw: np.ndarray, lists: pa.Array, marks: tuple) -> tuple:
    """(token, size, sums of both marks) for each token of each draw; ``lists`` hold a token once."""
    lengths = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    coded = lists.flatten().dictionary_encode()
    names = coded.dictionary.to_numpy(zero_copy_only=False)
    row = np.repeat(np.arange(len(draw)), lengths)
    key = draw[row] * max(1, len(names)) + coded.indices.to_numpy(zero_copy_only=False)
    order = np.argsort(key)
    key, row = key[order], row[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    size = np.diff(np.concatenate([first, [len(key)]]))
    sums = [np.add.reduceat(m[row], first) if len(first) else np.zeros(0, np.uint64) for m in marks]
    return names[key[first] % max(1, len(names))] if len(first) else names[:0], size, *sums


def _pairs_of(draw: np.ndarray, src: pa.Array, tgt: pa.Array) -> tuple:
    """(src, tgt, size): the groups of exactly one token a side.  A set of rows is known by its size and two sums of 64-bit
    marks of its rows, and a row belongs to one draw."""
    number = np.concatenate([[0], np.cumsum(draw[1:] != draw[:-1])])
    rows = np.arange(1, len(draw) + 1, dtype=np.uint64)
    marks = _mix(rows * np.uint64(0x9E3779B97F4A7C15)), _mix(rows * np.uint64(0xD6E8FEB86659FD93) + np.uint64(77))
    sides = [_sets(number, lists, marks) for lists in (src, tgt)]
    token, size, x, y = (np.concatenate(c) for c in zip(*sides, strict=True))
    return _two_sided(token, size, x, y, np.repeat([0, 1], [len(s[0]) for s in sides]))


def _two_sided(token: np.ndarray, size: np.ndarray, x: np.ndarray, y: np.ndarray, side: np.ndarray) -> tuple:
    """(src, tgt, size) of the sets that exactly one token of either side (0 source, 1 target) has."""
    order = np.argsort(x)
    if np.any((x[order][1:] == x[order][:-1]) & (y[order][1:] != y[order][:-1])):
        order = np.lexsort((y, x))
    token, size, x, y, side = token[order], size[order], x[order], y[order], side[order]
    new = np.concatenate([[True], (x[1:] != x[:-1]) | (y[1:] != y[:-1]) | (size[1:] != size[:-1]), [True]])
    first = np.flatnonzero(new)
    two = first[:-1][np.diff(first) == 2]
    two = two[side[two] != side[two + 1]]
    s = two + side[two]
    t = two + 1 - side[two]
    return token[s], token[t], size[two]


def pair_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(src, tgt, size) from rows (draw, src, tgt) sorted by draw, whose lists hold a token's number once."""
    held: list[pa.RecordBatch] = []

    def whole():
        rows = pa.Table.from_batches(held).combine_chunks()
        at = lambda name: rows.column(name).chunk(0)
        s, t, size = _pairs_of(at("draw").to_numpy(), at("src"), at("tgt"))
        return pa.RecordBatch.from_arrays([pa.array(s, pa.int64()), pa.array(t, pa.int64()), pa.array(size, pa.int64())], ["src", "tgt", "size"])

    for batch in batches:
        if not batch.num_rows:
            continue
        draws = batch.column("draw").to_numpy()
        cut = int(np.searchsorted(draws, draws[-1]))
        if cut or (held and held[-1].column("draw")[-1].as_py() != draws[0]):
            held.append(batch.slice(0, cut))
            yield whole()
            held.clear()
        held.append(batch.slice(cut))
    if held:
        yield whole()


#: Numbers of a stored sentence: its own, where it begins among the file's words, its words of either side.
_HEAD = 4
#: What a null word is numbered by.
_NULL = b"\0"
#: Words of a file of sentences, and of sentences compared at once.
_FILE_WORDS, _AT_ONCE = 8 << 20, 2 << 20


def store_sentences(folder: str, ordered: bool = False) -> Callable:
    """Rows (idx, src, tgt) go to files in the folder, each word of a side once, or all ``ordered`` as they stand, as 64-bit
    numbers.  Rows (file, null, null) name the files, rows (null, number, word) the words of a batch.  A file is whole once it
    has its name."""

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heads, flat, n = [], [], 0

        def told(files: list, numbers: np.ndarray, words: list) -> pa.RecordBatch:
            k = len(files), len(words)
            return pa.RecordBatch.from_arrays(
                [pa.concat_arrays([pa.array(files, pa.string()), pa.nulls(k[1], pa.string())]), pa.concat_arrays([pa.nulls(k[0], pa.int64()), pa.array(numbers, pa.int64())]), pa.array([None] * k[0] + words, pa.string())],
                ["file", "h", "token"],
            )

        def put() -> str:
            os.makedirs(folder, exist_ok=True)
            path = f"{folder}/{uuid.uuid4().hex}"
            rows = np.concatenate(heads)
            with open(path + ".tmp", "wb") as f:
                for part in (np.array([len(rows)], np.int64), rows, *flat):
                    f.write(np.ascontiguousarray(part).data)
            os.rename(path + ".tmp", path)
            return path

        for b in batches:
            if not b.num_rows:
                continue
            sides = [_flat(b.column(c)) for c in ("src", "tgt")]
            known: dict = {}
            of = [np.array([known.setdefault(w, len(known)) for w in words], np.int64)[codes] if len(codes) else codes for codes, words, _ in sides]
            rows = [np.repeat(np.arange(b.num_rows), np.diff(offsets)) for _, _, offsets in sides]
            v = max(1, len(known))
            every = np.concatenate([(r * 2 + k) * v + c for k, (r, c) in enumerate(zip(rows, of, strict=True))])
            every = every[np.argsort(every // v, kind="stable")] if ordered else _distinct(every)
            place, code = every // v, every % v
            # a null is no word, as in the engine's explode of distinct words it is one that no name is joined to
            words = [w for w in known if w is not None]
            numbers = np.frombuffer(b"".join(md5(_NULL if w is None else w.encode()).digest()[:8] for w in known), np.int64)
            sizes = np.bincount(place, minlength=2 * b.num_rows).reshape(-1, 2)
            begin = n + np.concatenate([[0], np.cumsum(sizes.sum(1))])[:-1]
            heads.append(np.column_stack([b.column("idx").to_numpy(), begin, sizes]).astype(np.int64))
            flat.append(numbers[code])
            n += len(code)
            files = []
            if n >= _FILE_WORDS:
                files = [put()]
                heads, flat, n = [], [], 0
            yield told(files, numbers[[k for k, w in enumerate(known) if w is not None]], words)
        if heads:
            yield told([put()], np.zeros(0, np.int64), [])

    return store


#: The last stored sentences that this worker opened.
_OPENED: dict = {}


def _opened(files: list[str], sentences: int) -> tuple:
    """(the words of each file, and by sentence: file, begin, words of either side); the words are mapped."""
    key = tuple(files)
    if key not in _OPENED:
        _OPENED.clear()
        where, sizes, words = np.zeros((sentences, 2), np.int64), np.zeros((sentences, 2), np.int32), []
        for k, path in enumerate(files):
            data = np.memmap(path, np.int64, "r")
            head = data[1 : 1 + _HEAD * int(data[0])].reshape(-1, _HEAD)
            where[head[:, 0], 0], where[head[:, 0], 1], sizes[head[:, 0]] = k, head[:, 1], head[:, 2:]
            words.append(data[1 + _HEAD * len(head) :])
        _OPENED[key] = words, where, sizes
    return _OPENED[key]


def _drawn(files: list[str], sentences: int, seed: str, batches: Iterator[pa.RecordBatch], pairs_only: bool) -> Iterator[tuple]:
    """Whole draws of rows (draw, size): the draw of each sentence and what ``_looked_up`` has of them.  Sentences are those of
    ``sampling_align.draw_members``, looked up in the files of ``store_sentences``."""

    def members(draws: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(which of the draws, sentence): each once."""
        data = b"".join(md5(b"%b%d" % (begin, j)).digest()[:4] for begin, n in zip([f"{seed}|{d}|".encode() for d in draws.tolist()], sizes.tolist(), strict=True) for j in range(1, n + 1))
        at = _distinct(np.repeat(np.arange(len(draws)), sizes) * sentences + np.frombuffer(data, ">u4").astype(np.int64) % sentences)
        return at // sentences, at % sentences

    words, where, sizes = _opened(files, sentences)
    for b in batches:
        draw, idx = members(b.column("draw").to_numpy(), b.column("size").to_numpy())
        if pairs_only:
            # all words of a draw of one sentence are in the same set
            keep = (np.bincount(draw, minlength=b.num_rows)[draw] > 1) | ((sizes[idx] == 1).all(1))
            idx, draw = idx[keep], draw[keep]
        total = np.cumsum(sizes[idx].sum(1, dtype=np.int64))
        at = 0
        while at < len(idx):
            cut = int(np.searchsorted(total, (total[at - 1] if at else 0) + _AT_ONCE, "right"))
            cut = max(cut, at + 1)
            if cut < len(idx):  # whole draws
                begin = int(np.searchsorted(draw, draw[cut]))
                cut = begin if begin > at else int(np.searchsorted(draw, draw[cut], "right"))
            yield draw[at:cut], *_looked_up(words, where, sizes, idx[at:cut])
            at = cut


def draw_pairs(files: list[str], sentences: int, seed: str) -> Callable:
    """(src, tgt, size) from rows (draw, size): the groups of one token a side; files of sentences' distinct words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for drawn in _drawn(files, sentences, seed, batches, True):
            yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in _draw_pairs(*drawn)], ["src", "tgt", "size"])

    return run


def draw_groups(files: list[str], sentences: int, seed: str, most: int) -> Callable:
    """(src, tgt, size) from rows (draw, size): the groups of up to ``most`` tokens a side that stand together in one order, as
    ``sampling_align.contiguous_groups`` has them; files of sentences' words in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for drawn in _drawn(files, sentences, seed, batches, False):
            yield _draw_groups(*drawn, most)

    return run


def _looked_up(words: list, where: np.ndarray, sizes: np.ndarray, idx: np.ndarray) -> tuple:
    """(all words of the sentences in order, which of them are of the source side, the sentence's place)."""
    each = sizes[idx].astype(np.int64)
    n = each.sum(1)
    until = np.concatenate([[0], np.cumsum(n)])
    flat = np.empty(until[-1], np.int64)
    row = np.repeat(np.arange(len(idx)), n)
    file, begin = where[idx, 0], where[idx, 1]
    shift = (begin - until[:-1])[row] + np.arange(until[-1])
    order = np.argsort(file, kind="stable")
    bounds = np.searchsorted(file[order], np.arange(len(words) + 1))
    for k, data in enumerate(words):
        rows = order[bounds[k] : bounds[k + 1]]
        if len(rows):
            inside = np.repeat(until[:-1][rows] - np.concatenate([[0], np.cumsum(n[rows])[:-1]]), n[rows]) + np.arange(n[rows].sum())
            flat[inside] = data[shift[inside]]
    return flat, np.arange(until[-1]) - until[:-1][row] < each[row, 0], row


def _draw_pairs(draw: np.ndarray, words: np.ndarray, source: np.ndarray, row: np.ndarray) -> tuple:
    """(src, tgt, size): the groups of exactly one token a side, as ``_pairs_of``.  A word of one sentence alone is compared by
    counting, others by two sums of 64-bit marks."""
    empty = np.zeros(0, np.int64)
    if not len(words):
        return empty, empty, empty
    number = np.concatenate([[0], np.cumsum(draw[1:] != draw[:-1])])
    coded = pa.array(words).dictionary_encode()
    names = coded.dictionary.to_numpy()
    bits = int(len(draw)).bit_length()
    if (int(number[-1]) + 1) * 2 * len(names) >= 1 << (63 - bits):
        raise ValueError("too many draws and words at once")
    key = (number[row] * (2 * len(names)) + coded.indices.to_numpy() * np.int64(2) + source) << bits | row
    key.sort()
    row, group = key & ((1 << bits) - 1), key >> bits
    first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
    size = np.diff(np.concatenate([first, [len(key)]]))
    token, side = group[first] % (2 * len(names)) >> 1, group[first] & 1
    alone = size == 1
    at = row[first[alone]]
    of, count = [], []
    for k in (1, 0):
        own = side[alone] == k
        count.append(np.bincount(at[own], minlength=len(draw)))
        of.append(np.zeros(len(draw), np.int64))
        of[-1][at[own]] = token[alone][own]
    good = (count[0] == 1) & (count[1] == 1)
    src, tgt, n = [of[0][good]], [of[1][good]], [np.ones(int(good.sum()), np.int64)]
    many = np.repeat(~alone, size)
    if many.any():
        rows = row[many].astype(np.uint64) + np.uint64(1)
        token, side, size = token[~alone], side[~alone], size[~alone]
        begin = np.concatenate([[0], np.cumsum(size)[:-1]])
        x, y = (np.add.reduceat(_mix(rows * np.uint64(f) + np.uint64(a)), begin) for f, a in ((0x9E3779B97F4A7C15, 0), (0xD6E8FEB86659FD93, 77)))
        s, t, k = _two_sided(token, size, x, y, 1 - side)
        src, tgt, n = [*src, s], [*tgt, t], [*n, k]
    return names[np.concatenate(src)], names[np.concatenate(tgt)], np.concatenate(n)


def _draw_groups(draw: np.ndarray, words: np.ndarray, source: np.ndarray, row: np.ndarray, most: int) -> pa.RecordBatch:
    """A group's tokens are in the same sentences; they stand together in one order if each is in every sentence once and at the
    same distance from the first, all distances together being as many neighbours."""
    number = np.concatenate([[0], np.cumsum(draw[1:] != draw[:-1])])
    coded = pa.array(words, pa.int64()).dictionary_encode()
    names = coded.dictionary.to_numpy()
    v, bits = max(1, len(names)), int(len(draw)).bit_length()
    if (int(number[-1]) + 1) * 2 * v >= 1 << (63 - bits):
        raise ValueError("too many draws and words at once")
    key = (number[row] * (2 * v) + coded.indices.to_numpy() * np.int64(2) + source) << bits | row
    at = np.argsort(key, kind="stable")  # places of all occurrences: by draw, token and side, then in order
    key = key[at]
    once = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else at
    group = key[once] >> bits
    start = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]])) if len(key) else at
    size, first = np.diff(np.append(start, len(once))), once[start]
    single = np.diff(np.append(first, len(key))) == size  # once in each of its sentences
    token, side = group[start] % (2 * v) >> 1, group[start] & 1
    rows = (key[once] & ((1 << bits) - 1)).astype(np.uint64) + np.uint64(1)
    x, y = (np.add.reduceat(_mix(rows * np.uint64(f) + np.uint64(a)), start) if len(start) else rows for f, a in ((0x9E3779B97F4A7C15, 0), (0xD6E8FEB86659FD93, 77)))

    # sets of the same sentences; a null is no token
    own = np.flatnonzero(names[token] != np.frombuffer(md5(_NULL).digest()[:8], np.int64)[0])
    own = own[np.lexsort((side[own], y[own], x[own], size[own]))]
    new = np.ones(len(own), bool)
    new[1:] = (size[own][1:] != size[own][:-1]) | (x[own][1:] != x[own][:-1]) | (y[own][1:] != y[own][:-1])
    label = np.cumsum(new) - 1
    n = np.bincount(label * 2 + side[own], minlength=2 * int(new.sum())).reshape(-1, 2)
    good = ((n >= 1) & (n <= most)).all(1)
    own, label = own[good[label]], label[good[label]]

    # distances from the first token of the set's side
    unit = label * 2 + side[own]
    begins = np.ones(len(own), bool)
    begins[1:] = unit[1:] != unit[:-1]
    leader = own[np.flatnonzero(begins)[np.cumsum(begins) - 1]] if len(own) else own
    steady, distance = begins.copy(), np.zeros(len(own), np.int64)
    later = np.flatnonzero(~begins & single[own] & single[leader])
    if len(later):
        k = size[own[later]]
        begin = np.cumsum(k) - k
        step = np.arange(int(k.sum())) - np.repeat(begin, k)
        apart = at[np.repeat(first[own[later]], k) + step] - at[np.repeat(first[leader[later]], k) + step]
        least = np.minimum.reduceat(apart, begin)
        steady[later], distance[later] = least == np.maximum.reduceat(apart, begin), least
    failed = np.zeros(len(good), bool)
    failed[label[~steady]] = True
    if len(own):
        begin = np.flatnonzero(begins)
        width = np.maximum.reduceat(distance, begin) - np.minimum.reduceat(distance, begin) + 1
        failed[label[begin[width != np.diff(np.append(begin, len(own)))]]] = True
    order = np.lexsort((distance, unit))
    order = order[~failed[label[order]]]
    own, label = own[order], label[order]
    left = np.flatnonzero(good & ~failed)
    side_of = lambda k: pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n[left, k])]), pa.int32()), pa.array(names[token[own[side[own] == k]]], pa.int64()))
    sizes = np.zeros(len(good), np.int64)
    sizes[label] = size[own]
    return pa.RecordBatch.from_arrays([side_of(1), side_of(0), pa.array(sizes[left])], ["src", "tgt", "size"])


#: Links of sentences that are weighed at once, and cells of a batch's table up to which it is held whole.
_LINKS, _CELLS = 4 << 20, 4 << 20


def link_index(rows: list) -> tuple:
    """(source words, target words, keys, weights) of a table (src, tgt, t), the keys ascending; pairs with a null are left out."""
    rows = [r for r in rows if r[0] is not None and r[1] is not None]
    src, tgt = ({w: k for k, w in enumerate({r[c] for r in rows})} for c in (0, 1))
    keys = np.array([src[r[0]] * len(tgt) + tgt[r[1]] for r in rows], np.int64)
    order = np.argsort(keys)
    return src, tgt, keys[order], np.array([r[2] for r in rows], np.float64)[order]


def store_links(folder: str, files: int) -> Callable:
    """Rows (src, tgt, t) of numbered words, a file's rows in one partition, go to the file of (src xor tgt) modulo ``files``, a
    power of two: the words of either side, and for the pairs, ascending by the words' places, keys and weights."""

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[c.to_numpy() for c in b.columns] for b in batches if b.num_rows]
        if not held:
            return
        src, tgt, t = (np.concatenate(c) for c in zip(*held, strict=True))
        (words, s), (others, g) = (np.unique(c, return_inverse=True) for c in (src, tgt))
        keys = s * np.int64(len(others)) + g
        order = np.argsort(keys)
        os.makedirs(folder, exist_ok=True)
        path = f"{folder}/{int((src[0] ^ tgt[0]) & (files - 1))}"
        tmp = f"{path}.{uuid.uuid4().hex}.tmp"
        with open(tmp, "wb") as f:
            for part in (np.array([len(words), len(others), len(keys)], np.int64), words, others, keys[order], t[order].astype(np.float64)):
                f.write(np.ascontiguousarray(part).data)
        os.rename(tmp, path)
        yield pa.RecordBatch.from_arrays([pa.array([len(keys)], pa.int64())], ["n"])

    return store


def stored_links(folder: str, files: int) -> Callable:
    """Weights of pairs of word numbers by the mapped files of ``store_links``; 0 for a pair that these don't have."""
    opened: dict = {}

    def read(k: int):
        if k not in opened:
            path = f"{folder}/{k}"
            opened[k] = None
            if os.path.exists(path):
                data = np.memmap(path, np.int64, "r")
                ends = 3 + np.cumsum(data[:3])
                opened[k] = data[3 : ends[0]], data[ends[0] : ends[1]], data[ends[1] : ends[2]], data[ends[2] :].view(np.float64)
        return opened[k]

    def weights(src: np.ndarray, tgt: np.ndarray) -> np.ndarray:
        out = np.zeros(len(src))
        file = (src ^ tgt) & (files - 1)
        order = np.argsort(file, kind="stable")
        edges = np.searchsorted(file[order], np.arange(files + 1))
        for k in np.flatnonzero(np.diff(edges)).tolist():
            got = read(k)
            if got is None:
                continue
            own = order[edges[k] : edges[k + 1]]
            places = [np.minimum(np.searchsorted(words, asked), len(words) - 1) for words, asked in zip(got[:2], (src[own], tgt[own]), strict=True)]
            key = places[0] * len(got[1]) + places[1]
            at = np.minimum(np.searchsorted(got[2], key), len(got[2]) - 1)
            met = (got[0][places[0]] == src[own]) & (got[1][places[1]] == tgt[own]) & (got[2][at] == key)
            out[own] = np.where(met, got[3][at], 0.0)
        return out

    return weights


def expected_links(index, empty) -> Callable:
    """(src, tgt, c) from rows (src, tgt): how often a target word is expected to come from a source word or the empty one, by the
    broadcast ``link_index``, or for numbered words by a (folder, files) of ``store_links``; all words of a sentence alike where
    that is None."""
    numbered = isinstance(empty, int)
    kind = pa.int64() if numbered else pa.string()
    lookup = stored_links(*index) if numbered and index is not None else None

    def weights(src: list, tgt: list, keys: np.ndarray) -> np.ndarray:
        if numbered and lookup is not None:
            s, g = (np.array([0 if w is None else w for w in words], np.int64) for words in (src, tgt))
            some, other = (np.array([w is not None for w in words], bool) for words in (src, tgt))
            a, b = keys // len(tgt), keys % len(tgt)
            return np.where(some[a] & other[b], lookup(s[a], g[b]), 0.0)
        if numbered or index.value is None:
            return np.ones(len(keys))
        of_src, of_tgt, known, t = index.value
        if not len(known):
            return np.zeros(len(keys))
        s, g = (np.array([of.get(w, -1) for w in words], np.int64) for of, words in ((of_src, src), (of_tgt, tgt)))
        a, b = s[keys // len(tgt)], g[keys % len(tgt)]
        at = np.minimum(np.searchsorted(known, a * len(of_tgt) + b), len(known) - 1)
        return np.where((a >= 0) & (b >= 0) & (known[at] == a * len(of_tgt) + b), t[at], 0.0)

    def counted(src: pa.Array, tgt: pa.Array) -> pa.RecordBatch:
        s, names, s_at = _flat(src)
        t, words, t_at = _flat(tgt)
        # the empty word comes first in every sentence; it may have been a word of the text, too
        names = [*names, empty]
        own = names.index(empty)
        n_s, n_t = np.diff(s_at) + 1, np.diff(t_at)
        row = np.repeat(np.arange(len(n_t)), n_t)
        each = n_s[row]
        begin = np.concatenate([[0], np.cumsum(each)])
        with_empty = np.insert(s, s_at[:-1], own)
        place = np.repeat((s_at[:-1] + np.arange(len(n_t)))[row] - begin[:-1], each) + np.arange(begin[-1])
        key = with_empty[place] * len(words) + np.repeat(t, each)
        if len(names) * len(words) <= _CELLS:
            which, kinds = key, np.arange(len(names) * len(words))
        else:
            kinds, which = np.unique(key, return_inverse=True)
        w = weights(names, words, kinds)[which]
        share = w / np.maximum(np.repeat(np.add.reduceat(w, begin[:-1]), each), 1e-300) if len(w) else w
        c = np.bincount(which, share, len(kinds))
        met = np.flatnonzero(c)
        a, b = kinds[met] // max(1, len(words)), kinds[met] % max(1, len(words))
        return pa.RecordBatch.from_arrays([pa.array(names, kind).take(pa.array(a)), pa.array(words, kind).take(pa.array(b)), pa.array(c[met])], ["src", "tgt", "c"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            b = pa.Table.from_batches([b]).filter(pc.is_valid(b.column("src"))).combine_chunks()
            if not b.num_rows:
                continue
            src, tgt = b.column("src").chunk(0), b.column("tgt").chunk(0)
            size = lambda c: pc.fill_null(pc.list_value_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            total, at = np.cumsum((size(src) + 1) * size(tgt)), 0
            while at < len(total):
                cut = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + _LINKS, "right")))
                yield counted(src.slice(at, cut - at), tgt.slice(at, cut - at))
                at = cut

    return run


def store_columns(folder: str) -> Callable:
    """Rows (src, tgt) of lists of 64-bit numbers go to files in the folder, as places in the sorted list ``words`` there: the
    source words by sentence, and the target words in ascending order with their sentences.  Rows (file, null, null) name the
    files, rows (null, place, c) have the counts of source words where all words of a sentence are alike; the empty word's, -1."""

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _OPENED.clear()  # files that are mapped keep their disk
        numbers = np.memmap(f"{folder}/words", np.int64, "r")
        held, n = [], 0

        def put() -> pa.RecordBatch:
            n_s, n_t, src, tgt = (np.concatenate(c) for c in zip(*held, strict=True))
            path = f"{folder}/{uuid.uuid4().hex}"
            order = np.argsort(tgt, kind="stable")
            rows = np.repeat(np.arange(len(n_t), dtype=np.int32), n_t)[order]
            with open(path + ".tmp", "wb") as f:
                for part in (np.array([len(n_s), len(src), len(tgt)], np.int64), np.concatenate([[0], np.cumsum(n_s)]), src, tgt[order], rows):
                    f.write(np.ascontiguousarray(part).data)
            os.rename(path + ".tmp", path)
            share = n_t / (n_s + 1.0)
            words, at = np.unique(src, return_inverse=True)
            ids, c = np.append(words, -1), np.append(np.bincount(at, np.repeat(share, n_s), len(words)), share.sum())
            return pa.RecordBatch.from_arrays([pa.array([path] + [None] * len(ids)), pa.array([None, *ids.tolist()], pa.int64()), pa.array([None, *c.tolist()], pa.float64())], ["file", "id", "c"])

        for b in batches:
            sides = [(pc.list_value_length(c).to_numpy(zero_copy_only=False).astype(np.int64), np.searchsorted(numbers, c.flatten().to_numpy()).astype(np.int32)) for c in b.columns]
            if b.num_rows:
                held.append((sides[0][0], sides[1][0], sides[0][1], sides[1][1]))
                n += len(sides[0][1]) + len(sides[1][1])
            if n >= _FILE_WORDS:
                yield put()
                held, n = [], 0
        if held:
            yield put()

    return store


def _columns_of(path: str) -> tuple:
    """(begins of the sentences' source words, source words, target words, their sentences) of a file of ``store_columns``."""
    rows, n_s, n_t = np.fromfile(path, np.int64, 3).tolist()
    ends = 3 + rows + 1
    flat = np.memmap(path, np.int32, "r", offset=8 * ends, shape=(n_s + 2 * n_t,)) if n_s + n_t else np.zeros(0, np.int32)
    return np.memmap(path, np.int64, "r", offset=24, shape=(rows + 1,)), flat[:n_s], flat[n_s : n_s + n_t], flat[n_s + n_t :]


def column_counts(files: list[str], folder: str, totals: list[str], shares: int, empty: int, least: float | None = None, links: int = 1 << 18) -> Callable:
    """Rounds of the lexical aligner for a share of the target words, by rows of a share's number.  A target word's counts follow
    from its own sentences and the source words' totals of the rounds before, so no pair is stored or exchanged: counts are made
    from the first round on, in memory that follows ``links``.

    (id, c): the source words' counts in the round after those of ``totals``; or with ``least``, (src, tgt, t) of that and more
    in the last round of ``totals``, as numbers."""

    def bags(opened: list, file: np.ndarray, begin: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(the source words of sentences, the empty one first; where each sentence begins)."""
        until = np.concatenate([[0], np.cumsum(n + 1)])
        out = np.empty(until[-1], np.int64)
        out[until[:-1]] = empty
        for k in np.unique(file).tolist():
            own = np.flatnonzero(file == k)
            m = n[own]
            step = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
            out[np.repeat(until[own] + 1, m) + step] = opened[k][1][np.repeat(begin[own], m) + step]
        return out, until[:-1]

    def shared(w: np.ndarray, begin: np.ndarray, n: np.ndarray) -> np.ndarray:
        return w / np.maximum(np.repeat(np.add.reduceat(w, begin), n + 1), 1e-300)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _OPENED.clear()
        numbers, sums = np.memmap(f"{folder}/words", np.int64, "r"), [np.memmap(p, np.float64, "r") for p in totals]
        opened = [_columns_of(f) for f in files]
        v = len(numbers)
        inner, last = (sums, None) if least is None else (sums[:-1], sums[-1])

        def few(words: np.ndarray, word: np.ndarray, file: np.ndarray, begin: np.ndarray, n: np.ndarray) -> tuple:
            """(target word, source words, counts) of words whose links are held at once."""
            ids, at = bags(opened, file, begin, n)
            coded = pa.array(np.repeat(word, n + 1) * v + ids).dictionary_encode()
            codes, kinds = coded.indices.to_numpy(), coded.dictionary.to_numpy()
            src = kinds % v
            c = np.bincount(codes, np.repeat(1.0 / (n + 1), n + 1), len(kinds))
            for total in inner:
                c = np.bincount(codes, shared((c / total[src])[codes], at, n), len(kinds))
            return words[kinds // v], src, c

        def many(word: int, file: np.ndarray, begin: np.ndarray, n: np.ndarray) -> tuple:
            """The same of one word, some of its sentences at a time."""
            edges = [0]
            until = np.cumsum(n + 1)
            while edges[-1] < len(n):
                edges.append(max(edges[-1] + 1, int(np.searchsorted(until, (until[edges[-1] - 1] if edges[-1] else 0) + links, "right"))))
            c = None
            for total in [None, *inner]:
                t = None if total is None else np.divide(c, total, out=np.zeros(v), where=c > 0)
                c = np.zeros(v)
                for a, z in zip(edges[:-1], edges[1:], strict=True):
                    ids, at = bags(opened, file[a:z], begin[a:z], n[a:z])
                    w = np.ones(len(ids)) if t is None else t[ids]
                    np.add.at(c, ids, shared(w, at, n[a:z]))
            src = np.flatnonzero(c)
            return np.full(len(src), word), src, c[src]

        def columns(share: int) -> Iterator[tuple]:
            edges = [share * v // shares, (share + 1) * v // shares]
            parts = []
            for k, (starts, _, tgt, rows) in enumerate(opened):
                a, z = np.searchsorted(tgt, edges)
                row = rows[a:z]
                parts.append((np.asarray(tgt[a:z]), np.full(z - a, k, np.int32), starts[row], starts[row + 1] - starts[row]))
            tgt, file, begin, n = (np.concatenate(c) for c in zip(*parts, strict=True))
            order = np.argsort(tgt, kind="stable")
            tgt, file, begin, n = tgt[order], file[order], begin[order], n[order]
            start = np.flatnonzero(np.concatenate([[True], tgt[1:] != tgt[:-1]])) if len(tgt) else np.zeros(0, np.int64)
            words, ends = tgt[start].astype(np.int64), np.append(start[1:], len(tgt))
            until = np.cumsum(n + 1)[ends - 1] if len(ends) else ends
            k = 0
            while k < len(words):
                cut = max(k + 1, int(np.searchsorted(until, (until[k - 1] if k else 0) + links, "right")))
                a, z = start[k], ends[cut - 1]
                if cut == k + 1 and until[k] - (until[k - 1] if k else 0) > links:
                    yield many(int(words[k]), file[a:z], begin[a:z], n[a:z])
                else:
                    yield few(words[k:cut], np.repeat(np.arange(cut - k), ends[k:cut] - start[k:cut]), file[a:z], begin[a:z], n[a:z])
                k = cut

        for b in batches:
            for share in b.column(0).to_pylist():
                counts = np.zeros(v)
                for tgt, src, c in columns(share):
                    if last is None:
                        np.add.at(counts, src, c)
                        continue
                    t = c / last[src]
                    met = np.flatnonzero((c > 0) & (t >= least))
                    yield pa.RecordBatch.from_arrays([pa.array(numbers[src[met]]), pa.array(numbers[tgt[met]]), pa.array(t[met])], ["src", "tgt", "t"])
                if last is None:
                    met = np.flatnonzero(counts)
                    yield pa.RecordBatch.from_arrays([pa.array(met), pa.array(counts[met])], ["id", "c"])

    return run

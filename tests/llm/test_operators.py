"""The ten operators against brute force, and their defined results on odd input."""

import hashlib
import os
import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from termgrain.llm import bpe, byte_cnn, decontam, elias_fano, kernel, licenses, lm_trie, quality_rules, simhash, substring, token_counts, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LONG = "lorem ipsum dolor sit amet consectetur " * 4000
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "x"), (5, LONG), (6, "one two three four five six seven eight nine ten\nÄß 東京 \U0001f600"), (7, LONG[:900]), (7, LONG[:900]), (None, "no id here"), (8, "A b\x0bC\x85d e")]
SCHEMA = "doc_id long, text string, fp long, hash string, ranges string, gone_id long, leaking_id long, label int, template string"


def odd(spark, rows=ODD):
    return spark.createDataFrame([(*r, 1, "h", "r", 2, 3, 4, "t") for r in rows], SCHEMA)


def words(text):
    return WORD.findall(text or "")


def test_kernel_words_and_hashes():
    texts = [t or "" for _, t in ODD]
    raw = [t.encode() for t in texts]
    data = np.frombuffer(b"".join(raw), dtype=np.uint8)
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in raw])])
    w = kernel.words_of(data, offsets)
    got = [(int(r), data[a:b].tobytes().decode()) for a, b, r in zip(w.starts, w.ends, w.row)]
    assert got == [(i, x) for i, t in enumerate(texts) for x in words(t)]
    h = kernel.span_hashes(data, w.starts, w.ends)
    seen = {}
    for (_, x), v in zip(got, h.tolist()):
        assert seen.setdefault(x, v) == v
    assert len(set(seen.values())) == len(seen)
    keys, first = kernel.windows(h, w.row, 3)
    assert len(keys) == sum(max(0, len(words(t)) - 2) for t in texts)


def test_elias_fano_round_trip():
    rng = np.random.default_rng(1)
    for n, u in ((1, 1), (50, 60), (3000, 10**9)):
        v = np.unique(rng.integers(0, u, n))
        e = elias_fano.EliasFano(elias_fano.EliasFano.arrays_of(v))
        assert (e.access(np.arange(len(v))) == v).all()
        x = np.concatenate([v, rng.integers(0, u + 3, 200)])
        at = e.find(x, np.zeros(len(x), int), np.full(len(x), len(v)))
        known = {k: i for i, k in enumerate(v.tolist())}
        assert at.tolist() == [known.get(k, -1) for k in x.tolist()]


def rule_counts(text):
    w = words(text)
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    covered = {i + j for i, t in enumerate(tri) if tri.count(t) > 1 for j in range(3)} if len(tri) < 2000 else None
    lines = [x for x in (text or "").split("\n") if words(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), covered and len(covered) or (0 if covered is not None else None)


def test_quality_rules(spark):
    rows = ODD + [(20, "a b c d a b c\nsame line\nsame line\n # $$ <x>"), (21, "p q p q p q p")]
    got = quality_rules.quality_rules(odd(spark, rows)).collect()
    assert len(got) == len(rows)
    by = {r["doc_id"]: r for r in got}
    for i, text in rows:
        n, chars, symbols, dup, rep = rule_counts(text)
        r = by[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"]) == (n, chars, symbols, dup)
        if rep is not None:
            assert r["n_repeat_words"] == rep
        assert r["base_failed"] == (n < 50 or 100 * r["n_repeat_words"] > 50 * n)
        assert not (r["base_failed"] and r["kept"])
    assert quality_rules.quality_rules(odd(spark, [])).count() == 0


def test_rule_model_recovers_planted_accuracies():
    rng = np.random.default_rng(0)
    truth = rng.random(4000) < 0.8
    votes = [tuple(int(v) for v in np.where(rng.random(5) < 0.2, 0, np.where(rng.random(5) < 0.9, 1, -1) * (1 if t else -1))) for t in truth]
    counts = {}
    for v in votes:
        counts[v] = counts.get(v, 0) + 1
    model = quality_rules.estimate(list(counts.items()), 5)
    assert abs(model.prior - 0.8) < 0.05
    assert all(0.85 < a < 0.95 for a in model.accuracies())


def test_language_model_matches_brute_force(spark, sf):
    import collections
    import math

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    trie = lm_trie.build(docs)
    got = {r["doc_id"]: r for r in lm_trie.score(docs, trie).collect()}
    text = {r["doc_id"]: [*words("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in r["text"])), None] for r in docs.collect()}
    c1 = collections.Counter(w for x in text.values() for w in x)
    n, v = sum(c1.values()), len(c1)
    c2 = collections.Counter((a, b) for x in text.values() for a, b in zip(["<s>", *x], x))
    c3 = collections.Counter(t for x in text.values() for t in zip(["<s>", *x], x, x[1:]))
    ctx = {**c1, "<s>": len(text)}
    d = trie.discount
    l2, l3 = collections.Counter(), collections.Counter()
    for (a, _), c in c2.items():
        l2[a] += (c - d) / ctx[a]
    for (a, b, _), c in c3.items():
        l3[a, b] += (c - d) / c2[a, b]
    assert (trie.n_tokens, trie.n_types, trie.n_pairs) == (n, v, len(c2))
    # probabilities and weights as they are kept: 255 steps over eight decades
    kept = lambda x: 10 ** (-8 * round(min(8.0, -math.log10(max(x, 1e-12))) / 8 * 254) / 254)
    rest = lambda x: kept(min(max(1 - x, 1e-7), 1.0))
    for i, x in list(text.items())[:60]:
        base = own = 0.0
        for j, w in enumerate(x):
            p1 = (c1[w] + 0.5) / (n + 0.5 * (v + 1))
            u = x[j - 1] if j else "<s>"
            p = (kept((c2[u, w] - d) / ctx[u]) if (u, w) in c2 else 0) + rest(l2[u]) * p1
            if j:
                t = x[j - 2] if j > 1 else "<s>"
                if (t, u) in c2:
                    p = (kept((c3[t, u, w] - d) / c2[t, u]) if (t, u, w) in c3 else 0) + rest(l3[t, u]) * p
            base += math.log10(p1)
            own += math.log10(min(p, 1.0))
        assert got[i]["base_score"] == pytest.approx(base, abs=1e-6)
        # a value on the edge of two steps may fall on either
        assert got[i]["score"] == pytest.approx(own, abs=0.04 + 1e-9 * len(x))
    assert lm_trie.score(odd(spark), trie).count() == len(ODD)
    empty = lm_trie.build(docs.limit(0))
    assert all(np.isfinite(r["score"]) for r in lm_trie.score(odd(spark), empty).collect())


def test_trie_of_many_shards_has_few_files(spark, monkeypatch):
    rng = np.random.default_rng(3)
    docs = spark.createDataFrame([(i, " ".join(f"w{k}" for k in rng.integers(0, 3000, 120))) for i in range(400)], "doc_id long, text string")
    got = []
    for shards in (64, 2048):
        monkeypatch.setattr(lm_trie.R, "shard_count", lambda *_, shards=shards, **__: shards)
        trie = lm_trie.build(docs)
        names = os.listdir(trie.path.removeprefix("file:").replace("//", "", 1))
        # a block asks every file of a level: at 2,048 shards (6 GB) no more than 128
        assert 0 < sum(x.startswith("2-") for x in names) <= max(16, shards // 16) and 0 < sum(x.startswith("3-") for x in names) <= max(16, shards // 16)
        got.append(sorted((r["doc_id"], round(r["score"], 9)) for r in lm_trie.score(docs, trie).collect()))
    assert got[0] == got[1]


def test_elias_fano_in_chunks_has_no_memory_of_its_own():
    v = np.sort(np.random.default_rng(5).integers(0, 1 << 40, 5000))
    whole = elias_fano.EliasFano.arrays_of(v)
    parts = elias_fano.EliasFano.arrays_from(iter([v[:1], v[1:1], v[1:700], v[700:]]), len(v), int(v[-1]))
    assert all((a == b).all() for a, b in zip(whole, parts, strict=True))
    e = elias_fano.EliasFano(parts)
    assert (e.access(np.arange(len(v))) == v).all() and all(any(x is a for a in parts) for x in (e.words, e.ones, e.zeros))



def test_language_model_pairs_beyond_32_bits():
    i, j = np.array([1 << 40, 5, 1 << 40, 5, 7]), np.array([3, 9, 3, 8, 0])
    a, b, which = lm_trie._distinct_pairs(i, j)
    assert list(zip(a.tolist(), b.tolist())) == [(5, 8), (5, 9), (7, 0), (1 << 40, 3)] and which.tolist() == [3, 1, 3, 0, 2]


def test_language_model_query_keeps_what_is_seen_once(spark, sf, monkeypatch):
    from termgrain.llm import queries

    tries = []
    score = lm_trie.score
    monkeypatch.setattr(lm_trie, "score", lambda docs, trie: tries.append(trie) or score(docs, trie))
    got = queries.op2_lm_scoring(spark, sf).collect()
    pairs = set()
    for r in spark.read.parquet(f"{sf}/documents.parquet").where(~byte_cnn.in_fold(F.col("doc_id"), 5, 1)).collect():
        x = [*words("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in r["text"] or "")), None]
        pairs |= set(zip(["<s>", *x], x))
    assert all(np.isfinite(r["score"]) for r in got) and tries[0].n_pairs == len(pairs)


def test_byte_cnn_learns_and_reads_whole_texts(spark):
    clean = [f"plain words number {i} and more of the same".encode() for i in range(120)]
    junk = [f"WORDS!! LIKE!! THESE!! {i}!!".encode() for i in range(120)]
    model = byte_cnn.train(clean + junk, [1] * 120 + [0] * 120, rounds=8)
    rows = [(1, "calm words and plain text of a page"), (2, "SHOUT!! SHOUT!! AGAIN!!"), (3, "plain words and text " * 300 + "SHOUT!! MORE!! " * 900)]
    got = {r["doc_id"]: r["score"] for r in byte_cnn.score(odd(spark, rows), model).collect()}
    assert got[1] > 0.5 > got[2]
    assert got[3] < got[1]  # the end of a long text counts
    assert all(0 <= r["score"] <= 1 for r in byte_cnn.score(odd(spark), model).collect())
    kept = byte_cnn.keep_clean(odd(spark, rows), model)
    assert kept.columns == odd(spark, rows).columns and 1 in {r["doc_id"] for r in kept.collect()}
    assert byte_cnn.train([], []).tables is None


def brute_fingerprint(text):
    import xxhash

    w = [x.lower() if x.isascii() else "".join(c.lower() if c.isascii() else c for c in x) for x in words(text)]
    if not w:
        return 0
    sh = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_byte_cnn_score_equals_the_formula(spark):
    rng = np.random.default_rng(3)
    f = 3
    model = byte_cnn.ByteCnn(rng.normal(0, 1, (4, 256, f)).astype(np.float32), rng.normal(0, 1, f).astype(np.float32), rng.normal(0, 0.2, (2, f)), 0.1)
    rows = [(1, ""), (2, "ab"), (3, "words of a text " * 30), (4, None), (5, "é東 x" * 90), (6, "z" * 256)]
    got = {r["doc_id"]: r["score"] for r in byte_cnn.score(odd(spark, rows), model).collect()}
    for i, t in rows:
        raw = (t or "").encode()
        halves = max(-(-(len(raw) + 3) // 128), 2)
        padded = raw + bytes(halves * 128 + 4 - len(raw))
        response = [[model.bias[k] + sum(model.tables[j, padded[at + j], k] for j in range(4)) for k in range(f)] for at in range(halves * 128 - 3)]
        chunks = [[max(0.0, max(response[at][k] for at in range(c * 128, min(c * 128 + 256, len(response))))) for k in range(f)] for c in range(halves - 1)]
        z = 0.1 + sum(model.out[0, k] * np.mean([c[k] for c in chunks]) + model.out[1, k] * max(c[k] for c in chunks) for k in range(f))
        assert got[i] == pytest.approx(1 / (1 + np.exp(-z)), abs=1e-4)


def test_quality_posterior_equals_bayes(spark):
    rows = [(1, "the of and to in is that " * 20), (2, "# $ % & " * 30), (3, "SHOUT LOUD WORDS EVER " * 20), (4, "plain words and the text of a page " * 9)]
    judged = quality_rules.judge(odd(spark, rows)).collect()
    patterns = {}
    for r in judged:
        patterns[tuple(r["votes"])] = patterns.get(tuple(r["votes"]), 0) + 1
    model = quality_rules.estimate(list(patterns.items()), len(quality_rules.rules()))
    for r in judged:
        clean, junk = model.prior, 1 - model.prior
        for k, v in enumerate(r["votes"]):
            clean, junk = clean * model.clean[k][v + 1], junk * model.junk[k][v + 1]
        assert r["posterior"] == pytest.approx(clean / (clean + junk), abs=2e-6)


def test_simhash_fingerprints(spark):
    got = {r["doc_id"]: r["fp"] & (2**64 - 1) for r in simhash.fingerprints(odd(spark)).collect()}
    assert got == {i: brute_fingerprint(t) for i, t in ODD}


def test_simhash_components_match_brute_force(spark):
    rng = np.random.default_rng(3)
    base = [int(x) for x in rng.integers(0, 2**63, 40)]
    fps = []
    for b in base:
        x = b
        for _ in range(12):  # chains of one- and two-bit steps
            for bit in rng.integers(0, 64, int(rng.integers(1, 4))):
                x ^= 1 << int(bit)
            fps.append(x)
    fps = sorted(set(fps))
    signed = [x - 2**64 if x >= 2**63 else x for x in fps]
    from termgrain.llm.components import components

    classes = spark.createDataFrame([(s, i) for i, s in enumerate(signed)], "fp long, id long")
    roots = {r["node"]: r["root"] for r in components(simhash.links(classes)).collect()}
    parent = list(range(len(fps)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    assert [roots.get(i, i) for i in range(len(fps))] == [root(i) for i in range(len(fps))]


def brute_components(rows):
    fps = [brute_fingerprint(t) for _, t in rows]
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return fps, [root(i) for i in range(len(rows))]


def test_simhash_query_matches_brute_force(spark, sf):
    rows = [*ODD, (None, "no id here"), (None, None)] + [(r["doc_id"] + 100, r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    rows += [(900_000 + i, "the same text of many rows") for i in range(400)]  # a hot fingerprint
    fps, root = brute_components(rows)
    least = {}
    for (i, _), r in zip(rows, root):
        least[r] = min(x for x in (least.get(r), i) if x is not None) if (least.get(r), i) != (None, None) else None
    want = sorted(((i is None, i or 0), f, least[r] or 0) for (i, _), f, r in zip(rows, fps, root))
    got = sorted(((r["doc_id"] is None, r["doc_id"] or 0), r["fp"] & (2**64 - 1), r["component_id"] or 0) for r in simhash.near_duplicates(odd(spark, rows)).collect())
    assert got == want
    kept = simhash.keep_one(odd(spark, rows)).collect()
    assert len(kept) == len(set(root))
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in kept) == sorted((x is None, x or 0) for x in least.values())


def test_simhash_keep_one_judges_rows(spark):
    a, b, c = ("first text with some words of its own %s" % x * 20 for x in ("alpha", "beta", "gamma"))
    rows = [(1, a), (1, b), (None, a), (None, c), (None, "another text without an id " * 9), (2, b)]
    got = sorted((r["doc_id"] or 0, r["text"]) for r in simhash.keep_one(odd(spark, rows)).collect())
    _, root = brute_components(rows)
    assert len(set(root)) == len(got) and (1, a) in got and (1, b) in got


def test_simhash_keep_one_with_odd_rows(spark):
    kept = simhash.keep_one(odd(spark))
    assert kept.columns == odd(spark).columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert ids.count(7) <= 1 and 1 in ids and 2 not in ids and 3 not in ids
    assert simhash.keep_one(odd(spark, [])).count() == 0


def test_token_counts(spark, sf):
    from tokenizers import Tokenizer

    special = [(30, "a<|endoftext|>b <|endoftext|> c"), (31, "it's we'll x  y   z\n\n\n q"), (32, "don't 12 34 a1b2 _ __ -- x")]
    docs = [*ODD, *special] + [(r["doc_id"] + 100, r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    lib = Tokenizer.from_file(token_counts.vocabulary_path(token_counts.FILE))
    got = sorted((r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.token_counts(odd(spark, docs)).collect())
    want = []
    for _, t in docs:
        n = len(lib.encode(t or "", add_special_tokens=False))
        want.append((len((t or "").encode()), n, n > 1024))
    assert got == sorted(want)


def test_byte_bpe_equals_the_library(spark, sf):
    import base64

    from termgrain import _tokenizer_assets
    import tiktoken

    path, pattern = bpe.default_paths()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = [*ODD, (31, "it's we'll x  y   z\n\n\n q"), (32, "don't 12 34 a1b2 'S ''s \r\n\t")] + [(r["doc_id"] + 100, r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = sorted((r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in bpe.round_trip(odd(spark, docs)).collect())
    want = []
    for _, t in docs:
        ids = lib.encode_ordinary(t or "")
        want.append((len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want)
    coded = bpe.encode(odd(spark))
    assert all(r["round_trip"] for r in coded.collect())
    assert {bytes(r["bytes"]) for r in bpe.decode(coded).collect()} == {(t or "").encode() for _, t in ODD}


def test_byte_bpe_of_long_words_equals_the_library(spark):
    import base64

    from termgrain import _tokenizer_assets
    import tiktoken

    path, _ = bpe.default_paths()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = np.random.default_rng(6)
    letters = lambda n, of="abcdefghijklmnopqrstuvwxyz": "".join(rng.choice(list(of), n))
    tokens = [t.decode() for t in ranks if t.isalpha() and t.isascii()]
    texts = [letters(int(n)) for n in rng.integers(60, 400, 80)] + [letters(int(n), "abn") for n in rng.integers(60, 400, 80)]
    texts += ["".join(tokens[i] for i in rng.integers(0, len(tokens), 60)) for _ in range(80)]
    texts += ["".join(chr(x) for x in rng.integers(0x4E00, 0x5E00, 120)) for _ in range(20)] + ["=" * 300, "a" * 999, "ab" * 300, letters(20_000)]
    texts += ["a'b 'll x's'' ('s ''ll it'S a''t 1's2 '3 -'d", "x \u00a0y\u3000z \x1c a", "a,b;c1d2,,3 4.5e6 (a)-[b] a\tb\n\n c  d"]
    texts += ["".join(rng.choice(list("ab1'., \n\tsé東"), 60)) for _ in range(400)]
    began = time.time()
    got = {r["doc_id"]: r for r in bpe.round_trip(odd(spark, [*enumerate(texts), (10_000, "z" * 1_000_000)])).collect()}
    assert time.time() - began < 120
    for i, t in enumerate(texts):
        ids = lib.encode_ordinary(t)
        assert (got[i]["n_tokens"], got[i]["ids_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()), t
        assert got[i]["decoded_sha256"] == hashlib.sha256(t.encode()).hexdigest()
    assert got[10_000]["decoded_sha256"] == hashlib.sha256(b"z" * 1_000_000).hexdigest()


def test_equal_hashes_of_other_bytes_stay_apart(monkeypatch):
    data = np.frombuffer(b"aabbccaabb", dtype=np.uint8)
    starts = np.arange(0, 10, 2)
    monkeypatch.setattr(kernel, "span_hashes", lambda *_: np.zeros(5, dtype=np.uint64))
    first, which = kernel.distinct_spans(data, starts, starts + 2)
    assert first.tolist() == [0, 1, 2] and which.tolist() == [0, 1, 2, 0, 1]


def brute_removed(rows):
    seen, out = set(), {}
    for i, t in sorted(rows, key=lambda r: r[0]):
        w = words(t)
        gone = [False] * len(w)
        for a in range(len(w) - 19):
            k = tuple(w[a : a + 20])
            if k in seen:
                gone[a : a + 20] = [True] * 20
            seen.add(k)
        out[i] = [x for x, g in zip(w, gone) if not g]
    return out


def passages():
    rng = np.random.default_rng(5)
    make = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 500, n))
    shared = [make(n) for n in (19, 20, 21, 60, 200)]
    rows = [(i, f"{make(30)} {shared[i % 5]} {make(10)}") for i in range(40)]
    return [*rows, (90, "tick " * 90), (91, "tick tock " * 50), (92, None), (93, ""), (94, rows[3][1])]


def test_substring_dedup(spark):
    rows = passages()
    want = brute_removed(rows)
    for r in substring.kept_digests(odd(spark, rows)).collect():
        assert r["kept_sha256"] == hashlib.sha256(" ".join(want[r["doc_id"]]).encode()).hexdigest()
    out = substring.without_repeats(odd(spark, rows))
    assert out.columns == odd(spark, rows).columns
    assert all(words(r["text"]) == want[r["doc_id"]] for r in out.collect())
    assert substring.kept_digests(odd(spark)).count() == len(ODD)
    assert substring.kept_digests(odd(spark, [])).count() == 0


def test_substring_index_by_batches(spark):
    rows = [r for r in passages() if r[1]]
    early, late = [r for r in rows if r[0] < 30], [r for r in rows if r[0] >= 30]
    whole = {r["gone_id"]: bytes(r["ranges"]) for r in substring.new_index(spark).add(odd(spark, rows)).collect()}
    index = substring.new_index(spark)
    first = {r["gone_id"]: bytes(r["ranges"]) for r in index.add(odd(spark, early)).collect()}
    index.compact(spark)
    second = {r["gone_id"]: bytes(r["ranges"]) for r in index.add(odd(spark, late), history=odd(spark, early)).collect()}
    assert {**first, **second} == whole
    assert len(index.runs) == 2
    index.compact(spark)
    assert len(index.runs) == 1


def test_substring_index_keeps_all_owners_of_a_representative(spark):
    rng = np.random.default_rng(8)
    make = lambda n: " ".join(f"v{x}" for x in rng.integers(0, 100_000, n))
    # all 60 share a gram of eight words and differ around it; each window of 20 stands once in the early batch
    gram = make(8)
    early = [(i, f"{make(12)} {gram} {make(12)}") for i in range(60)]
    late = [(100 + i, " ".join(t.split()[k : k + 20])) for i, t in early for k in (6 + i % 7,)]
    whole = {r["gone_id"]: bytes(r["ranges"]) for r in substring.new_index(spark).add(odd(spark, early + late)).collect()}
    assert set(whole) == {i for i, _ in late}
    for compacted in (False, True):
        index = substring.new_index(spark)
        index.add(odd(spark, early[:30])).collect()
        index.add(odd(spark, early[30:]), history=odd(spark, early[:30])).collect()
        if compacted:
            index.compact(spark)
        got = {r["gone_id"]: bytes(r["ranges"]) for r in index.add(odd(spark, late), history=odd(spark, early)).collect()}
        assert got == whole
    with pytest.raises(ValueError):
        index.add(odd(spark, late))


def test_substring_batches_lose_nothing_where_windows_share_a_run_of_words(spark):
    rng = np.random.default_rng(12)
    make = lambda n: " ".join(f"u{x}" for x in rng.integers(0, 10_000, n))
    rows = []
    for k in range(80):
        run, left = make(8), make(6)
        rows += [(4 * k, f"{left} {run} {make(6)}"), (4 * k + 1, f"{make(6)} {run} {make(6)}")]
    rows += [(1000 + i, f"{make(2)} {t} {make(2)}") for i, t in rows if i % 4 == 1]
    want = {i: hashlib.sha256(" ".join(w).encode()).hexdigest() for i, w in brute_removed(rows).items()}
    for batches in (1, 2, 5):
        got = {r["doc_id"]: r for r in substring.kept_digests(odd(spark, rows), batches).collect()}
        assert {i: r["kept_sha256"] for i, r in got.items()} == want
        assert all(got[i]["n_removed"] == (20 if i >= 1000 else 0) for i in got)


def test_substring_words_decide_where_hashes_agree(spark, monkeypatch):
    # as if all window hashes were equal: the words must still keep apart what differs
    rows = [(i, t) for i, t in passages() if t and i < 12]
    want = brute_removed(rows)
    index = substring.new_index(spark, 256)
    found = index.find(odd(spark, rows))
    removals = index.removals([found], odd(spark, rows))
    raw = [t.encode() for _, t in rows]
    data, offsets = np.frombuffer(b"".join(raw), dtype=np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])])
    ids = np.array([i for i, _ in rows])
    right = [substring.kept_words(x, r)[0] for x, r in zip(raw, removals.of(ids, data, offsets), strict=True)]
    assert [[w.decode() for w in x] for x in right] == [want[i] for i, _ in rows]
    # segments that name a place with other words remove only whole windows that are the same
    monkeypatch.setattr(substring.Removals, "_earlier", lambda self, spans, begin, end, split: [[b"never"] * (end - begin)])
    assert not any(removals.of(ids, data, offsets))


def test_license_rules(spark):
    rows = [
        (1, "Licensed under the Apache License, Version 2.0. MIT License! SPDX-License-Identifier: GPL-3.0-only"),
        (2, "GNU General Public License v3 and again the General Public License"),
        (3, "permission is hereby granted, free of charge, to any person obtaining a copy"),
        (4, "mit-license " * 3),
        (5, "nothing of the kind"),
    ]
    got = {r["doc_id"]: r for r in licenses.license_scan(odd(spark, rows)).collect()}
    assert len(licenses.rules()) >= 300
    assert got[1]["base_labels"] == "apache,mit" and set(got[1]["labels"].split(",")) == {"apache", "apache-2.0", "mit", "gpl-3.0"} and got[1]["score"] == 1.0
    assert [d["label"] for d in got[2]["detections"]] == ["gpl-3.0", "gpl"] and got[2]["n_base"] == 2
    assert got[3]["labels"] == "mit" and got[3]["base_labels"] == ""
    assert (got[4]["n_base"], got[4]["first_word"], got[4]["last_word"]) == (3, 0, 4)
    assert got[5]["score"] == 0 and got[5]["labels"] == ""
    assert licenses.license_scan(odd(spark)).count() == len(ODD)


def test_license_scan_of_very_many_detections(spark):
    text = "mit license and general public license v3, all rights reserved. " * 12_000
    began = time.time()
    got = licenses.license_scan(odd(spark, [(1, text), (2, "mit license")])).where("doc_id = 1").first()
    assert got["n_base"] == 24_000 and len(got["detections"]) == 36_000
    assert set(got["labels"].split(",")) == {"mit", "gpl", "gpl-3.0", "all-rights-reserved"}
    assert time.time() - began < 60


def test_license_rules_read_wrapped_texts_and_creative_commons(spark):
    rows = [
        (1, "released under CC BY-SA 4.0"),
        (2, "Creative Commons Attribution 4.0 International"),
        (3, "cc0 or Creative Commons Zero"),
        (4, " * Unless required by applicable law or agreed to in writing, software\n * distributed under the License is distributed on an \"AS IS\" BASIS,\n * WITHOUT WARRANTIES"),
        (5, "# This is the GNU General Public\n# License, version\n# 3"),
        (6, "// Permission is\n// hereby granted, free of charge, to any\n// person obtaining a copy"),
        (7, "in the public\ndomain"),
        (8, "the GNU General Public License\n\n3. Conveying"),
        (9, "All rights\r\n\treserved"),
        (10, "Apache License\n2.0"),
    ]
    got = {r["doc_id"]: set(r["labels"].split(",")) for r in licenses.license_scan(odd(spark, rows)).collect()}
    assert got[1] == {"cc-by-sa-4.0"} and got[2] == {"cc-by-4.0"} and got[3] == {"cc0-1.0"}
    assert "apache-2.0" in got[4] and "gpl-3.0" in got[5] and "mit" in got[6] and got[7] == {"public-domain"}
    assert got[8] == {"gpl"} and got[9] == {"all-rights-reserved"} and "apache-2.0" in got[10]
    for rule in licenses.rules():
        assert any(x in rule.keyword for x in licenses.STEMS)


def test_decontamination_meets_changed_values(spark):
    items = spark.createDataFrame([(1, "so Alice has 12 apples and gives 5 apples to Bob then how many apples does Alice have"), (2, None), (3, ""), (4, "tiny item")], "item_id long, text string")
    rows = [
        (1, "Intro. so Carol has 30 apples and gives 7 apples to Dave then how many apples does Carol have left over"),
        (2, "so Carol has 30 apples and gives 7 apples to Dave then how many apples does Erin have"),
        (3, "completely different words that never stand in any of these items at all"),
        (4, None),
        (5, "a tiny item, here"),
        (None, "so Carol has 30 apples and gives 7 apples to Dave then how many apples does Carol have"),
    ]
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(odd(spark, rows), items).collect()}
    assert got == {(1, 1), (5, 4)}
    kept = decontam.without_leaks(odd(spark, rows), items)
    assert {r["doc_id"] for r in kept.collect()} == {2, 3, 4, None} and kept.columns == odd(spark, rows).columns
    assert decontam.leaks(odd(spark, rows), items.limit(0)).count() == 0
    assert decontam.leaks(odd(spark, []), items).count() == 0


def test_decontamination_meets_verbatim_leaks(spark):
    long = " ".join(f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(59))
    items = spark.createDataFrame([(1, "12 kg 30 kg Alice 7 km Bob 44 55 66 77 Carol"), (2, long), (3, "- ? - ?")], "item_id long, text string")
    some = " ".join(long.split()[20:45])
    rows = [
        (1, "so it says: 12 kg 30 kg Alice 7 km Bob 44 55 66 77 Carol, and so on"),
        (2, "13 kg 31 kg Dave 8 km Erin 45 56 67 78 Frank"),
        (3, f"before {some} after"),
        (4, f"before {' '.join(some.split()[:15])} after"),
        (None, f"no id, {long} at all"),
        (None, "no id and no leak - ? - ?"),
        (5, "the other text of five"),
        (5, long),
    ]
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(odd(spark, rows), items, null_ids=True).collect()}
    assert got == {(1, 1), (3, 2), (None, 2), (5, 2)}
    kept = decontam.without_leaks(odd(spark, rows), items, null_ids=True)
    assert sorted(r["text"] for r in kept.collect()) == sorted(rows[i][1] for i in (1, 3, 5, 6)) and kept.columns == odd(spark, rows).columns


def test_decontamination_matches_brute_force(spark, sf, monkeypatch):
    """Items without names, numbers or units: windows are equal or not, word by word."""
    rng = np.random.default_rng(9)
    bank = [f"term{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(60)]
    pick = lambda n: [bank[i] for i in rng.integers(0, len(bank), n)]
    items = {i: pick(int(n)) for i, n in enumerate([8, 9, 12, 20, 30, 45, 60, 3, 5, 30])}
    items[9] = items[4][:15] + pick(15)  # shares windows with another item
    rows = []
    for k in range(160):
        own = items[k % 10]
        a = int(rng.integers(0, len(own) // 2))
        b = int(rng.integers(a, len(own))) + 1
        rows.append((k, " ".join([*pick(12), *own[a:b], *pick(9)])))
    rows += [(500, None), (501, ""), (502, " ".join(items[6])), (502, " ".join(pick(30))), (503, " ".join([*items[5][:20], "x", *items[5][20:]]))]
    want = set()
    for i, t in rows:
        words_ = (t or "").split()
        for item, own in items.items():
            width = min(8, len(own))
            places = {a: tuple(own[a : a + width]) for a in range(len(own) - width + 1)}
            at = {}
            for p in range(len(words_) - width + 1):
                at.setdefault(tuple(words_[p : p + width]), []).append(p)
            met = {w for w in places.values() if w in at}
            runs = {}
            for a, w in places.items():
                for p in at.get(w, []):
                    runs.setdefault(p - a, set()).add(a)
            longest = max((len([x for x in range(a, a + len(s) + 1) if set(range(a, x + 1)) <= s]) for s in runs.values() for a in s), default=0)
            if len(met) / len(set(places.values())) >= 0.5 or (longest and longest + width - 1 >= 20):
                want.add((i, item))
    benchmark = spark.createDataFrame([(i, " ".join(w)) for i, w in items.items()], "item_id long, text string")
    assert 10 < len(want) < 160
    for literal, broadcast in ((20_000, 50_000), (3, 0)):  # small benchmarks, and the ways for big ones
        monkeypatch.setattr(decontam, "LITERAL_TOKENS", literal)
        monkeypatch.setattr(decontam, "BROADCAST_WINDOWS", broadcast)
        assert {(r["doc_id"], r["item_id"]) for r in decontam.leaks(odd(spark, rows), benchmark).collect()} == want


def test_toxicity_interactions_beat_single_terms(spark):
    rng = np.random.default_rng(2)
    neutral = [f"word{i}" for i in range(50)]

    def doc(*extra):
        return " ".join([*rng.choice(neutral, 12), *extra])

    texts = [doc("insult", "group") for _ in range(150)] + [doc("insult") for _ in range(150)] + [doc("group") for _ in range(150)] + [doc() for _ in range(150)]
    labels = [1] * 150 + [0] * 450
    rows = []
    for t in texts:
        raw = np.frombuffer(t.encode(), dtype=np.uint8)
        rows.append(np.unique(toxicity.terms(raw, np.array([0, len(raw)]))[1]))
    model = toxicity.train(rows, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(odd(spark, [(1, "an insult at a Group here"), (2, "an insult only"), (3, "a group only")]), model).collect()}
    assert got[1] > 0.5 > max(got[2], got[3])
    assert all(0 <= r["score"] <= 1 for r in toxicity.score(odd(spark), model).collect())
    assert toxicity.train([], []).slot is None


def _term_rows(texts):
    rows = []
    for t in texts:
        raw = np.frombuffer(t.encode(), dtype=np.uint8)
        rows.append(np.unique(toxicity.terms(raw, np.array([0, len(raw)]))[1]))
    return rows


def test_toxicity_learns_pairs_of_terms_that_are_neutral_alone(spark):
    rng = np.random.default_rng(2)
    plain = [f"word{i}" for i in range(300)]
    doc = lambda *extra: " ".join([*rng.choice(plain, 20), *extra])
    # a quarter of all documents is toxic, and a quarter of those with either term
    texts = [doc("insult", "group") for _ in range(100)] + [doc("insult") for _ in range(300)] + [doc("group") for _ in range(300)] + [doc("slur") for _ in range(150)] + [doc() for _ in range(150)]
    model = toxicity.train(_term_rows(texts), [1] * 100 + [0] * 600 + [1] * 150 + [0] * 150)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(odd(spark, [(1, "an insult at a Group here"), (2, "an insult only"), (3, "a group only"), (4, "a slur"), (5, "nothing")]), model).collect()}
    assert min(got[1], got[4]) > 0.5 > max(got[2], got[3], got[5])


def test_toxicity_score_equals_the_formula(spark):
    rng = np.random.default_rng(4)
    texts = [t or "" for _, t in ODD] + ["Zebra zebra lions", "an insult at a Group here"]
    known = np.unique(np.concatenate(_term_rows(texts)))[::2]
    slot = np.zeros(toxicity.BUCKETS, dtype=np.int32)
    slot[known] = np.arange(1, len(known) + 1)
    model = toxicity.Machine(0.3, slot, rng.normal(0, 1, len(known)), rng.normal(0, 1, (len(known), 3)))
    got = sorted(r["score"] for r in toxicity.score(odd(spark, list(enumerate(texts))), model).collect())
    want = []
    for buckets in _term_rows(texts):
        own = [int(slot[b]) - 1 for b in buckets if slot[b]]
        z = 0.3 + sum(model.linear[i] for i in own) + sum(float(model.factors[i] @ model.factors[j]) for i in own for j in own if i < j)
        want.append(1 / (1 + np.exp(-np.clip(z, -30, 30))))
    assert got == pytest.approx(sorted(want), abs=1e-9)


def test_held_out_accuracy(spark):
    from termgrain.llm import queries

    sf = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    for query, name, least in ((queries.op3_quality_classifier, "quality", 0.95), (queries.op10_toxicity, "toxic", 0.9)):
        rows = [r for r in query(spark, sf).collect() if r["held_out"] and r["doc_id"] in labels]
        assert sum(r["predicted"] == labels[r["doc_id"]][name] for r in rows) / len(rows) >= least


def test_pipeline_keeps_columns_and_clean_documents(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = corpus_pipeline.run(spark, sf).collect()
    assert 0 < len(out) <= docs.count() and all(r["round_trip"] for r in out)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "near_duplicates", "substring_dedup", "benchmark_decontamination", "byte_bpe"]


def test_op_queries_against_sql(spark, sf):
    from oracle import connect, same

    from termgrain.llm import queries

    for name, sql in queries.ORACLES.items():
        same(spark, connect(sf), queries.QUERIES[name], sql, sf)

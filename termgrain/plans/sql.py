"""SQL fragments from which the equivalents of the term queries are put together."""

from __future__ import annotations

from ..functions.text import ADJECTIVE_ENDINGS, STOP_WORDS

_STOP = " or ".join(f"(lang = '{code}' and t in ({', '.join(repr(w) for w in words)}))" for code, words in STOP_WORDS.items())
_ADJ = " or ".join(f"(lang = '{code}' and ({' or '.join(f't like {chr(39)}%{e}{chr(39)}' for e in ends)}))" for code, ends in ADJECTIVE_ENDINGS.items())
LETTER = f"case when {_STOP} then 'S' when length(t) < 5 then 'X' when {_ADJ} then 'J' else 'N' end"

SENTENCE = r"""sentence as (
  select doc_id * 2147483648 + ord - 1 as sent_id, doc_id, ord - 1 as ordinal, lang, raw
  from documents, unnest(string_split_regex(coalesce(text, ''), '[.!?\n]+')) with ordinality as t(raw, ord)
)"""
TOKS = r"""toks as (
  select sent_id, doc_id, ordinal, lang, list_filter(string_split_regex(lower(raw), '[^\p{L}]+'), lambda x: x <> '') as tokens from sentence
)"""
TAGGED = f"""tagged as (
  select sent_id, doc_id, lang, tokens, array_to_string(list_transform(tokens, lambda t: {LETTER}), '') as tags from toks where len(tokens) > 0
)"""


def win(pattern: str = "^[JN]+N$", name: str = "win") -> str:
    return f"""{name} as (
  select sent_id, doc_id, lang, i - 1 as start, n, array_to_string(tokens[i:i + n - 1], ' ') as term_key
  from tagged, unnest(range(1, len(tokens) + 1)) as a(i), unnest(range(2, 7)) as b(n)
  where i + n - 1 <= len(tokens) and regexp_matches(substring(tags, i, n), '{pattern}')
)"""


MAXIMAL = """maximal as (
  select sent_id, doc_id, lang, b as start, n, array_to_string(tokens[b + 1:b + n], ' ') as term_key
  from (
    select sent_id, doc_id, lang, tokens, length(runs[k]) as n,
           (list_sum(list_transform(gaps[1:k], lambda x: length(x))) + coalesce(list_sum(list_transform(runs[1:k - 1], lambda x: length(x))), 0))::bigint as b
    from (select *, regexp_extract_all(tags, '[JN]*N') as runs, string_split_regex(tags, '[JN]*N') as gaps from tagged), unnest(range(1, len(runs) + 1)) as t(k)
  ) where n between 2 and 6
)"""


def types(source: str = "win") -> str:
    return f"types as (select lang, term_key, n, count(*) as f from {source} group by all)"


NEST = """nest as (
  select s.lang, s.inner_key, s.outer_key, s.f_outer
  from (select distinct lang, term_key as outer_key, f as f_outer, array_to_string(w[i:i + m - 1], ' ') as inner_key
        from (select *, string_split(term_key, ' ') as w from types where n > 2), unnest(range(1, n)) as a(i), unnest(range(2, n)) as b(m)
        where i + m - 1 <= n) s
  where (s.lang, s.inner_key) in (select (lang, term_key) from types)
)"""
HOOD = """hood as (
  select t.lang, t.term_key, t.n, t.f, coalesce(k, 0) as nested_in, coalesce(s, 0)::bigint as f_nested,
         round(log2(t.n) * (t.f - case when k > 0 then s / k else 0 end), 6) as score
  from types t left join (select lang, inner_key, count(*) as k, sum(f_outer) as s from nest group by all) x on x.lang = t.lang and x.inner_key = t.term_key
)"""
RANKED = "ranked as (select *, row_number() over (partition by lang order by score desc, term_key) as rank from hood)"

PROSE = ",\n".join((SENTENCE, TOKS, TAGGED))
TERMS = ",\n".join((PROSE, win(), types(), NEST, HOOD))

#: Order corpus: source tokens of every order, with break tokens, and the target side of the twin rules.
ORDER_SRC = """order_row as (
  select l_orderkey as sent_id, l_linenumber, l_partkey, split_part(p_name, ' ', 1) as a, split_part(p_name, ' ', 2) as b, lower(l_linestatus) as brk
  from lineitem join part on p_partkey = l_partkey
), order_src as (
  select sent_id, flatten(list(case when l_linenumber % 2 = 1 then [a, b, brk] else [a, b] end order by l_linenumber, l_partkey, brk)) as src,
         string_agg(case when l_linenumber % 2 = 1 then 'JNX' else 'JN' end, '' order by l_linenumber, l_partkey, brk) as tags,
         flatten(list(case when l_linenumber % 2 = 1 then [b, a, brk] else [b, a] end order by l_linenumber, l_partkey, brk)) as swapped
  from order_row group by sent_id
)"""
H = "('0x' || substring(md5({0}), 1, 8))::bigint"


def twin(source: str, out: str, tokens: str = "swapped", keep: str = "") -> str:
    """The target tokens of every sentence: roles by hash, long tokens cut, some neighbours merged."""
    h = H.format("w")
    return f"""{out}_word as (
  select sent_id, k, w, {h} as h from {source}, unnest({tokens}) with ordinality as t(w, k)
), {out}_role as (
  select sent_id, k, h, case when h % 10 <= 6 then translate(w, 'aeiou', 'áéíóú') when h % 10 <= 8 then 'ŵ' || reverse(w) else translate(w, 'aeiou', 'áéíóú') || 'ø' end as r, length(w) as len from {out}_word
), {out}_part as (
  select sent_id, row_number() over (partition by sent_id order by k, half) - 1 as j, p, {H.format('p')} as hp
  from (select sent_id, k, half, case when half = 1 and cut then substring(r, 1, length(r) // 2) when half = 1 then r else substring(r, length(r) // 2 + 1) end as p
        from (select *, len >= 8 and (h // 10) % 3 = 0 as cut from {out}_role), unnest([1, 2]) as t(half) where half = 1 or cut)
), {out}_pair as (
  select sent_id, j // 2 as q, list(p order by j) as ps, sum(hp) as hs, count(*) as m from {out}_part group by all
), {out} as (
  select sent_id, flatten(list(case when m = 2 and hs % 11 = 0 then [array_to_string(ps, '')] else ps end order by q)) as tgt from {out}_pair group by sent_id
)"""


ORDER = ORDER_SRC + ",\n" + twin("order_src", "order_tgt")

"""Queries of re-tokenisation, alignment, filters, conversion and their measures, on the order corpus."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import measures as M
from ..operators import pairfilter as P
from ..operators import retoken as R
from ..operators import sampling_align as A
from ..operators import termhood as H
from ..operators import twin as W
from ..operators.vectors import letters
from ..sources.store import dropped, materialize, written
from ..sources.tables import load
from . import sql as S
from .term_queries import PROSE_BITEXT, TRUTH, _docs, _order, _tagged, order_tagged

QUERIES: dict = {}
ORACLES: dict = {}
TERMS = 64
#: Best terms of either side of the prose corpus.
PROSE_TERMS = 400
SEED = "7"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _top(source: str, k: int, name: str, types: str = "types", nest: str = "nest", hood: str = "hood") -> str:
    """The k best terms of a tagged relation, under names of their own."""
    parts = ", ".join((S.win(), S.types(), S.NEST, S.HOOD))
    return f"{name} as (with tagged as (select * from {source}), {parts} select term_key, score from (select *, row_number() over (order by score desc, term_key) as r from hood) where r <= {k})"


def _retok_sql(source: str, tokens: str, terms: str, out: str) -> str:
    """Leftmost-longest joins as a fold over the sorted spans."""
    return f"""{out}_span as (
  select sent_id, list({{'start': i - 1, 'n': n}} order by i, n desc) as spans
  from {source}, unnest(range(1, len({tokens}) + 1)) as a(i), unnest(range(2, 7)) as b(n)
  where i + n - 1 <= len({tokens}) and array_to_string({tokens}[i:i + n - 1], ' ') in (select term_key from {terms})
  group by sent_id
), {out}_chosen as (
  select sent_id, list_reduce(list_transform(spans, lambda s: [s]), lambda acc, s: case when s[1].start >= acc[len(acc)].start + acc[len(acc)].n then list_concat(acc, s) else acc end) as chosen from {out}_span
), {out} as (
  select sent_id, case when chosen is null then {tokens} else list_transform(
      list_filter(range(len({tokens})), lambda i: len(list_filter(chosen, lambda c: i > c.start and i < c.start + c.n)) = 0),
      lambda i: array_to_string({tokens}[i + 1:i + coalesce(list_filter(chosen, lambda c: c.start = i)[1].n, 1)], '__')) end as {tokens}
  from {source} left join {out}_chosen using (sent_id)
)"""


ORDER_TAGS = "src_tagged as (select sent_id, sent_id as doc_id, 'src' as lang, src as tokens, tags from order_src), tgt_tagged as (select sent_id, sent_id as doc_id, 'tgt' as lang, tgt as tokens, array_to_string(list_transform(tgt, lambda t: case when length(t) <= 2 then 'X' else 'N' end), '') as tags from order_tgt)"
RETOK = ",\n".join((S.ORDER, ORDER_TAGS, _top("src_tagged", TERMS, "src_terms"), _top("tgt_tagged", TERMS, "tgt_terms"), _retok_sql("order_src", "src", "src_terms", "rsrc"), _retok_sql("order_tgt", "tgt", "tgt_terms", "rtgt")))


def order_terms(spark, d, k: int = TERMS, corpus=None):
    """The k best terms of either side of the order corpus."""
    corpus = _order(spark, d) if corpus is None else corpus
    src = corpus.select(F.lit("src").alias("lang"), F.col("src").alias("tokens"), "tags")
    tgt = corpus.select(F.lit("tgt").alias("lang"), F.col("tgt").alias("tokens"), _long_words(3).alias("tags"))
    best = lambda tagged: H.top_terms(H.window_types(tagged), k).select("term_key", "score")
    return best(src), best(tgt)


def _long_words(least: int):
    """Tags of a target side: words of at least so many letters are nouns."""

    @F.arrow_udf("string")
    def tags(tokens):
        return letters(tokens, pa.nulls(len(tokens), pa.string()), lambda w, _: "X" if w is not None and len(w) < least else "N")

    return tags("tgt")


def retok(spark, d):
    """The order corpus with the best terms of either side joined; read again by every later step."""

    def make():
        corpus = written(_order(spark, d))  # three passes follow
        return R.retokenize_both(corpus.select("sent_id", "src", "tgt"), *order_terms(spark, d, corpus=corpus))

    return shared(spark, d, "order retok", make, written)


_MONO_TERMS = f"mono_terms as (with {S.win()}, {S.types()}, {S.NEST}, {S.HOOD}, {S.RANKED} select distinct term_key from ranked where rank <= 500)"


@query("q_retok_mono", f"with {S.PROSE}, {_MONO_TERMS}, {_retok_sql('tagged', 'tokens', 'mono_terms', 'rmono')} select sent_id, array_to_string(tokens, ' ') as tokens from rmono")
def q_retok_mono(spark, d):
    tagged = written(_tagged(spark, d))
    terms = H.ranked(H.termhood(written(H.window_types(tagged)))).where("rank <= 500").select("term_key").distinct()
    return R.retokenize(tagged.select("sent_id", "tokens"), terms).select("sent_id", F.array_join("tokens", " ").alias("tokens"))


@query("q_retok_balanced", f"with {RETOK} select sent_id, array_to_string(src, ' ') as src, array_to_string(tgt, ' ') as tgt from rsrc join rtgt using (sent_id)")
def q_retok_balanced(spark, d):
    return retok(spark, d).select("sent_id", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"))


@query("q_marker_stats", f"with {RETOK}, t as (select unnest(src) as t from rsrc) select len(string_split(t, '__'))::bigint as n_words, count(*) as tokens, count(distinct t) as types from t group by 1")
def q_marker_stats(spark, d):
    toks = retok(spark, d).select(F.explode("src").alias("t"))
    return toks.groupBy(T.n_words(F.col("t")).cast("long").alias("n_words")).agg(F.count("*").alias("tokens"), F.count_distinct("t").alias("types"))


@query("q_retok_effect", f"with {RETOK}, t as (select unnest(src) as t from rsrc) select (select sum(len(src)) from order_src)::bigint as before, (select sum(len(src)) from rsrc)::bigint as after, count(*) as joined, count(distinct t) as terms from t where contains(t, '__')")
def q_retok_effect(spark, d):
    return R.effect(_order(spark, d), retok(spark, d), "src")


@query("q_roundtrip", f"with {RETOK} select s.sent_id from order_src s join rsrc r using (sent_id) where array_to_string(s.src, ' ') <> replace(array_to_string(r.src, ' '), '__', ' ')")
def q_roundtrip(spark, d):
    plain = _order(spark, d).select("sent_id", F.col("src").alias("plain"))
    return plain.join(retok(spark, d), "sent_id").where(~F.col("plain").eqNullSafe(R.unmarked(F.col("src")))).select("sent_id")


def _cumulative_sql(n: str, last: str = str(A.LARGEST)) -> str:
    """Cumulative weights of the sizes up to ``last``; the caller's relation ``n_sent`` has the number of sentences."""
    return f"""weight as (
  select k, -1 / (k * ln(1 - k / s)) as w from (select count(*) as s from {n}), unnest(range(1, {last} + 1)) as t(k) where k <= s - 1
), cum as (
  select k, round(sum(w) over (order by k) / sum(w) over (), 12) as c from weight
), plan as (
  select d as draw, least(1 + (select count(*) from cum where c < u), (select max(k) from cum)) as size
  from (select d, {S.H.format(f"'{SEED}|' || d || '|size'")} / 4294967296.0::double as u
        from (select unnest(range((select greatest(1, ceil({A.PER_SENTENCE} * (select count(*) from {n}) / (1 + sum(1 - c)))::bigint) from cum))) as d))
)"""


DENSE = f"dense as (select *, row_number() over (order by {S.H.format('sent_id::varchar')} % {A.BUCKETS}, sent_id) - 1 as idx from rsrc join rtgt using (sent_id))"
MEMBERS = f"""{_cumulative_sql('dense')}, member as (
  select distinct draw, {S.H.format(f"'{SEED}|' || draw || '|' || slot")} % (select count(*) from dense) as idx from plan, unnest(range(1, size + 1)) as t(slot)
)"""


def _groups_sql(member: str, corpus: str) -> str:
    return f"""tok as (
  select distinct draw, 's' as side, unnest(src) as token, idx from {member} join {corpus} using (idx)
  union all select distinct draw, 't', unnest(tgt), idx from {member} join {corpus} using (idx)
), signed as (select draw, side, token, list(idx order by idx) as sig from tok group by all
), grp as (
  select draw, sig, list(token order by token) filter (where side = 's') as src, list(token order by token) filter (where side = 't') as tgt
  from signed group by draw, sig having count(*) filter (where side = 's') > 0 and count(*) filter (where side = 't') > 0
), counts as (select src[1] as src, tgt[1] as tgt, sum(len(sig))::bigint as c from grp where len(src) = 1 and len(tgt) = 1 group by all)"""


PROBS = """probs as (
  select src, tgt, c, sum(c) over (partition by src)::bigint as c_s, sum(c) over (partition by tgt)::bigint as c_t,
         round(c / sum(c) over (partition by src), 6) as p_ts, round(c / sum(c) over (partition by tgt), 6) as p_st from counts
)"""
ALIGN = ",\n".join((RETOK, DENSE, MEMBERS, _groups_sql("member", "dense"), PROBS))
PROSE_EN = f"""{PROSE_BITEXT}, en_src as (select sent_id, swapped as src, array_to_string(list_transform(swapped, lambda t: {S.LETTER}), '') as tags from prose_src where lang = 'en'
), en_tgt as (select sent_id, tgt from prose_tgt semi join en_src using (sent_id)),
src_tagged as (select sent_id, sent_id as doc_id, 'src' as lang, src as tokens, tags from en_src),
tgt_tagged as (select sent_id, sent_id as doc_id, 'tgt' as lang, tgt as tokens, array_to_string(list_transform(tgt, lambda t: case when length(t) < 5 then 'X' else 'N' end), '') as tags from en_tgt)"""
PROSE_RETOK = ",\n".join((PROSE_EN, _top("src_tagged", PROSE_TERMS, "src_terms"), _top("tgt_tagged", PROSE_TERMS, "tgt_terms"), _retok_sql("en_src", "src", "src_terms", "rsrc"), _retok_sql("en_tgt", "tgt", "tgt_terms", "rtgt")))
PROSE_ALIGN = ",\n".join((PROSE_RETOK, DENSE, MEMBERS, _groups_sql("member", "dense"), PROBS))
_ROLE = f"case when {S.H.format('w')} % 10 <= 6 then translate(w, 'aeiou', 'áéíóú') when {S.H.format('w')} % 10 <= 8 then 'ŵ' || reverse(w) else translate(w, 'aeiou', 'áéíóú') || 'ø' end"
_RIGHT = f"replace(tgt, '__', '') = array_to_string(list_transform(string_split(src, '__'), lambda w: {_ROLE}), '')"


def _plan(spark, d):
    n = _order(spark, d).count()
    return A.draw_plan(spark, n, A.draws_for(n), SEED), n


def counts(spark, d):
    return A.align(retok(spark, d), seed=SEED)


#: Tables that many queries share, by application, folder and name: written once and read again.
_SHARED: dict = {}


def shared(spark, d, name, make, store=materialize):
    key = spark.sparkContext.applicationId, d, name
    if key not in _SHARED:
        _SHARED[key] = store(make())
    return _SHARED[key]


def probs(spark, d):
    return shared(spark, d, "order probs", lambda: A.translation_probs(counts(spark, d)))


def prose(spark, d):
    """The English prose corpus: (sent_id, src, tgt, tags)."""
    return W.prose_bitext(_docs(spark, d).where("lang = 'en'")).select("sent_id", "src", "tgt", "tags")


def prose_retok(spark, d, corpus=None):
    """The prose corpus with the best terms of either side joined."""
    corpus = written(prose(spark, d)) if corpus is None else corpus  # three passes follow
    src = corpus.select(F.lit("src").alias("lang"), F.col("src").alias("tokens"), "tags")
    tgt = corpus.select(F.lit("tgt").alias("lang"), F.col("tgt").alias("tokens"), _long_words(5).alias("tags"))
    best = lambda tagged: H.top_terms(H.window_types(tagged), PROSE_TERMS).select("term_key", "score")
    return R.retokenize_both(corpus.select("sent_id", "src", "tgt"), best(src), best(tgt))


def prose_probs(spark, d):
    return shared(spark, d, "prose probs", lambda: A.translation_probs(A.align(prose_retok(spark, d), seed=SEED)))


@query("q_draw_plan", f"with {S.ORDER_SRC}, {_cumulative_sql('order_src', 's - 1')} select draw, size from plan")
def q_draw_plan(spark, d):
    """Draws of every size up to all sentences but one; the queries that draw have sizes up to ``LARGEST``, as their SQL."""
    n = _order(spark, d).count()
    return A.draw_plan(spark, n, A.draws_for(n, largest=None), SEED, None)


@query("q_draw_members", f"with {S.ORDER_SRC}, dense as (select * from order_src), {MEMBERS} select draw, idx from member")
def q_draw_members(spark, d):
    plan, n = _plan(spark, d)
    return A.draw_members(plan, n, SEED)


@query("q_perfect_groups", f"with {ALIGN} select draw, array_to_string(src, ' ') as src, array_to_string(tgt, ' ') as tgt, len(sig)::bigint as size from grp")
def q_perfect_groups(spark, d):
    plan, n = _plan(spark, d)
    groups = A.perfect_groups(A.draw_members(plan, n, SEED), A.dense_ids(retok(spark, d)))
    return groups.select("draw", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"), "size")


@query("q_align_counts", f"with {ALIGN} select * from counts")
def q_align_counts(spark, d):
    return counts(spark, d)


@query("q_align_probs", f"with {ALIGN} select * from probs")
def q_align_probs(spark, d):
    return probs(spark, d)


@query("q_mwt_pairs", f"with {ALIGN} select src, tgt, p_ts, p_st from probs where contains(src, '__') and contains(tgt, '__')")
def q_mwt_pairs(spark, d):
    return P.both_marked(probs(spark, d)).select("src", "tgt", "p_ts", "p_st")


@query("q_align_full", f"with {RETOK}, dense as (select 0 as draw, sent_id as idx, src, tgt from rsrc join rtgt using (sent_id)), member as (select draw, idx from dense), corpus as (select idx, src, tgt from dense), {_groups_sql('member', 'corpus')} select * from counts")
def q_align_full(spark, d):
    return A.align_full(retok(spark, d))


@query("q_align_ngrams")
def q_align_ngrams(spark, d):
    return A.align(retok(spark, d), seed=SEED, max_tokens=3)


@query("q_dice_pairs", f"""with {RETOK}, s as (select distinct sent_id, unnest(src) as src from rsrc), t as (select distinct sent_id, unnest(tgt) as tgt from rtgt),
b as (select src, tgt, count(*) as k from s join t using (sent_id) group by all having count(*) >= 2)
select src, tgt, k as "both", round(2 * k / (n_s + n_t), 6) as score from b join (select src, count(*) as n_s from s group by src) using (src) join (select tgt, count(*) as n_t from t group by tgt) using (tgt)""")
def q_dice_pairs(spark, d):
    return A.dice(retok(spark, d))


_LEAST = "least(p_ts, p_st)"
_BOTH = "contains(src, '__') and contains(tgt, '__')"
_NS, _NT = "len(string_split(src, '__'))", "len(string_split(tgt, '__'))"
_RATIO = f"greatest({_NS}, {_NT}) / least({_NS}, {_NT})"
_BARE = "replace(tgt, '__', '')"
_IDEO = P.TWIN_SCRIPTS["ideograph"]
_AB = f"{_RATIO} <= 2.0 and not regexp_matches({_BARE}, 'ø')"
_MAP = P.charmap()


def _sweep_sql(source: str) -> str:
    return f"select (k / 10)::decimal(2, 1) as p, (select count(*) from {source} where least(floor({_LEAST} * 10 + 1e-9), 9) >= k) as n from unnest(range(10)) as t(k)"


A_SQL = f"a as (select * from probs where {_BOTH})"
AB_SQL = f"{A_SQL}, ab as (select * from a where {_AB})"
C_SQL = f"c as (select src, tgt, translate(tgt, '{_MAP[0]}', '{_MAP[1]}') as converted from probs where (contains(src, '__') or contains(tgt, '__')) and regexp_matches({_BARE}, '^[{_IDEO}]+$') and replace(translate(tgt, '{_MAP[0]}', '{_MAP[1]}'), '__', '') = replace(src, '__', ''))"


@query("q_pairs_p06", f"with {ALIGN} select src, tgt, p_ts, p_st from probs where {_BOTH} and {_LEAST} >= 0.6")
def q_pairs_p06(spark, d):
    return P.filter_a(probs(spark, d), 0.6).select("src", "tgt", "p_ts", "p_st")


@query("q_sweep_a", f"with {ALIGN}, {A_SQL} {_sweep_sql('a')}")
def q_sweep_a(spark, d):
    return P.sweep(P.both_marked(probs(spark, d)))


@query("q_sweep_ab", f"with {ALIGN}, {AB_SQL} {_sweep_sql('ab')}")
def q_sweep_ab(spark, d):
    return P.sweep(P.filter_b(P.both_marked(probs(spark, d))))


@query("q_ratio_sweep", f"with {ALIGN}, {A_SQL} select r, count(*) filter (where {_LEAST} >= 0.6 and {_RATIO} <= r) as pairs, count(*) filter (where {_LEAST} >= 0.6 and {_RATIO} <= r and (src, tgt) in (select (src_term, tgt_term) from (with {TRUTH} select src_term, tgt_term from truth))) as correct from a, (values (1.0), (1.5), (2.0), (2.5)) t(r) group by r")
def q_ratio_sweep(spark, d):
    grid = spark.createDataFrame([(r,) for r in P.RATIOS], "r double")
    truth = W.truth_terms(load(spark, d, "part")).select(F.col("src_term").alias("src"), F.col("tgt_term").alias("tgt"), F.lit(True).alias("correct"))
    pairs = P.filter_a(probs(spark, d), 0.6).withColumn("ratio", P.ratio_expr()).join(truth, ["src", "tgt"], "left")
    at = F.broadcast(grid).join(pairs, F.col("ratio") <= F.col("r"), "left")
    return at.groupBy(F.col("r").cast("decimal(2,1)").alias("r")).agg(F.count("src").alias("pairs"), F.count("correct").alias("correct"))


@query("q_component_filter", f"with {PROSE_ALIGN}, {A_SQL} select regexp_matches({_BARE}, 'ø') as native, count(*) as n from a group by 1")
def q_component_filter(spark, d):
    return P.both_marked(prose_probs(spark, d)).groupBy(P.has_native().alias("native")).agg(F.count("*").alias("n"))


_CLASS = f"""case when regexp_matches({_BARE}, '^[{_IDEO}]+$') then 'ideograph' when regexp_matches({_BARE}, 'ŵ') and not regexp_matches({_BARE}, 'ø') then 'loan'
 when regexp_matches({_BARE}, '[{_IDEO}]') and regexp_matches({_BARE}, 'ø') and not regexp_matches({_BARE}, 'ŵ') then 'ideograph+native'
 when regexp_matches({_BARE}, '[{_IDEO}]') and regexp_matches({_BARE}, 'ø') and regexp_matches({_BARE}, 'ŵ') then 'ideograph+native+loan' else 'other' end"""


@query("q_script_dist", f"with {PROSE_ALIGN}, {A_SQL} select {_CLASS} as class, count(*) as n, round(count(*) / sum(count(*)) over (), 6) as share from a group by 1")
def q_script_dist(spark, d):
    return P.script_distribution(P.both_marked(prose_probs(spark, d)))


@query("q_reject_reasons", f"""with {PROSE_ALIGN} select src, tgt, array_to_string(list_filter([case when not ({_BOTH}) then 'not multi-word' end, case when {_LEAST} < 0.6 then 'below threshold' end,
 case when {_RATIO} > 2.0 then 'length ratio' end, case when regexp_matches({_BARE}, 'ø') then 'native script' end], lambda x: x is not null), ',') as reasons from probs""")
def q_reject_reasons(spark, d):
    return P.reject_reasons(prose_probs(spark, d))


@query("q_either_mwt", f"with {PROSE_ALIGN} select src, tgt, c from probs where contains(src, '__') or contains(tgt, '__')")
def q_either_mwt(spark, d):
    return P.either_marked(prose_probs(spark, d)).select("src", "tgt", "c")


@query("q_all_shared", f"with {PROSE_ALIGN} select src, tgt from probs where (contains(src, '__') or contains(tgt, '__')) and regexp_matches({_BARE}, '^[{_IDEO}]+$')")
def q_all_shared(spark, d):
    return P.all_shared(P.either_marked(prose_probs(spark, d))).select("src", "tgt")


_ORIGINS = ", ".join(f"({o}, '{a}', '{b}')" for o, (frm, to) in P.CHARMAP.items() for a, b in zip(frm, to, strict=True))


_MAPPED = f"(select from_ch, to_ch, origin from (select *, row_number() over (partition by from_ch order by origin) as r from (values {_ORIGINS}) t(origin, from_ch, to_ch)) where r = 1)"


@query("q_charmap", f"with met as (select c as from_ch, count(*) as n from documents, unnest(string_split(lower(text), '')) as t(c) group by c) select from_ch, to_ch, origin, coalesce(n, 0)::bigint as n from {_MAPPED} left join met using (from_ch)")
def q_charmap(spark, d):
    """The map by first origin, with how often the documents hold each of its characters."""
    rows = spark.createDataFrame([(o, a, b) for o, (frm, to) in P.CHARMAP.items() for a, b in zip(frm, to, strict=True)], "origin int, from_ch string, to_ch string")
    mapped = rows.groupBy("from_ch").agg(F.min_by(F.struct("to_ch", "origin"), "origin").alias("m")).select("from_ch", "m.to_ch", "m.origin")
    only = F.regexp_replace(F.lower("text"), f"[^{P.charmap()[0]}]", "")
    met = load(spark, d, "documents").select(F.explode(F.split(only, "")).alias("from_ch")).where("from_ch <> ''").groupBy("from_ch").agg(F.count("*").alias("n"))
    return mapped.join(met, "from_ch", "left").select("from_ch", "to_ch", "origin", F.coalesce("n", F.lit(0)).alias("n"))


@query("q_convert", f"with {S.ORDER_SRC}, {S.twin('order_src', 'order_tgt')} select distinct t as tgt, translate(t, '{_MAP[0]}', '{_MAP[1]}') as converted from (select unnest(tgt) as t from order_tgt)")
def q_convert(spark, d):
    return _order(spark, d).select(F.explode("tgt").alias("tgt")).distinct().select("tgt", P.convert(F.col("tgt")).alias("converted"))


@query("q_triples", f"with {PROSE_ALIGN} select src, tgt, translate(tgt, '{_MAP[0]}', '{_MAP[1]}') as converted from probs where (contains(src, '__') or contains(tgt, '__')) and regexp_matches({_BARE}, '^[{_IDEO}]+$')")
def q_triples(spark, d):
    return P.triples(P.all_shared(P.either_marked(prose_probs(spark, d))))


@query("q_conversion_pairs", f"with {PROSE_ALIGN}, {C_SQL} select * from c")
def q_conversion_pairs(spark, d):
    return P.conversion_pairs(prose_probs(spark, d))


def _same(origins) -> str:
    frm, to = P.charmap(origins)
    return f"replace({f'translate(tgt, {chr(39)}{frm}{chr(39)}, {chr(39)}{to}{chr(39)})' if frm else 'tgt'}, '__', '') = replace(src, '__', '')"


@query("q_conversion_origin", f"with {PROSE_ALIGN}, o as (select src, tgt, case when {_same(())} then 0 when {_same((1,))} then 1 when {_same((1, 2))} then 2 when {_same((1, 2, 3))} then 3 end as origin from probs where contains(src, '__') or contains(tgt, '__')) select * from o where origin is not null")
def q_conversion_origin(spark, d):
    return P.conversion_origin(prose_probs(spark, d))


@query("q_conversion_yield", f"with {PROSE_ALIGN}, {C_SQL} select (select count(*) from probs) as alignments, (select count(*) from probs where contains(src, '__') or contains(tgt, '__')) as marked, (select count(*) from c) as kept")
def q_conversion_yield(spark, d):
    p = prose_probs(spark, d)
    return p.agg(F.count("*").alias("alignments"), F.count_if(T.is_marked(F.col("src")) | T.is_marked(F.col("tgt"))).alias("marked")).crossJoin(P.conversion_pairs(p).agg(F.count("*").alias("kept")))


@query("q_third_case", f"with {PROSE_ALIGN} select * from (select src, tgt, case when regexp_matches({_BARE}, 'ŵ') then 'loan' when regexp_matches({_BARE}, '^[{_IDEO}]+$') and translate({_BARE}, '{_MAP[0]}', '{_MAP[1]}') <> replace(src, '__', '') then 'unshared' end as kind from probs where contains(src, '__') or contains(tgt, '__')) where kind is not null")
def q_third_case(spark, d):
    return P.third_case(prose_probs(spark, d))


def _abc(spark, d):
    p = prose_probs(spark, d)
    return P.filter_b(P.both_marked(p)), P.conversion_pairs(p)


@query("q_sweep_abc", f"with {PROSE_ALIGN}, {AB_SQL}, {C_SQL} select (k / 10)::decimal(2, 1) as p, (select count(*) from (select src, tgt from ab where least(floor({_LEAST} * 10 + 1e-9), 9) >= k union select src, tgt from c)) as n from unnest(range(10)) as t(k)")
def q_sweep_abc(spark, d):
    # a pair of (c) counts at every threshold, others up to their own: one pass over the union
    ab, c = _abc(spark, d)
    level = ab.select("src", "tgt", F.least(F.floor(P.least_prob() * 10 + 1e-9), F.lit(9)).alias("b")).unionByName(c.select("src", "tgt", F.lit(9).cast("long").alias("b")))
    best = level.groupBy("src", "tgt").agg(F.max("b").alias("b"))
    grid = spark.range(10).select(F.col("id").alias("k"))
    return F.broadcast(grid).join(best, F.col("b") >= F.col("k"), "left").groupBy("k").agg(F.count("src").alias("n")).select((F.col("k") / 10).cast("decimal(2,1)").alias("p"), "n")


@query("q_added_by_c", f"with {PROSE_ALIGN}, {AB_SQL}, {C_SQL} select (k / 10)::decimal(2, 1) as p, (select count(*) from c left join (select src, tgt, least(floor({_LEAST} * 10 + 1e-9), 9) as b from ab) x using (src, tgt) where coalesce(b, -1) < k) as n from unnest(range(10)) as t(k)")
def q_added_by_c(spark, d):
    ab, c = _abc(spark, d)
    own = c.join(ab.select("src", "tgt", F.least(F.floor(P.least_prob() * 10 + 1e-9), F.lit(9)).alias("b")), ["src", "tgt"], "left")
    grid = spark.range(10).select(F.col("id").alias("k"))
    return F.broadcast(grid).join(own, F.coalesce("b", F.lit(-1)) < F.col("k"), "left").groupBy("k").agg(F.count("src").alias("n")).select((F.col("k") / 10).cast("decimal(2,1)").alias("p"), "n")


@query("q_combined", f"with {PROSE_ALIGN}, {AB_SQL}, {C_SQL} select src, tgt, bool_or(f) as by_filter, bool_or(not f) as by_conversion from (select src, tgt, true as f from ab where {_LEAST} >= 0.6 union all select src, tgt, false from c) group by all")
def q_combined(spark, d):
    p = prose_probs(spark, d)
    return P.combine(P.filter_b(P.filter_a(p, 0.6)), P.conversion_pairs(p))


PAIRS = f"{PROSE_ALIGN}, {AB_SQL}, {C_SQL}, pairs as (select src, tgt from ab where {_LEAST} >= 0.6 union select src, tgt from c)"


@query("q_retok_pairs")
def q_retok_pairs(spark, d):
    p = probs(spark, d)
    pairs = P.combine(P.filter_b(P.filter_a(p, 0.6)), P.conversion_pairs(p))
    out = R.retokenize_pairs(_order(spark, d).select("sent_id", "src", "tgt"), pairs)
    return out.select("sent_id", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"))


@query("q_sampled_precision", f"with {PAIRS}, {TRUTH}, s as (select src, tgt from pairs order by md5('{SEED}' || src || '|' || tgt), src, tgt limit 100) select count(*) as n, count(*) filter (where (src, tgt) in (select (src_term, tgt_term) from truth)) as correct from s")
def q_sampled_precision(spark, d):
    p = prose_probs(spark, d)
    pairs = P.combine(P.filter_b(P.filter_a(p, 0.6)), P.conversion_pairs(p)).select("src", "tgt")
    sample = pairs.orderBy(F.md5(F.concat(F.lit(SEED), "src", F.lit("|"), "tgt").cast("binary")), "src", "tgt").limit(100)
    truth = W.truth_terms(load(spark, d, "part")).select(F.col("src_term").alias("src"), F.col("tgt_term").alias("tgt"), F.lit(True).alias("correct"))
    return sample.join(truth, ["src", "tgt"], "left").agg(F.count("*").alias("n"), F.count("correct").alias("correct"))


@query("q_recall", f"with {PAIRS}, {TRUTH} select count(*) as truth, count(*) filter (where (src_term, tgt_term) in (select (src, tgt) from pairs)) as found from truth")
def q_recall(spark, d):
    p = prose_probs(spark, d)
    pairs = P.combine(P.filter_b(P.filter_a(p, 0.6)), P.conversion_pairs(p)).select(F.col("src").alias("src_term"), F.col("tgt").alias("tgt_term"), F.lit(True).alias("found"))
    return W.truth_terms(load(spark, d, "part")).join(pairs, ["src_term", "tgt_term"], "left").agg(F.count("*").alias("truth"), F.count("found").alias("found"))


_CONTROL = r"""control as (
  select u.conv_id * 1000 + u.turn as sent_id, list_filter(string_split_regex(lower(u.text), '[^\p{L}]+'), lambda x: x <> '') as src, list_filter(string_split_regex(lower(r.text), '[^\p{L}]+'), lambda x: x <> '') as tgt
  from conversations u join conversations r on r.conv_id = u.conv_id and r.turn = u.turn + 1 where u.role = 'user' and r.role = 'assistant')"""


@query("q_negative_control", f"with {_CONTROL}, dense as (select *, row_number() over (order by {S.H.format('sent_id::varchar')} % {A.BUCKETS}, sent_id) - 1 as idx from control), {MEMBERS}, {_groups_sql('member', 'dense')}, {PROBS} select count(*) as pairs, count(*) filter (where least(p_ts, p_st) >= 0.6 and c >= 20) as strong from probs")
def q_negative_control(spark, d):
    p = A.translation_probs(A.align(W.control_pairs(load(spark, d, "conversations")), seed=SEED))
    return p.agg(F.count("*").alias("pairs"), F.count_if((P.least_prob() >= 0.6) & (F.col("c") >= 20)).alias("strong"))


@query("q_corpus_stats", f"""with {S.ORDER}, l as (select sent_id, 'src' as side, len(src) as n from order_src union all select sent_id, 'tgt', len(tgt) from order_tgt)
select case when b < 98 then 'train' when b = 98 then 'tune' else 'test' end as split, side, count(*) as sentences, sum(n)::bigint as words, round(avg(n), 6) as mean, round(stddev_samp(n), 6) as sd
from (select *, {S.H.format("'split' || sent_id::varchar")} % 100 as b from l) group by all""")
def q_corpus_stats(spark, d):
    lengths = _order(spark, d).select("sent_id", F.explode(F.create_map(F.lit("src"), F.size("src"), F.lit("tgt"), F.size("tgt"))).alias("side", "n"))
    b = T.md5_number(F.concat(F.lit("split"), F.col("sent_id").cast("string"))) % 100
    split = F.when(b < 98, "train").when(b == 98, "tune").otherwise("test")
    return lengths.groupBy(split.alias("split"), "side").agg(F.count("*").alias("sentences"), F.sum("n").alias("words"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.stddev_samp("n"), 6).alias("sd"))


@query("q_prose_retok", f"with {PROSE_RETOK} select sent_id, array_to_string(src, ' ') as src, array_to_string(tgt, ' ') as tgt from rsrc join rtgt using (sent_id)")
def q_prose_retok(spark, d):
    return prose_retok(spark, d).select("sent_id", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"))


@query("q_prose_probs", f"with {PROSE_ALIGN} select src, tgt, c, p_ts, p_st from probs")
def q_prose_probs(spark, d):
    return prose_probs(spark, d).select("src", "tgt", "c", "p_ts", "p_st")


@query("q_prose_pairs_p06", f"with {PROSE_ALIGN} select src, tgt, p_ts, p_st, {_RIGHT} as is_right from probs where {_BOTH} and {_LEAST} >= 0.6")
def q_prose_pairs_p06(spark, d):
    return P.filter_a(prose_probs(spark, d), 0.6).select("src", "tgt", "p_ts", "p_st", W.is_right(F.col("src"), F.col("tgt")).alias("is_right"))


@query("q_prose_ratio_sweep", f"with {PROSE_ALIGN}, {A_SQL} select r, count(*) filter (where {_RATIO} <= r) as pairs, count(*) filter (where {_RATIO} <= r and {_RIGHT}) as correct from a, (values (1.0), (1.5), (2.0), (2.5)) t(r) where {_LEAST} >= 0.6 group by r")
def q_prose_ratio_sweep(spark, d):
    pairs = P.filter_a(prose_probs(spark, d), 0.6).select(P.ratio_expr().alias("ratio"), W.is_right(F.col("src"), F.col("tgt")).alias("good"))
    grid = spark.createDataFrame([(r,) for r in P.RATIOS], "r double")
    at = F.broadcast(grid).crossJoin(pairs)
    return at.groupBy(F.col("r").cast("decimal(2,1)").alias("r")).agg(F.count_if(F.col("ratio") <= F.col("r")).alias("pairs"), F.count_if((F.col("ratio") <= F.col("r")) & F.col("good")).alias("correct"))


_LEVEL = f"least(floor({_LEAST} * 10 + 1e-9), 9)"
_IN_C = f"(contains(src, '__') or contains(tgt, '__')) and regexp_matches({_BARE}, '^[{_IDEO}]+$') and translate({_BARE}, '{_MAP[0]}', '{_MAP[1]}') = replace(src, '__', '')"


@query("q_prose_sweep", f"""with {PROSE_ALIGN}, j as (select *, {_BOTH} as a, {_BOTH} and {_AB} as ab, {_IN_C} as c, {_LEVEL} as l, {_RIGHT} as good from probs)
select (k / 10)::decimal(2, 1) as p, count(*) filter (where a and l >= k) as n_a, count(*) filter (where a and l >= k and good) as right_a,
 count(*) filter (where ab and l >= k) as n_ab, count(*) filter (where ab and l >= k and good) as right_ab,
 count(*) filter (where c or (ab and l >= k)) as n_abc, count(*) filter (where (c or (ab and l >= k)) and good) as right_abc from j, unnest(range(10)) as t(k) group by k""".replace("*, contains", "src, tgt, contains"))
def q_prose_sweep(spark, d):
    """Numbers of pairs and of right ones, by threshold: alone, with the filters, and joined with conversion."""
    return P.judged_sweep(prose_probs(spark, d), W.is_right(F.col("src"), F.col("tgt")))


@query("q_prose_precision", f"with {PROSE_ALIGN}, {AB_SQL}, {C_SQL}, pairs as (select src, tgt from ab where {_LEAST} >= 0.6 union select src, tgt from c), s as (select src, tgt from pairs order by md5('{SEED}' || src || '|' || tgt), src, tgt limit 100), m as (select count(*)::double as n, count(*) filter (where {_RIGHT})::double as k from s) select n::bigint as n, k::bigint as correct, round((k / n + 3.8416 / (2 * n) - 1.96 * sqrt(k / n * (1 - k / n) / n + 3.8416 / (4 * n * n))) / (1 + 3.8416 / n), 6) as low, round((k / n + 3.8416 / (2 * n) + 1.96 * sqrt(k / n * (1 - k / n) / n + 3.8416 / (4 * n * n))) / (1 + 3.8416 / n), 6) as high from m")
def q_prose_precision(spark, d):
    """Precision of a hashed sample of 100 pairs at 0.6, with its Wilson interval."""
    p = prose_probs(spark, d)
    pairs = P.combine(P.filter_b(P.filter_a(p, 0.6)), P.conversion_pairs(p)).select("src", "tgt")
    sample = pairs.orderBy(F.md5(F.concat(F.lit(SEED), "src", F.lit("|"), "tgt").cast("binary")), "src", "tgt").limit(100)
    counted = sample.agg(F.count("*").alias("n"), F.count_if(W.is_right(F.col("src"), F.col("tgt"))).alias("correct"))
    low, high = M.wilson(F.col("correct"), F.col("n"))
    return counted.select("n", "correct", F.round(low, 6).alias("low"), F.round(high, 6).alias("high"))


@query("q_script_class", f"with {PROSE_EN}, t as (select distinct unnest(tgt) as tgt from en_tgt) select tgt, {_CLASS} as class from t")
def q_script_class(spark, d):
    return prose(spark, d).select(F.explode("tgt").alias("tgt")).distinct().select("tgt", T.script_class(F.col("tgt"), **P.TWIN_SCRIPTS).alias("class"))


_CELL = "case when {0} > 0 then {0} * ln({0} * n / ({1} * {2})) else 0 end"


@query("q_association", f"""with {RETOK}, s as (select distinct sent_id, unnest(src) as src from rsrc), t as (select distinct sent_id, unnest(tgt) as tgt from rtgt),
b as (select src, tgt, count(*)::double as k from s join t using (sent_id) group by all having count(*) >= 2),
x as (select b.*, n_s::double as x, n_t::double as y, (select count(*) from rsrc)::double as n from b join (select src, count(*) as n_s from s group by src) using (src) join (select tgt, count(*) as n_t from t group by tgt) using (tgt))
select src, tgt, k::bigint as "both", round(2 * k / (x + y), 6) as dice, round(log2(k * n / (x * y)), 6) as pmi,
 round(2 * ({_CELL.format('k', 'x', 'y')} + {_CELL.format('(x - k)', 'x', '(n - y)')} + {_CELL.format('(y - k)', '(n - x)', 'y')} + {_CELL.format('(n - x - y + k)', '(n - x)', '(n - y)')}), 4) as log_likelihood from x""")
def q_association(spark, d):
    return A.association(retok(spark, d))


@query("q_extract_exact", f"with {S.ORDER_SRC}, r as (select sent_id, row_number() over (order by md5('7' || sent_id::varchar), sent_id) as k from order_src) select sent_id, case when k <= 1000 then 'train' when k <= 1100 then 'tune' else 'test' end as split from r where k <= 1200")
def q_extract_exact(spark, d):
    return T.extract_exact(_order(spark, d), {"train": 1000, "tune": 100, "test": 100})


def _harmonized_sql() -> str:
    both = f"both_sides as (select sent_id, src, list_transform(tgt, lambda t: translate(t, '{_MAP[0]}', '{_MAP[1]}')) as conv from en_src join en_tgt using (sent_id))"
    sql = _retok_sql("both_sides", "src", "unused", "hsrc")
    return f"{both}, " + sql.replace("array_to_string(src[i:i + n - 1], ' ') in (select term_key from unused)", "list_contains(conv, array_to_string(src[i:i + n - 1], ''))")


@query("q_harmonize_source", f"with {PROSE_EN}, {_harmonized_sql()} select sent_id, array_to_string(src, ' ') as src from hsrc")
def q_harmonize_source(spark, d):
    return R.harmonize_source(prose(spark, d), P.convert).select("sent_id", F.array_join("src", " ").alias("src"))


@query("q_compare_aligners")
def q_compare_aligners(spark, d):
    """(method, pairs, right_pairs, seconds): marked pairs of the sampling aligner at 0.6, and those where the lexical EM
    aligner (three rounds) prefers each other's word in both directions."""
    import time

    from ..operators import lexical_em as E

    plain = written(prose(spark, d))
    corpus = written(prose_retok(spark, d, plain))
    dropped(spark, plain)
    right = W.is_right(F.col("src"), F.col("tgt"))
    rows = []

    def measured(method, make):
        began = time.time()
        pairs = make().agg(F.count("*").alias("n"), F.count_if(right).alias("k")).first()
        rows.append((method, pairs["n"], pairs["k"], round(time.time() - began, 2)))

    def em():
        best = lambda t, by, of: t.groupBy(by).agg(F.max_by(of, F.struct("t", of)).alias(of), F.max("t").alias("t"))
        listed = E.listed_words(corpus)
        likely = lambda bitext: E.lexical_em_columns(bitext, 3, 0.6, listed).where(F.col("src") != E.EMPTY)
        forward = best(likely(corpus), "src", "tgt")
        back = likely(corpus.select("sent_id", F.col("tgt").alias("src"), F.col("src").alias("tgt")))
        backward = best(back.select(F.col("tgt").alias("src"), F.col("src").alias("tgt"), "t"), "tgt", "src")
        return P.both_marked(forward.join(backward.select("src", "tgt"), ["src", "tgt"]))

    measured("sampling", lambda: P.filter_a(A.translation_probs(A.align(corpus, seed=SEED)), 0.6))
    measured("lexical EM", em)
    return spark.createDataFrame(rows, "method string, pairs long, right_pairs long, seconds double")

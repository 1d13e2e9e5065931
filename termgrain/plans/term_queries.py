"""Queries of corpus preparation and monolingual term extraction."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import termhood as H
from ..operators import twin as W
from ..sources.store import written
from ..sources.tables import load, page_text
from . import sql as S

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _docs(spark, d):
    return load(spark, d, "documents").select("doc_id", "text", "lang")


def _tagged(spark, d):
    return T.tagged_sentences(_docs(spark, d))


def _types(spark, d):
    return H.window_types(_tagged(spark, d))


def _order(spark, d):
    return W.order_bitext(load(spark, d, "lineitem"), load(spark, d, "part"))


def order_tagged(spark, d):
    return W.order_sources(load(spark, d, "lineitem"), load(spark, d, "part")).select("sent_id", F.col("sent_id").alias("doc_id"), F.lit("src").alias("lang"), F.col("src").alias("tokens"), "tags")


@query("q_sentences", f"with {S.SENTENCE} select lang, count(*) as n, sum(length(raw))::bigint as chars, max(ordinal) as last from sentence group by lang")
def q_sentences(spark, d):
    return T.sentences(_docs(spark, d)).groupBy("lang").agg(F.count("*").alias("n"), F.sum(F.length("raw")).alias("chars"), F.max("ordinal").alias("last"))


@query("q_tokens", f"with {S.SENTENCE}, {S.TOKS} select sent_id, len(tokens)::bigint as n, array_to_string(tokens, ' ') as tokens from toks where len(tokens) > 0")
def q_tokens(spark, d):
    toks = T.sentences(_docs(spark, d)).select("sent_id", T.tokenize(F.col("raw")).alias("t")).where(F.size("t") > 0)
    return toks.select("sent_id", F.size("t").cast("long").alias("n"), F.array_join("t", " ").alias("tokens"))


@query("q_tokens_whitespace", f"with {S.SENTENCE} select lang, sum(len(list_filter(string_split_regex(lower(raw), '\\s+'), lambda x: x <> '')))::bigint as n from sentence group by lang")
def q_tokens_whitespace(spark, d):
    return T.sentences(_docs(spark, d)).groupBy("lang").agg(F.sum(F.size(T.tokenize(F.col("raw"), "whitespace"))).alias("n"))


@query("q_tag_counts", f"with {S.PROSE} select lang, substring(tags, i, 1) as letter, count(*) as n from tagged, unnest(range(1, length(tags) + 1)) as t(i) group by all")
def q_tag_counts(spark, d):
    letters = _tagged(spark, d).select("lang", F.explode(F.split("tags", "")).alias("letter")).where("letter <> ''")
    return letters.groupBy("lang", "letter").agg(F.count("*").alias("n"))


_NAMES = ", ".join(f"('{k}', '{v}')" for k, v in T.TAG_NAMES.items())


_TAG_NAME = "case substring(tags, i, 1) when 'S' then 'DT' when 'J' then 'JJ' when 'N' then case when tokens[i] like '%ing' then 'VBG' when tokens[i] like '%s' then 'NNS' else 'NN' end else '??' end"


@query("q_tagmap", f"with {S.PROSE}, k as (select {_TAG_NAME} as tag from tagged, unnest(range(1, len(tokens) + 1)) as t(i)) select tag, coalesce(v, 'X') as letter, count(*) as n from k left join (values {_NAMES}) m(name, v) on name = tag group by 1, 2")
def q_tagmap(spark, d):
    """Tag names of the documents' tokens, with the letters that the map gives them; unknown names to X."""
    at = _tagged(spark, d).select(F.explode(F.arrays_zip("tokens", F.split("tags", "").alias("letters"))).alias("x")).where("x.tokens is not null")
    word, letter = F.col("x.tokens"), F.col("x.letters")
    noun = F.when(F.endswith(word, F.lit("ing")), "VBG").when(F.endswith(word, F.lit("s")), "NNS").otherwise("NN")
    tags = at.select(F.when(letter == "S", "DT").when(letter == "J", "JJ").when(letter == "N", noun).otherwise("??").alias("tag"))
    return tags.groupBy("tag").agg(F.count("*").alias("n")).select("tag", T.map_tags(F.array("tag")).alias("letter"), "n")


@query("q_stop_effect", f"with {S.PROSE}, {S.win()}, {S.win('^[JNS]+N$', 'loose')} select l.lang, with_stop, without_stop from (select lang, count(*) as with_stop from win group by lang) l join (select lang, count(*) as without_stop from loose group by lang) r using (lang)")
def q_stop_effect(spark, d):
    tagged = _tagged(spark, d)
    a = H.windows(tagged).groupBy("lang").agg(F.count("*").alias("with_stop"))
    return a.join(H.windows(tagged, "^[JNS]+N$").groupBy("lang").agg(F.count("*").alias("without_stop")), "lang")


_BUCKET = S.H.format("'split' || sent_id::varchar") + " % 100"


@query("q_split_sizes", f"with {S.SENTENCE}, b as (select lang, {_BUCKET} as b from sentence) select lang, case when b < 98 then 'train' when b = 98 then 'tune' else 'test' end as split, count(*) as n from b group by all")
def q_split_sizes(spark, d):
    b = T.md5_number(F.concat(F.lit("split"), F.col("sent_id").cast("string"))) % 100
    split = F.when(b < 98, "train").when(b == 98, "tune").otherwise("test")
    return T.sentences(_docs(spark, d)).select("lang", split.alias("split")).groupBy("lang", "split").agg(F.count("*").alias("n"))


@query("q_clean_pairs", f"with {S.ORDER} select count(*) as pairs, count(*) filter (where len(src) <= 20 and len(tgt) <= 20) as clean from order_src join order_tgt using (sent_id)")
def q_clean_pairs(spark, d):
    b = _order(spark, d)
    return b.agg(F.count("*").alias("pairs"), F.count_if((F.size("src") <= 20) & (F.size("tgt") <= 20)).alias("clean"))


@query("q_dedup", f"with {S.SENTENCE}, {S.TOKS} select lang, count(*) as n, count(distinct tokens) as kept from toks where len(tokens) >= 3 group by lang")
def q_dedup(spark, d):
    toks = T.sentences(_docs(spark, d)).select("sent_id", "lang", T.tokenize(F.col("raw")).alias("tokens")).where(F.size("tokens") >= 3)
    return toks.groupBy("lang", "tokens").agg(F.count("*").alias("c")).groupBy("lang").agg(F.sum("c").alias("n"), F.count("*").alias("kept"))


@query("q_order_bitext", f"with {S.ORDER} select sent_id, array_to_string(src, ' ') as src, array_to_string(tgt, ' ') as tgt, tags from order_src join order_tgt using (sent_id)")
def q_order_bitext(spark, d):
    return _order(spark, d).select("sent_id", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"), "tags")


PROSE_SRC = "prose_src as (select min(sent_id) as sent_id, lang, tokens as swapped from toks where len(tokens) between 3 and 80 group by lang, tokens)"
PROSE_BITEXT = f"{S.SENTENCE}, {S.TOKS}, {PROSE_SRC}, {S.twin('prose_src', 'prose_tgt')}"


@query("q_prose_bitext", f"with {PROSE_BITEXT} select sent_id, lang, array_to_string(swapped, ' ') as src, array_to_string(tgt, ' ') as tgt from prose_src join prose_tgt using (sent_id)")
def q_prose_bitext(spark, d):
    return W.prose_bitext(_docs(spark, d)).select("sent_id", "lang", F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"))


TRUTH = f"""truth_name as (select distinct p_name as sent_id, list_reverse(string_split(p_name, ' ')) as swapped from part), {S.twin('truth_name', 'truth_tgt')},
truth as (select replace(sent_id, ' ', '__') as src_term, array_to_string(tgt, '__') as tgt_term, 2::bigint as src_words, len(tgt)::bigint as tgt_words,
  list_bool_and(list_transform(swapped, lambda w: {S.H.format('w')} % 10 <= 6)) as shared from truth_name join truth_tgt using (sent_id))"""


@query("q_truth", f"with {TRUTH} select * from truth")
def q_truth(spark, d):
    return W.truth_terms(load(spark, d, "part"))


@query("q_granularity", f"with {S.ORDER} select count(*) as pairs, round(avg(len(src)), 6) as src_mean, round(avg(len(tgt)), 6) as tgt_mean, round(avg(len(src) / len(tgt)), 6) as ratio, count(*) filter (where len(src) <> len(tgt)) as unequal from order_src join order_tgt using (sent_id)")
def q_granularity(spark, d):
    s, t = F.size("src"), F.size("tgt")
    return _order(spark, d).agg(F.count("*").alias("pairs"), F.round(F.avg(s), 6).alias("src_mean"), F.round(F.avg(t), 6).alias("tgt_mean"), F.round(F.avg(s / t), 6).alias("ratio"), F.count_if(s != t).alias("unequal"))


@query("q_w_granularity_examples", f"with {TRUTH} select src_term, tgt_term, src_words, tgt_words from truth where src_words <> tgt_words")
def q_w_granularity_examples(spark, d):
    return W.truth_terms(load(spark, d, "part")).where("src_words <> tgt_words").select("src_term", "tgt_term", "src_words", "tgt_words")


@query("q_term_windows", f"with {S.PROSE}, {S.win()} select sent_id, start, n, term_key from win")
def q_term_windows(spark, d):
    return H.windows(_tagged(spark, d)).select("sent_id", "start", "n", "term_key")


@query("q_maximal_runs", f"with {S.PROSE}, {S.MAXIMAL} select sent_id, start, n, term_key from maximal")
def q_maximal_runs(spark, d):
    return H.maximal_windows(_tagged(spark, d)).select("sent_id", "start", "n", "term_key")


@query("q_noun_only_terms", f"with {S.PROSE}, {S.win('^N+N$')}, {S.types()} select lang, term_key, n, f from types")
def q_noun_only_terms(spark, d):
    return H.frequencies(H.windows(_tagged(spark, d), H.NOUNS_ONLY))


@query("q_term_freq", f"with {S.PROSE}, {S.win()}, {S.types()} select lang, term_key, n, f from types")
def q_term_freq(spark, d):
    return _types(spark, d)


@query("q_term_df", f"with {S.PROSE}, {S.win()} select lang, term_key, n, count(*) as f, count(distinct doc_id) as df from win group by all having count(*) >= 2")
def q_term_df(spark, d):
    return H.frequencies(H.windows(_tagged(spark, d)), 2, True)


@query("q_nesting", f"with {S.PROSE}, {S.win()}, {S.types()}, {S.NEST} select lang, inner_key, outer_key, f_outer from nest")
def q_nesting(spark, d):
    return H.nesting(_types(spark, d))


@query("q_termhood", f"with {S.TERMS} select * from hood")
def q_termhood(spark, d):
    return H.termhood(_types(spark, d))


@query("q_termhood_maximal", f"with {S.PROSE}, {S.MAXIMAL}, {S.types('maximal')}, {S.NEST}, {S.HOOD} select * from hood")
def q_termhood_maximal(spark, d):
    return H.termhood(H.frequencies(H.maximal_windows(_tagged(spark, d))))


def _accepted_sql(least: float) -> str:
    out = [f"with {S.PROSE}, {S.win()}, {S.types()}, {S.NEST}, done6 as (select lang, term_key, n, f, 0::bigint as nested_in, 0::bigint as f_nested, round(log2(n) * f, 6) as score from types where n = 6)"]
    for n in range(5, 1, -1):
        out.append(
            f"done{n} as (select t.lang, t.term_key, t.n, t.f, coalesce(k, 0) as nested_in, coalesce(s, 0)::bigint as f_nested, round(log2(t.n) * (t.f - case when k > 0 then s / k else 0 end), 6) as score"
            f" from types t left join (select x.lang, inner_key, count(*) as k, sum(f_outer) as s from nest x join done{n + 1} y on y.lang = x.lang and y.term_key = x.outer_key and y.score >= {least} group by all) z"
            f" on z.lang = t.lang and z.inner_key = t.term_key where t.n = {n} union all select * from done{n + 1})"
        )
    return ", ".join(out) + " select * from done2"


@query("q_termhood_accepted", _accepted_sql(4.0))
def q_termhood_accepted(spark, d):
    return H.termhood_accepted(_types(spark, d), 4.0)


@query("q_top_terms", f"with {S.TERMS}, {S.RANKED} select lang, rank, term_key, n, f, score from ranked where rank <= 100")
def q_top_terms(spark, d):
    return H.ranked(H.termhood(_types(spark, d))).where("rank <= 100").select("lang", "rank", "term_key", "n", "f", "score")


@query("q_rank_by_freq", f"with {S.PROSE}, {S.win()}, {S.types()} select lang, term_key, f, rank from (select *, row_number() over (partition by lang order by f desc, term_key) as rank from types) where rank <= 100")
def q_rank_by_freq(spark, d):
    return H.ranked(_types(spark, d), "f").where("rank <= 100").select("lang", "term_key", "f", "rank")


@query("q_balanced_terms", f"with {S.TERMS}, {S.RANKED} select lang, term_key, score, rank from ranked where rank <= (select min(c) from (select count(*) as c from hood group by lang))")
def q_balanced_terms(spark, d):
    return H.balanced_top(H.termhood(_types(spark, d))).select("lang", "term_key", "score", "rank")


@query("q_context_rank", f"""with {S.TERMS}, {S.RANKED},
side as (select w.lang, term_key, case when start > 0 then tokens[start] end as l, tokens[start + w.n + 1] as r from win w join tagged using (sent_id)),
cnt as (select lang, term_key, word, count(*) as c from (select lang, term_key, l as word from side where l is not null union all select lang, term_key, r from side where r is not null) group by all),
best as (select lang, term_key from ranked where rank <= 100),
wt as (select lang, word, count(*) / 100.0 as w from cnt semi join best using (lang, term_key) group by all),
ctx as (select lang, term_key, sum(c * w) as context from cnt join wt using (lang, word) group by all)
select h.lang, h.term_key, score, round(0.8 * score + (1 - 0.8) * coalesce(context, 0)::double, 6) as weighted from hood h left join ctx using (lang, term_key)""")
def q_context_rank(spark, d):
    tagged = written(_tagged(spark, d))  # three passes follow
    return H.context_weighted(written(H.termhood(written(H.window_types(tagged)))), tagged)


_ORDER_TAGGED = S.ORDER_SRC + ", tagged as (select sent_id, sent_id as doc_id, 'src' as lang, src as tokens, tags from order_src)"
ORDER_TERMS = f"{_ORDER_TAGGED}, {S.win()}, {S.types()}, {S.NEST}, {S.HOOD}"


@query("q_order_terms", f"with {ORDER_TERMS} select lang, term_key, n, f, nested_in, f_nested, score from hood")
def q_order_terms(spark, d):
    return H.termhood(H.window_types(order_tagged(spark, d)))


@query("q_term_counts", f"with {S.PROSE}, {S.win()}, {S.types()} select lang, count(*) as terms, sum(f)::bigint as occurrences, count(*) filter (where f = 1) as once from types group by lang")
def q_term_counts(spark, d):
    return _types(spark, d).groupBy("lang").agg(F.count("*").alias("terms"), F.sum("f").alias("occurrences"), F.count_if(F.col("f") == 1).alias("once"))


@query("q_mono_precision", f"with {ORDER_TERMS}, t as (select term_key, score, row_number() over (order by score desc, term_key) as rank, term_key in (select p_name from part) as correct from hood) select k, count(*) as items, count(*) filter (where correct) as right_items, round(count(*) filter (where correct) / count(*), 6) as precision from t, (values (16), (32), (64), (128), (256)) g(k) where rank <= k group by k")
def q_mono_precision(spark, d):
    terms = H.ranked(H.termhood(H.window_types(order_tagged(spark, d))))
    names = load(spark, d, "part").select(F.col("p_name").alias("term_key"), F.lit(True).alias("correct")).distinct()
    judged = terms.join(names, "term_key", "left").select("rank", F.coalesce("correct", F.lit(False)).alias("correct"))
    grid = spark.createDataFrame([(16,), (32,), (64,), (128,), (256,)], "k int")
    at = judged.where("rank <= 256").join(F.broadcast(grid), F.col("rank") <= F.col("k"))
    return at.groupBy("k").agg(F.count("*").alias("items"), F.count_if("correct").alias("right_items")).withColumn("precision", F.round(F.col("right_items") / F.col("items"), 6))


@query("q_part_termhood", """with types as (select 'part' as lang, lower(p_type) || ' ' || p_name as term_key, 3::bigint as n, count(*) as f from part group by all
 union all select 'part', p_name, 2, count(*) from part group by all), """ + S.NEST + ", " + S.HOOD + " select * from hood")
def q_part_termhood(spark, d):
    part = load(spark, d, "part").select("p_name", F.lower("p_type").alias("t"))
    names = part.select(F.explode(F.array(F.struct(F.col("p_name").alias("term_key"), F.lit(2).cast("long").alias("n")), F.struct(F.concat_ws(" ", "t", "p_name").alias("term_key"), F.lit(3).cast("long").alias("n")))).alias("x")).select(F.lit("part").alias("lang"), "x.*")
    return H.termhood(names.groupBy("lang", "term_key", "n").agg(F.count("*").alias("f")))


_PAGE = r"""page as (select page_id, trim(regexp_replace(replace(replace(replace(replace(replace(replace(
  regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]+>', ' ', 'g'),
  '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&nbsp;', ' '), '&amp;', '&'), '[ \t\r\n]+', ' ', 'g')) as body from pages)"""


@query("q_page_text", f"with {_PAGE} select page_id, length(body)::bigint as chars, md5(body) as digest from page")
def q_page_text(spark, d):
    body = load(spark, d, "pages").select("page_id", page_text(F.col("html")).alias("body"))
    return body.select("page_id", F.length("body").cast("long").alias("chars"), F.md5(F.col("body").cast("binary")).alias("digest"))


@query("q_page_terms", f"with {_PAGE}, documents as (select page_id as doc_id, body as text, 'en' as lang from page), {S.TERMS}, {S.RANKED} select term_key, n, f, score, rank from ranked where rank <= 100")
def q_page_terms(spark, d):
    docs = load(spark, d, "pages").select(F.col("page_id").alias("doc_id"), page_text(F.col("html")).alias("text"), F.lit("en").alias("lang"))
    return H.ranked(H.termhood(H.frequencies(H.windows(T.tagged_sentences(docs))))).where("rank <= 100").select("term_key", "n", "f", "score", "rank")


_BENCH = "documents as (select item_id as doc_id, text, 'en' as lang from benchmark)"


@query("q_benchmark_overlap", f"with a as (with {S.PROSE}, {S.win()} select distinct term_key from win where lang = 'en'), b as (with {_BENCH}, {S.PROSE}, {S.win()} select distinct term_key from win) select count(*) as held_out, count(*) filter (where term_key in (select term_key from a)) as met from b")
def q_benchmark_overlap(spark, d):
    held = load(spark, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text", F.lit("en").alias("lang"))
    theirs = H.windows(T.tagged_sentences(held)).select("term_key").distinct()
    ours = H.windows(_tagged(spark, d)).where("lang = 'en'").select("term_key", F.lit(True).alias("met")).distinct()
    return theirs.join(ours, "term_key", "left").agg(F.count("*").alias("held_out"), F.count("met").alias("met"))


@query("q_label_density", f"with {S.TERMS}, per as (select doc_id, sum(score) / count(*) as mean from win join hood using (lang, term_key) group by doc_id) select quality, toxic, count(*) as docs, round(avg(mean), 4) as density from per join labels using (doc_id) group by all")
def q_label_density(spark, d):
    found = H.windows(_tagged(spark, d))
    scores = H.termhood(H.frequencies(found)).select("lang", "term_key", "score")
    per = found.select("doc_id", "lang", "term_key").join(scores, ["lang", "term_key"]).groupBy("doc_id").agg((F.sum("score") / F.count("*")).alias("mean"))
    return per.join(load(spark, d, "labels"), "doc_id").groupBy("quality", "toxic").agg(F.count("*").alias("docs"), F.round(F.avg("mean"), 4).alias("density"))


@query("q_udaf_geomean", f"with {S.TERMS} select lang, round(exp(avg(ln(f))), 6) as mean_f from hood group by lang")
def q_udaf_geomean(spark, d):
    from ..functions.udfs import geometric_mean

    return H.termhood(_types(spark, d)).groupBy("lang").agg(F.round(geometric_mean()(F.col("f").cast("double")), 6).alias("mean_f"))


@query("q_udtf_parts", """with t as (select distinct lower(p_type) || ' ' || p_name as term from part) select term, array_to_string(string_split(term, ' ')[1:n], ' ') as part, n::int as n from t, unnest(range(2, len(string_split(term, ' ')) + 1)) as x(n)""")
def q_udtf_parts(spark, d):
    from ..functions.udfs import term_parts

    terms = load(spark, d, "part").select(F.concat_ws(" ", F.lower("p_type"), "p_name").alias("term")).distinct()
    return terms.lateralJoin(term_parts()(F.col("term").outer())).select("term", "part", "n")

"""Queries of the translator: word alignment by EM, phrases, language model, decoding, BLEU and significance."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import lexical_em as E
from ..operators import measures as M
from ..operators import pairfilter as P
from ..operators import phrases as H
from ..operators import retoken as R
from ..operators import sampling_align as A
from ..sources.store import materialize
from . import sql as S
from .align_queries import RETOK, SEED, order_terms, retok, shared
from .term_queries import _order

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def hyp_ref(spark, d):
    """Hypotheses made from references: every seventh token dropped, and in every fifth sentence the first two swapped."""
    ref = _order(spark, d).select("sent_id", F.col("tgt").alias("ref"))
    kept = F.filter("ref", lambda t, i: (i + 1) % 7 != 0)
    swapped = F.when((F.col("sent_id") % 5 == 0) & (F.size(kept) >= 2), F.concat(F.array(F.element_at(kept, 2), F.element_at(kept, 1)), F.slice(kept, 3, 10000))).otherwise(kept)
    return ref.select("sent_id", swapped.alias("hyp"), "ref")


_HYP = f"""{S.ORDER}, kept as (select sent_id, list_filter(tgt, lambda t, i: i % 7 <> 0) as k, tgt as ref from order_tgt
), hr as (select sent_id, ref, case when sent_id % 5 = 0 and len(k) >= 2 then list_concat([k[2], k[1]], k[3:]) else k end as hyp from kept)"""


def _stats_sql(source: str = "hr") -> str:
    grams = ", ".join(f"""g{n} as (select sent_id, sum(least(a, b))::bigint as m from
 (select sent_id, g, count(*) as a from (select sent_id, array_to_string(hyp[i:i + {n - 1}], ' ') as g from {source}, unnest(range(1, len(hyp) - {n} + 2)) as t(i)) group by all) x
 join (select sent_id, g, count(*) as b from (select sent_id, array_to_string(ref[i:i + {n - 1}], ' ') as g from {source}, unnest(range(1, len(ref) - {n} + 2)) as t(i)) group by all) y using (sent_id, g) group by sent_id)""" for n in range(1, 5))
    cols = ", ".join(f"coalesce(g{n}.m, 0) as m{n}" for n in range(1, 5)) + ", " + ", ".join(f"greatest(len(hyp) - {n - 1}, 0)::bigint as t{n}" for n in range(1, 5))
    joins = " ".join(f"left join g{n} using (sent_id)" for n in range(1, 5))
    return f"{grams}, stats as (select {source}.sent_id, {cols}, len(hyp)::bigint as c, len(ref)::bigint as r from {source} {joins})"


_BLEU = "case when least(m1, m2, m3, m4) > 0 then (case when c > r then 1 else exp(1 - r / c) end) * exp((ln(m1 / t1) + ln(m2 / t2) + ln(m3 / t3) + ln(m4 / t4)) / 4) else 0 end"
_SUMS = ", ".join(f"sum({x})::bigint as {x}" for x in M.STATS)


@query("q_bleu_stats", f"with {_HYP}, {_stats_sql()} select * from stats")
def q_bleu_stats(spark, d):
    return M.bleu_stats(hyp_ref(spark, d))


@query("q_bleu", f"with {_HYP}, {_stats_sql()}, s as (select {_SUMS} from stats) select round({_BLEU}, 6) as bleu, c, r from s")
def q_bleu(spark, d):
    return M.bleu(hyp_ref(spark, d))


@query("q_sentence_bleu", f"with {_HYP}, {_stats_sql()} select sent_id, round({_BLEU}, 6) as bleu from stats")
def q_sentence_bleu(spark, d):
    return M.bleu_stats(hyp_ref(spark, d)).select("sent_id", F.round(M.bleu_expr(), 6).alias("bleu"))


@query("q_top_gains", f"with {_HYP}, {_stats_sql()} select sent_id, round(1 - {_BLEU}, 6) as gain from stats order by gain desc, sent_id limit 10")
def q_top_gains(spark, d):
    return M.bleu_stats(hyp_ref(spark, d)).select("sent_id", F.round(1 - M.bleu_expr(), 6).alias("gain")).orderBy(F.desc("gain"), "sent_id").limit(10)


def _systems(spark, d):
    """Two systems to compare: the damaged hypotheses, and the references themselves without their last token."""
    a = hyp_ref(spark, d)
    b = a.select("sent_id", F.slice("ref", F.lit(1), F.greatest(F.size("ref") - 1, F.lit(1))).alias("hyp"), "ref")
    return M.bleu_stats(a).withColumn("system", F.lit("old")).unionByName(M.bleu_stats(b).withColumn("system", F.lit("new")))


_U = S.H.format("'7|' || replicate || '|' || sent_id") + " / 4294967296.0::double"


@query("q_bootstrap_stats", f"""with {_HYP}, {_stats_sql()}, x as (select *, {_U} as u from stats, unnest(range(1, 21)) as t(replicate)),
k as (select *, (u >= 0.367879441)::int + (u >= 0.735758882)::int + (u >= 0.919698603)::int + (u >= 0.981011843)::int + (u >= 0.996340153)::int + (u >= 0.999405815)::int as k from x)
select replicate, {', '.join(f'sum({x} * k)::bigint as {x}' for x in M.STATS)} from k where k > 0 group by replicate""")
def q_bootstrap_stats(spark, d):
    stats = M.bleu_stats(hyp_ref(spark, d)).withColumn("system", F.lit("old"))
    return M.replicate_stats(stats, 20).drop("system")


@query("q_paired_bootstrap")
def q_paired_bootstrap(spark, d):
    return M.paired_bootstrap(materialize(_systems(spark, d)), "new", "old", 200)


@query("q_approx_randomization")
def q_approx_randomization(spark, d):
    return M.approx_randomization(materialize(_systems(spark, d)), "new", "old", 200)


@query("q_lexical_em_1", f"""with {S.ORDER}, s as (select sent_id, t.j, t.w as tgt, list_concat(['{E.EMPTY}'], src) as src from order_src join order_tgt using (sent_id), unnest(tgt) with ordinality as t(w, j)),
l as (select sent_id, j, tgt, unnest(src) as src from s), k as (select sent_id, j, tgt, src, count(*) as k from l group by all),
sh as (select src, tgt, k / sum(k) over (partition by sent_id, j) as share from k), c as (select src, tgt, sum(share) as c from sh group by all)
select src, tgt, round(c / sum(c) over (partition by src), 6) as t from c""")
def q_lexical_em_1(spark, d):
    return E.em_round(E.word_links(_order(spark, d)), None).select("src", "tgt", F.round("t", 6).alias("t"))


def _links(spark, d, rounds=3):
    """Links of both directions of the order corpus: (forward, backward), both as (sent_id, i source, j target)."""
    b = materialize(_order(spark, d).select("sent_id", "src", "tgt"))
    back = b.select("sent_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))
    forward = E.viterbi(b, E.lexical_em(b, rounds))
    backward = E.viterbi(back, E.lexical_em(back, rounds)).select("sent_id", F.col("j").alias("i"), F.col("i").alias("j"))
    return b, materialize(forward), materialize(backward)


@query("q_lexical_em_3")
def q_lexical_em_3(spark, d):
    return E.lexical_em(_order(spark, d), 3).select("src", "tgt", F.round("t", 5).alias("t"))


@query("q_sym_intersection")
def q_sym_intersection(spark, d):
    _, f, b = _links(spark, d)
    return E.symmetrize(f, b, "intersection")


@query("q_sym_union")
def q_sym_union(spark, d):
    _, f, b = _links(spark, d)
    return E.symmetrize(f, b, "union")


@query("q_sym_grow")
def q_sym_grow(spark, d):
    _, f, b = _links(spark, d)
    return E.grow(f, b)


def _phrases(spark, d):
    b, f, k = _links(spark, d)
    return b, H.extract_phrases(E.symmetrize(f, k), b, 4)


@query("q_phrases")
def q_phrases(spark, d):
    return _phrases(spark, d)[1].select(F.array_join("src_phrase", " ").alias("src"), F.array_join("tgt_phrase", " ").alias("tgt"), "c")


@query("q_phrase_probs")
def q_phrase_probs(spark, d):
    out = H.score_phrases(_phrases(spark, d)[1])
    return out.select(F.array_join("src_phrase", " ").alias("src"), F.array_join("tgt_phrase", " ").alias("tgt"), "c", "phi_ts", "phi_st")


_PAIR_ROWS = f"{RETOK}, pair_row as (select src, tgt, count(*) as c from rsrc join rtgt using (sent_id) group by all)"


@query("q_strip_markers", f"with {_PAIR_ROWS} select replace(array_to_string(src, ' '), '__', ' ') as src, replace(array_to_string(tgt, ' '), '__', ' ') as tgt, sum(c)::bigint as c from pair_row group by 1, 2")
def q_strip_markers(spark, d):
    rows = retok(spark, d).groupBy(F.col("src").alias("src_phrase"), F.col("tgt").alias("tgt_phrase")).agg(F.count("*").alias("c"))
    return R.strip_markers(rows).select(F.array_join("src_phrase", " ").alias("src"), F.array_join("tgt_phrase", " ").alias("tgt"), "c")


_LM = f"""{S.ORDER}, w as (select list_concat(['<s>'], tgt, ['</s>']) as w from order_tgt),
cnt as (select n, array_to_string(w[i:i + n - 1], ' ') as gram, count(*) as c from w, unnest(range(1, 4)) as a(n), unnest(range(1, len(w) + 1)) as b(i) where i + n - 1 <= len(w) group by all)"""


@query("q_lm_counts", f"with {_LM} select n, gram, c from cnt")
def q_lm_counts(spark, d):
    return H.lm_counts(_order(spark, d), "tgt").select(F.col("n").cast("long").alias("n"), "gram", "c")


@query("q_lm_logp", f"with {_LM}, h as (select *, case when n > 1 then regexp_replace(gram, ' [^ ]+$', '') end as ctx from cnt) select h.n, h.gram, round(log10(h.c / coalesce(x.c, (select sum(c) from cnt where n = 1))), 6) as logp from h left join cnt x on x.n = h.n - 1 and x.gram = h.ctx")
def q_lm_logp(spark, d):
    return H.lm_logp(H.lm_counts(_order(spark, d), "tgt")).select(F.col("n").cast("long").alias("n"), "gram", "logp")


#: Sentences by their hash bucket of 100, one split for all systems: train below 98, tune 98, test 99.
TRAIN, TEST = (0, 98), (99, 100)


def part(spark, d, buckets):
    b = T.md5_number(F.concat(F.lit("split"), F.col("sent_id").cast("string"))) % 100
    whole = shared(spark, d, "order bitext", lambda: _order(spark, d).select("sent_id", "src", "tgt"))
    return whole.where((b >= buckets[0]) & (b < buckets[1]))


def covering_probs(spark, d):
    """Probabilities of pairs aligned in the training part alone, re-tokenised by the best terms of either side."""

    def make():
        train = R.retokenize_both(part(spark, d, TRAIN), *order_terms(spark, d))
        return A.translation_probs(A.align(train, seed=SEED))

    return shared(spark, d, "train probs", make)


def run_system(spark, d, pairs=None, rounds: int = 3, test=TEST):
    """(sent_id, hyp, trace, ref) of the test part: trained on the training part re-tokenised by ``pairs`` (None: as it
    is), marks stripped from the phrase table, monotone decoding.  Equal sets of pairs are trained once."""
    signature = None if pairs is None else tuple(pairs.select(F.xxhash64("src", "tgt").alias("h")).agg(F.count("*"), F.bit_xor("h"), F.sum(F.col("h") % 1_000_003)).first())

    def train():
        corpus = part(spark, d, TRAIN)
        if pairs is not None:
            corpus = R.retokenize_pairs(corpus, pairs)
        corpus = materialize(corpus)
        back = corpus.select("sent_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))
        forward = E.viterbi(corpus, E.lexical_em(corpus, rounds))
        backward = E.viterbi(back, E.lexical_em(back, rounds)).select("sent_id", F.col("j").alias("i"), F.col("i").alias("j"))
        table = H.extract_phrases(E.symmetrize(forward, backward), corpus, 4)
        return H.score_phrases(R.strip_markers(table))

    table = shared(spark, d, f"phrase table {signature} {rounds}", train)
    own = part(spark, d, test)
    return H.decode_monotone(own, table).join(own.select("sent_id", F.col("tgt").alias("ref")), "sent_id")


THRESHOLDS = tuple(k / 10 for k in range(10))


def system_pairs(spark, d):
    """(name, pairs) of the 21 systems: no re-tokenisation, and at each threshold filter (a) alone and a + b + c."""
    p = covering_probs(spark, d)
    converted = P.conversion_pairs(p)
    systems = [("baseline", None)]
    for t in THRESHOLDS:
        kept = P.filter_a(p, t)
        systems.append((f"a {t}", kept.select("src", "tgt")))
        systems.append((f"a+b+c {t}", P.combine(P.filter_b(kept), converted).select("src", "tgt")))
    return systems


@query("q_decode")
def q_decode(spark, d):
    return run_system(spark, d).select("sent_id", F.array_join("hyp", " ").alias("hyp"), F.array_join("trace", " ").alias("trace"))


@query("q_systems")
def q_systems(spark, d):
    """(system, bleu, c, r, p_bootstrap, p_randomization) of the 21 systems, p-values against the baseline; all share one
    alignment of the training part."""
    stats = None
    for name, pairs in system_pairs(spark, d):
        # ten numbers a test sentence, computed at once: the plans of all systems together would be too large
        own = materialize(M.bleu_stats(run_system(spark, d, pairs)).withColumn("system", F.lit(name)))
        stats = own if stats is None else stats.unionByName(own)
    return M.against(stats, "baseline")


@query("q_retest")
def q_retest(spark, d):
    """The baseline and a + b + c at 0.6 again, on twice the test sentences (tune and test parts)."""
    systems = dict(system_pairs(spark, d))
    both = [materialize(M.bleu_stats(run_system(spark, d, systems[n], test=(98, 100))).withColumn("system", F.lit(n))) for n in ("baseline", "a+b+c 0.6")]
    return M.against(both[0].unionByName(both[1]), "baseline")


@query("q_system_gains")
def q_system_gains(spark, d):
    """The ten test sentences that gain most sentence BLEU from a + b + c at 0.6, with both outputs and their source spans."""
    systems = dict(system_pairs(spark, d))
    one = lambda name: materialize(run_system(spark, d, systems[name], test=(98, 100)))
    scored = lambda df, x: df.join(M.bleu_stats(df).select("sent_id", *M.STATS), "sent_id").select("sent_id", F.array_join("hyp", " ").alias(f"hyp_{x}"), F.array_join("trace", " ").alias(f"trace_{x}"), M.bleu_expr(smooth=True).alias(f"bleu_{x}"))
    both = scored(one("baseline"), "old").join(scored(one("a+b+c 0.6"), "new"), "sent_id")
    return both.withColumn("gain", F.round(F.col("bleu_new") - F.col("bleu_old"), 6)).drop("bleu_old", "bleu_new").orderBy(F.desc("gain"), "sent_id").limit(10)


@query("q_span_usage")
def q_span_usage(spark, d):
    """(words, spans): how many source spans of each length the baseline's translations use."""
    return M.span_usage(run_system(spark, d))

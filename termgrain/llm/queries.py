"""The queries opN_<name>: each applies one operator, with its production parameters, to whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, byte_cnn, decontam, licenses, lm_trie, quality_rules, simhash, substring, token_counts, toxicity


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(_read(spark, sf_dir, "documents"))


def op2_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    trie = lm_trie.build(docs.where(~byte_cnn.in_fold(F.col("doc_id"), 5, 1)))
    return lm_trie.score(docs, trie).withColumn("held_out", byte_cnn.in_fold(F.col("doc_id"), 5, 1))


def quality_model(spark: SparkSession, sf_dir: str) -> byte_cnn.ByteCnn:
    """Labels of the training fold only; the fit takes a bounded sample of those rows."""
    labels = _read(spark, sf_dir, "labels").where(~byte_cnn.in_fold(F.col("doc_id"), 3, 1) & F.col("quality").isNotNull())
    return byte_cnn.fit(_read(spark, sf_dir, "documents"), labels.select("doc_id", F.col("quality").alias("label")))


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = byte_cnn.score(_read(spark, sf_dir, "documents"), quality_model(spark, sf_dir))
    return scored.select("doc_id", byte_cnn.in_fold(F.col("doc_id"), 3, 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(_read(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(_read(spark, sf_dir, "documents"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(_read(spark, sf_dir, "documents"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.kept_digests(_read(spark, sf_dir, "documents"))


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.license_scan(_read(spark, sf_dir, "documents"))
    return found.drop("detections")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.leaks(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"), null_ids=True)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    labels = _read(spark, sf_dir, "labels").where(~byte_cnn.in_fold(F.col("doc_id"), 5, 0) & F.col("toxic").isNotNull())
    model = toxicity.fit(docs, labels.select("doc_id", F.col("toxic").alias("label")))
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", byte_cnn.in_fold(F.col("doc_id"), 5, 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_lm_scoring, op3_quality_classifier, op4_simhash, op5_token_counts, op6_byte_bpe, op7_substring_dedup, op8_license_scan, op9_decontamination, op10_toxicity)}

OP7_SQL = r"""
with word as (
  select doc_id, w, i, len(ws) as n
  from (select doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') as ws from documents),
       unnest(ws) with ordinality as t(w, i)
), win as (
  select doc_id, i, string_agg(w, ' ') over (partition by doc_id order by i rows between current row and 19 following) as seq
  from word qualify i + 19 <= n
), later as (
  select doc_id, i from win
  qualify row_number() over (partition by seq order by doc_id, i) > 1
), covered as (
  select distinct doc_id, i + k as i from later, range(20) as r(k)
)
select d.doc_id, count(word.i)::bigint as n_words, count(covered.i)::bigint as n_removed,
       sha256(coalesce(string_agg(word.w, ' ' order by word.i) filter (where covered.i is null), '')) as kept_sha256
from documents d left join word on word.doc_id = d.doc_id left join covered on covered.doc_id = word.doc_id and covered.i = word.i
group by d.doc_id
"""



def _op8_sql() -> str:
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    table = ",\n  ".join(f"({i}, {quote(r.label)}, {r.priority}, {r.weight}::double, {quote(r.keyword)}, {quote(r.pattern)})" for i, r in enumerate(licenses.rules()))
    stems = " or ".join(f"contains(low, {quote(x)})" for x in licenses.STEMS)
    phrases = " union all ".join(
        f"select doc_id, i - 1 as start, '{label}' as label from word where " + " and ".join(f"words[i + {k}] = '{w}'" for k, w in enumerate(phrase)) for phrase, label in licenses.BASE
    )
    return f"""
with doc as (
  select doc_id, low, regexp_extract_all(low, {quote(licenses.WORD)}) as words, {stems} as gate
  from (select doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as low from documents)
), rule(id, label, priority, weight, keyword, pattern) as (values
  {table}
), hit as (
  select doc_id, id, label, priority, weight, string_split_regex(low, pattern) as gaps, regexp_extract_all(low, pattern) as matches
  from doc join rule on gate and contains(low, keyword) and regexp_matches(low, pattern)
), place as (
  select doc_id, id, label, priority, weight, k,
         (list_sum([length(x) for x in gaps[1:k]]) + coalesce(list_sum([length(x) for x in matches[1:k - 1]]), 0))::bigint as b, length(matches[k]) as n
  from hit, unnest(range(1, len(matches) + 1)) as t(k)
), kept as (
  select doc_id, label, weight from place h where not exists (
    select 1 from place g where g.doc_id = h.doc_id and g.b <= h.b and g.b + g.n >= h.b + h.n
      and (g.priority < h.priority or g.priority = h.priority and (g.n > h.n or g.n = h.n and g.id < h.id)))
), word as (
  select doc_id, words, i from doc, unnest(range(1, len(words) + 1)) as t(i) where contains(low, 'license')
), base as ({phrases}
), based as (
  select doc_id, count(*) as n_base, min(start) as first_word, max(start) as last_word, string_agg(distinct label, ',' order by label) as base_labels
  from base group by doc_id
), labelled as (
  select doc_id, string_agg(distinct label, ',' order by label) as labels
  from (select doc_id, label from kept union select doc_id, label from base) group by doc_id
), weighed as (select doc_id, max(weight) as weight from kept group by doc_id)
select d.doc_id, len(d.words)::bigint as n_words, coalesce(n_base, 0)::bigint as n_base, first_word::bigint as first_word, last_word::bigint as last_word,
       coalesce(base_labels, '') as base_labels, coalesce(labels, '') as labels,
       greatest(coalesce(weight, 0), case when n_base > 0 then {licenses.BASE_SCORE} else 0 end)::double as score
from doc d left join based using (doc_id) left join labelled using (doc_id) left join weighed using (doc_id)
"""


ORACLES: dict[str, str] = {"op8_license_scan": _op8_sql(), "op7_substring_dedup": OP7_SQL}

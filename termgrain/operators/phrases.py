"""Phrase extraction and scoring, the language model of the untouched target side, and monotone decoding."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def extract_phrases(links: DataFrame, bitext: DataFrame, most: int = 7) -> DataFrame:
    """(src_phrase, tgt_phrase, c): pairs of spans of at most ``most`` tokens that no link leaves, with a link inside.

    For every source span the linked target range is the only candidate; spans that another link enters go."""
    per = links.groupBy("sent_id").agg(F.collect_list(F.struct(F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"))).alias("links"))
    rows = bitext.select("sent_id", "src", "tgt").join(per, "sent_id")
    spans = rows.select("sent_id", "src", "tgt", "links", F.explode(F.expr(f"flatten(transform(sequence(0, size(src) - 1), a -> transform(sequence(a, least(a + {most - 1}, size(src) - 1)), b -> named_struct('a', a, 'b', b))))")).alias("s"))
    inside = F.expr("filter(links, l -> l.i between s.a and s.b)")
    spans = spans.withColumn("inside", inside).where(F.size("inside") > 0)
    spans = spans.withColumns({"lo": F.array_min(F.expr("transform(inside, l -> l.j)")), "hi": F.array_max(F.expr("transform(inside, l -> l.j)"))})
    good = spans.where(F.expr(f"hi - lo < {most} and not exists(links, l -> l.j between lo and hi and not l.i between s.a and s.b)"))
    phrases = good.select(F.expr("slice(src, s.a + 1, s.b - s.a + 1)").alias("src_phrase"), F.expr("slice(tgt, lo + 1, hi - lo + 1)").alias("tgt_phrase"))
    return phrases.groupBy("src_phrase", "tgt_phrase").agg(F.count("*").alias("c"))


def score_phrases(phrases: DataFrame) -> DataFrame:
    """Adds the relative frequencies of both directions."""
    s = phrases.groupBy("src_phrase").agg(F.sum("c").alias("c_s"))
    t = phrases.groupBy("tgt_phrase").agg(F.sum("c").alias("c_t"))
    out = phrases.join(s, "src_phrase").join(t, "tgt_phrase")
    return out.select("src_phrase", "tgt_phrase", "c", F.round(F.col("c") / F.col("c_s"), 6).alias("phi_ts"), F.round(F.col("c") / F.col("c_t"), 6).alias("phi_st"))


def lm_counts(sentences: DataFrame, column: str, order: int = 3) -> DataFrame:
    """(n, gram, c) of all orders up to ``order`` over sentences with start and end signs."""
    padded = F.concat(F.array(F.lit("<s>")), F.col(column), F.array(F.lit("</s>")))
    grams = F.flatten(F.array(*(F.expr(f"case when size(w) >= {n} then transform(sequence(1, size(w) - {n - 1}), i -> named_struct('n', {n}, 'gram', array_join(slice(w, i, {n}), ' '))) else array() end") for n in range(1, order + 1))))
    return sentences.select(padded.alias("w")).select(F.explode_outer(grams).alias("g")).select("g.n", "g.gram").where("gram is not null").groupBy("n", "gram").agg(F.count("*").alias("c"))


def lm_logp(counts: DataFrame, order: int = 3) -> DataFrame:
    """(n, gram, logp): maximum-likelihood log10 probability of each gram's last word after its context."""
    context = counts.select((F.col("n") + 1).alias("n"), F.col("gram").alias("context"), F.col("c").alias("c_context"))
    total = counts.where("n = 1").agg(F.sum("c").alias("total"))
    head: Column = F.when(F.col("n") > 1, F.regexp_replace("gram", r" [^ ]+$", ""))
    out = counts.withColumn("context", head).join(context, ["n", "context"], "left").crossJoin(F.broadcast(total))
    return out.select("n", "gram", F.round(F.log10(F.col("c") / F.coalesce("c_context", "total")), 6).alias("logp"))


def decode_monotone(bitext: DataFrame, table: DataFrame, most: int = 4, unknown: float = -10.0) -> DataFrame:
    """(sent_id, hyp, trace): the best monotone segmentation of each source into known phrases, by a fold over positions.

    Options reach their sentence by a join on phrases, so no task needs the whole table; ``table`` has
    src_phrase, tgt_phrase and phi_ts.  Words without a phrase are copied at the cost ``unknown``."""
    best = table.groupBy("src_phrase").agg(F.max(F.struct("phi_ts", "tgt_phrase")).alias("b")).select(F.array_join("src_phrase", " ").alias("key"), F.log("b.phi_ts").alias("score"), F.col("b.tgt_phrase").alias("out"))
    spans = F.expr(f"flatten(transform(sequence(0, size(src) - 1), a -> transform(sequence(a, least(a + {most - 1}, size(src) - 1)), b -> named_struct('a', a, 'b', b, 'key', array_join(slice(src, a + 1, b - a + 1), ' ')))))")
    at = bitext.where(F.size("src") > 0).select("sent_id", F.explode(spans).alias("s")).select("sent_id", "s.*").join(best, "key")
    options = at.groupBy("sent_id").agg(F.collect_list(F.struct("a", "b", "score", "out")).alias("options"))
    # state: for every prefix length its best score and translation
    fold = F.expr(
        "aggregate(sequence(1, size(src)), array(named_struct('score', 0D, 'out', cast(array() as array<string>), 'trace', cast(array() as array<string>))), (best, e) ->"
        " concat(best, array(array_max(concat("
        f"array(named_struct('score', best[e - 1].score + {unknown}D, 'out', concat(best[e - 1].out, array(src[e - 1])), 'trace', concat(best[e - 1].trace, array(concat(e - 1, '-', e))))),"
        " transform(filter(coalesce(options, array()), o -> o.b = e - 1), o -> named_struct('score', best[o.a].score + o.score, 'out', concat(best[o.a].out, o.out), 'trace', concat(best[o.a].trace, array(concat(o.a, '-', e)))))))))"
        ", best -> best[size(src)])"
    )
    out = bitext.where(F.size("src") > 0).join(options, "sent_id", "left").withColumn("best", fold)
    return out.select("sent_id", F.col("best.out").alias("hyp"), F.col("best.trace").alias("trace"))

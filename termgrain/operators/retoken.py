"""Re-tokenisation: listed multi-word terms become single marked tokens, and the marks come off again."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import MARK
from .vectors import join_terms, term_index

#: A term list of at most this many rows is broadcast; beyond, the join shuffles.
BROADCAST_TERMS = 500_000


def _spans(corpus: DataFrame, terms: DataFrame, most: int) -> DataFrame:
    """(sent_id, spans): where listed terms stand; ``corpus`` (sent_id, tokens), ``terms`` (term_key[, score])."""
    windows = F.expr(
        "transform(array(tokens), w -> flatten(transform(sequence(0, greatest(size(w) - 2, 0)), i ->"
        f" transform(filter(sequence(2, {most}), n -> i + n <= size(w)), n -> named_struct('start', i, 'n', n, 'term_key', array_join(slice(w, i + 1, n), ' '))))))[0]"
    )
    terms = terms if "score" in terms.columns else terms.withColumn("score", F.lit(0.0))
    terms = terms.select("term_key", "score").dropDuplicates(["term_key"])
    few = terms.limit(BROADCAST_TERMS + 1).count() <= BROADCAST_TERMS
    at = corpus.select("sent_id", F.explode_outer(windows).alias("s")).select("sent_id", "s.*").where("term_key is not null")
    hits = at.join(F.broadcast(terms) if few else terms, "term_key")
    return hits.groupBy("sent_id").agg(F.collect_list(F.struct("start", "n", "score")).alias("spans"))


def _chosen(spans: Column, policy: str) -> Column:
    """Spans that don't overlap: from the left, the longest at each place; or the best score first."""
    kind = "array<struct<start:int,n:int>>"
    if policy == "longest":
        keyed = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("a"), (-s["n"]).alias("b"), s["start"].alias("start"), s["n"].alias("n"))))
    else:
        keyed = F.array_sort(F.transform(spans, lambda s: F.struct((-s["score"]).alias("a"), s["start"].alias("b"), s["start"].alias("start"), s["n"].alias("n"))))
    free = lambda acc, s: ~F.exists(acc, lambda c: (c["start"] < s["start"] + s["n"]) & (s["start"] < c["start"] + c["n"]))
    return F.aggregate(keyed, F.array().cast(kind), lambda acc, s: F.when(free(acc, s), F.concat(acc, F.array(F.struct(s["start"].alias("start"), s["n"].alias("n")))).cast(kind)).otherwise(acc))


def _joined(tokens: Column, chosen: Column) -> Column:
    """The tokens with the chosen spans joined; both arguments are bound once."""
    return F.transform(F.array(F.struct(tokens.alias("w"), chosen.alias("c"))), lambda x: _join_spans(x["w"], x["c"]))[0]


def _join_spans(tokens: Column, chosen: Column) -> Column:
    places = F.filter(F.sequence(F.lit(0), F.size(tokens) - 1), lambda i: ~F.exists(chosen, lambda c: (i > c["start"]) & (i < c["start"] + c["n"])))
    length = lambda i: F.coalesce(F.get(F.filter(chosen, lambda c: c["start"] == i), F.lit(0))["n"], F.lit(1))
    return F.transform(places, lambda i: F.array_join(F.slice(tokens, i + 1, length(i)), MARK))


def retokenize(corpus: DataFrame, terms: DataFrame, column: str = "tokens", policy: str = "longest", most: int = 6) -> DataFrame:
    """``corpus`` with the listed terms of ``column`` joined; rows without terms unchanged."""
    return retokenize_arrow(corpus, terms, column, most) if policy == "longest" else _retokenize_joined(corpus, terms, column, policy, most)


def _retokenize_joined(corpus: DataFrame, terms: DataFrame, column: str, policy: str, most: int) -> DataFrame:
    """By a join of all windows with the terms, for lists of any length and both policies."""
    plain = corpus.select("sent_id", F.col(column).alias("tokens"))
    chosen = _spans(plain, terms, most).select("sent_id", _chosen(F.col("spans"), policy).alias("_chosen"))
    out = corpus.join(chosen, "sent_id", "left")
    return out.withColumn(column, F.when(F.col("_chosen").isNull(), F.col(column)).otherwise(_joined(F.col(column), F.col("_chosen")))).drop("_chosen")


def retokenize_arrow(corpus: DataFrame, terms: DataFrame, column: str = "tokens", most: int = 6) -> DataFrame:
    """As ``retokenize`` with the leftmost-longest policy, by a trie of terms in Arrow batches: one pass, no
    exchange.  Lists of more than ``BROADCAST_TERMS`` rows are joined instead."""
    listed = terms.select("term_key").distinct()
    held = [r["term_key"] for r in listed.limit(BROADCAST_TERMS + 1).collect()]
    if len(held) > BROADCAST_TERMS:
        return _retokenize_joined(corpus, terms, column, "longest", most)
    index = corpus.sparkSession.sparkContext.broadcast(term_index(held, MARK, most))  # plain arrays: executors need no class of this package

    @F.arrow_udf("array<string>")
    def joined(tokens):
        return join_terms(index.value, tokens)

    return corpus.withColumn(column, joined(column))


def harmonize_source(bitext: DataFrame, converted, most: int = 6) -> DataFrame:
    """The one-sided baseline: source words are joined where together they spell one target token, converted by
    ``converted``; the target stays.  Row-local."""
    windows = F.expr(
        f"flatten(transform(sequence(0, greatest(size(src) - 2, 0)), i -> transform(filter(sequence(2, {most}), n -> i + n <= size(src)), n ->"
        " named_struct('start', i, 'n', n, 'key', array_join(slice(src, i + 1, n), ''), 'score', 0D))))"
    )
    bound = F.array(F.struct(F.col("src").alias("src"), windows.alias("w"), F.transform("tgt", lambda t: converted(t)).alias("t")))
    spans = F.transform(bound, lambda x: F.filter(x["w"], lambda s: F.array_contains(x["t"], s["key"])))[0]
    return bitext.withColumn("src", F.when(F.size("src") < 2, F.col("src")).otherwise(_joined(F.col("src"), _chosen(spans, "longest"))))


def retokenize_both(bitext: DataFrame, src_terms: DataFrame, tgt_terms: DataFrame, policy: str = "longest") -> DataFrame:
    return retokenize(retokenize(bitext, src_terms, "src", policy), tgt_terms, "tgt", policy)


def retokenize_pairs(bitext: DataFrame, pairs: DataFrame, scope: str = "paired", policy: str = "longest") -> DataFrame:
    """Every pair (src, tgt, marked) becomes one token on either side.

    ``paired``: only where both sides of a pair stand in the same sentence pair; ``independent``: anywhere."""
    keys = pairs.select(F.replace("src", F.lit(MARK), F.lit(" ")).alias("src_key"), F.replace("tgt", F.lit(MARK), F.lit(" ")).alias("tgt_key")).distinct()
    if scope == "independent":
        return retokenize_both(bitext, keys.select(F.col("src_key").alias("term_key")), keys.select(F.col("tgt_key").alias("term_key")), policy)
    windows = lambda c: F.expr(f"array_distinct(flatten(transform(sequence(0, size({c}) - 1), i -> transform(sequence(1, least(6, size({c}) - i)), n -> array_join(slice({c}, i + 1, n), ' ')))))")
    src = bitext.select("sent_id", F.explode_outer(windows("src")).alias("src_key")).join(keys, "src_key")
    tgt = bitext.select("sent_id", F.explode_outer(windows("tgt")).alias("tgt_key")).join(keys.select("tgt_key").distinct(), "tgt_key", "left_semi")
    both = src.join(tgt, ["sent_id", "tgt_key"])
    here = both.groupBy("sent_id").agg(F.collect_set("src_key").alias("src_keys"), F.collect_set("tgt_key").alias("tgt_keys"))

    def side(column, keys_column):
        spans = F.expr(
            f"filter(flatten(transform(sequence(0, size({column}) - 1), i -> transform(sequence(1, least(6, size({column}) - i)), n ->"
            f" named_struct('start', i, 'n', n, 'key', array_join(slice({column}, i + 1, n), ' '), 'score', 0D)))), x -> x.n > 1 and array_contains({keys_column}, x.key))"
        )
        return F.when(F.col(keys_column).isNull(), F.col(column)).otherwise(_joined(F.col(column), _chosen(spans, policy)))

    out = bitext.join(here, "sent_id", "left")
    return out.withColumns({"src": side("src", "src_keys"), "tgt": side("tgt", "tgt_keys")}).drop("src_keys", "tgt_keys")


def unmarked(tokens: Column) -> Column:
    """The words behind marked tokens."""
    return F.flatten(F.transform(tokens, lambda t: F.split(t, MARK)))


def strip_markers(phrases: DataFrame, on_collision: str = "sum_counts") -> DataFrame:
    """(src_phrase, tgt_phrase, c) without marks; rows that become equal are added, or the larger one stays."""
    merge = F.sum("c") if on_collision == "sum_counts" else F.max("c")
    return phrases.select(unmarked(F.col("src_phrase")).alias("src_phrase"), unmarked(F.col("tgt_phrase")).alias("tgt_phrase"), "c").groupBy("src_phrase", "tgt_phrase").agg(merge.alias("c"))


def effect(before: DataFrame, after: DataFrame, column: str = "tokens") -> DataFrame:
    """Tokens before and after, joined tokens, and distinct ones."""
    marked = after.select(F.explode_outer(column).alias("t")).where(F.contains("t", F.lit(MARK))).agg(F.count("*").alias("joined"), F.count_distinct("t").alias("terms"))
    sizes = before.agg(F.sum(F.size(column)).alias("before")).crossJoin(after.agg(F.sum(F.size(column)).alias("after")))
    return sizes.crossJoin(F.broadcast(marked))

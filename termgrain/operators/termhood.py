"""Multi-word term extraction: pattern windows, frequencies, nesting among types, and the termhood score.

After the first aggregate everything works on types, not tokens.  Nesting is an equi-join of the sub-windows
of types with the types, never a containment test between all pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import dropped, materialize, written
from .vectors import inner_terms, term_index, window_counts

NOUN_PATTERN = "^[JN]+N$"
NOUNS_ONLY = "^N+N$"
FREQ = ("lang", "term_key", "n")


def windows(tagged: DataFrame, pattern: str = NOUN_PATTERN, least: int = 2, most: int = 6) -> DataFrame:
    """(sent_id, doc_id, lang, start, n, term_key) of every window whose tags match; start counts from 0.

    Row-local.  Windows are matched on the short tag string; words are joined only for those that match."""
    # the one-element array binds tokens and tags once: Spark would else repeat their expressions in the loop
    keys = F.expr(
        "transform(array(named_struct('w', tokens, 't', tags)), x ->"
        f" transform(filter(flatten(transform(sequence(0, greatest(size(x.w) - {least}, 0)), i ->"
        f" transform(filter(sequence({least}, {most}), n -> i + n <= size(x.w)), n -> named_struct('start', i, 'n', n)))),"
        f" s -> substring(x.t, s.start + 1, s.n) rlike '{pattern}'),"
        " s -> named_struct('start', s.start, 'n', s.n, 'term_key', array_join(slice(x.w, s.start + 1, s.n), ' '))))[0]"
    )
    # the outer form infers no filter that would repeat the work
    found = tagged.select("sent_id", "doc_id", "lang", F.explode_outer(keys).alias("s")).where("s is not null")
    return found.select("sent_id", "doc_id", "lang", F.col("s.start").cast("long").alias("start"), F.col("s.n").cast("long").alias("n"), "s.term_key")


def maximal_windows(tagged: DataFrame, most: int = 6) -> DataFrame:
    """Whole runs of adjectives and nouns, cut after the last noun, of two words to ``most``."""
    runs = F.expr("filter(regexp_extract_all(tags, '[JN]*N', 0), r -> true)")
    gaps = F.split("tags", "[JN]*N", -1)
    steps = F.zip_with(gaps, runs, lambda g, r: F.struct(F.length(g).alias("gap"), F.length(r).alias("n")))
    kind = "array<struct<start:int,n:int>>"
    places = F.aggregate(
        F.filter(steps, lambda s: s["n"].isNotNull()),
        F.struct(F.lit(0).alias("at"), F.array().cast(kind).alias("out")),
        lambda a, s: F.struct((a["at"] + s["gap"] + s["n"]).alias("at"), F.concat(a["out"], F.array(F.struct((a["at"] + s["gap"]).alias("start"), s["n"].alias("n")))).cast(kind).alias("out")),
        lambda a: a["out"],
    )
    found = tagged.select("sent_id", "doc_id", "lang", "tokens", F.explode(places).alias("s")).where(f"s.n between 2 and {most}")
    return found.select("sent_id", "doc_id", "lang", F.col("s.start").cast("long").alias("start"), F.col("s.n").cast("long").alias("n"), F.array_join(F.slice("tokens", F.col("s.start") + 1, F.col("s.n")), " ").alias("term_key"))


def frequencies(found: DataFrame, min_freq: int = 1, with_docs: bool = False) -> DataFrame:
    """(lang, term_key, n, f): partial counts before the one exchange."""
    more = [F.count_distinct("doc_id").alias("df")] if with_docs else []
    out = found.groupBy(*FREQ).agg(F.count("*").alias("f"), *more)
    return out.where(F.col("f") >= min_freq) if min_freq > 1 else out


def window_types(tagged: DataFrame, pattern: str = NOUN_PATTERN, least: int = 2, most: int = 6) -> DataFrame:
    """``frequencies`` of ``windows``, counted in Arrow batches before the exchange; a token has one ASCII tag."""

    def run(batches):
        known: dict = {}
        for b in batches:
            rows = window_counts(b.column(0), b.column(1), b.column(2), pattern, least, most, known)
            lang, key, n, f = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(lang, pa.string()), pa.array(key, pa.string()), pa.array(n, pa.int64()), pa.array(f, pa.int64())], ["lang", "term_key", "n", "f"])

    if least < 2:
        return frequencies(windows(tagged, pattern, least, most))
    counted = tagged.select("lang", "tokens", "tags").mapInArrow(run, "lang string, term_key string, n long, f long")
    return counted.groupBy(*FREQ).agg(F.sum("f").alias("f"))


def nesting(types: DataFrame) -> DataFrame:
    """(lang, inner_key, outer_key, f_outer): every type with each longer type that holds it, once."""
    pairs = _inner(types)
    return pairs.join(types.select("lang", F.col("term_key").alias("inner_key")), ["lang", "inner_key"], "left_semi").select("lang", "inner_key", "outer_key", "f_outer")


def _inner(types: DataFrame) -> DataFrame:
    """(lang, outer_key, f_outer, inner_key): every shorter window of the longer types, once, whether a type or not."""
    words = types.where("n > 2").select("lang", F.col("term_key").alias("outer_key"), F.col("f").alias("f_outer"), F.split("term_key", " ").alias("w"))
    inner = F.expr("array_distinct(flatten(transform(sequence(0, size(w) - 2), i -> transform(sequence(2, size(w) - i), n -> array_join(slice(w, i + 1, n), ' ')))))")
    return words.select("lang", "outer_key", "f_outer", F.explode_outer(inner).alias("inner_key")).where("inner_key <> outer_key")


def termhood_expr(n: Column, f: Column, containers: Column, f_containers: Column) -> Column:
    """log2 of the length times the frequency, less the containers' mean frequency where there are any."""
    mean = F.when(F.coalesce(containers, F.lit(0)) > 0, f_containers / containers).otherwise(F.lit(0.0))
    return F.log2(n.cast("double")) * (f - mean)


def termhood(types: DataFrame, nest: DataFrame | None = None) -> DataFrame:
    """(lang, term_key, n, f, nested_in, f_nested, score)."""
    nest = nesting(types) if nest is None else nest
    return _scored(types, nest.groupBy("lang", F.col("inner_key").alias("term_key")).agg(F.count("*").alias("nested_in"), F.sum("f_outer").alias("f_nested")))


def _scored(types: DataFrame, inside: DataFrame) -> DataFrame:
    """``termhood`` by (lang, term_key, nested_in, f_nested) of the types that have containers."""
    out = types.join(inside, ["lang", "term_key"], "left")
    return out.select("lang", "term_key", "n", "f", F.coalesce("nested_in", F.lit(0)).alias("nested_in"), F.coalesce("f_nested", F.lit(0)).alias("f_nested"), F.round(termhood_expr(F.col("n"), F.col("f"), F.col("nested_in"), F.col("f_nested")), 6).alias("score"))


def termhood_accepted(types: DataFrame, min_score: float, longest: int = 6) -> DataFrame:
    """Termhood with containers restricted to accepted terms, decided from the longest length down.

    One join on types a length; plans stay small because lengths are few.  A container whose score would be too low even if
    it stood in no other is never accepted, so that the rare types, which are most, are not taken apart."""
    types = written(types)
    nest = written(_inner(types.where(F.round(F.log2(F.col("n").cast("double")) * F.col("f"), 6) >= min_score)))
    done = termhood(types.where(F.col("n") == longest), nest.where("false"))
    for n in range(longest - 1, 1, -1):
        accepted = done.where(F.col("score") >= min_score).select("lang", F.col("term_key").alias("outer_key"))
        done = done.unionByName(termhood(types.where(F.col("n") == n), nest.join(accepted, ["lang", "outer_key"], "left_semi")))
    return done


def ranked(terms: DataFrame, by: str = "score") -> DataFrame:
    """Adds ``rank`` in each language: descending score, ties by key."""
    order = Window.partitionBy("lang").orderBy(F.desc(by), "term_key")
    return terms.withColumn("rank", F.row_number().over(order).cast("long"))


#: Terms of at most this many (language, key) rows are looked up in their containers by all tasks; beyond, they are joined.
LOOKED_UP = 200_000


def _containers(types: DataFrame, few: DataFrame) -> DataFrame:
    """(lang, term_key, nested_in, f_nested) of the types ``few`` among all ``types``: looked up by a trie in Arrow batches, so
    that one row a term and batch is exchanged."""
    keys = {r["term_key"] for r in few.select("term_key").limit(LOOKED_UP + 1).collect()}
    if len(keys) > LOOKED_UP:
        nest = _inner(types).join(few.select("lang", F.col("term_key").alias("inner_key")), ["lang", "inner_key"], "left_semi")
        return nest.groupBy("lang", F.col("inner_key").alias("term_key")).agg(F.count("*").alias("nested_in"), F.sum("f_outer").alias("f_nested"))
    index = types.sparkSession.sparkContext.broadcast(term_index(sorted(keys), " ", 6))

    def run(batches):
        trie, terms = index.value, index.value[1]
        for b in batches:
            row, term = inner_terms(trie, pc.split_pattern(b.column("term_key"), " "))
            lang = b.column("lang").dictionary_encode(null_encoding="encode")
            codes, names = lang.indices.to_numpy(zero_copy_only=False).astype(np.int64), lang.dictionary.to_pylist()
            kinds, which, count = np.unique(codes[row] * len(terms) + term, return_inverse=True, return_counts=True)
            total = np.zeros(len(kinds), np.int64)
            np.add.at(total, which, b.column("f").to_numpy()[row])
            yield _batch(
                [(names[k // len(terms)], terms[k % len(terms)], c, t) for k, c, t in zip(kinds.tolist(), count.tolist(), total.tolist(), strict=True)],
                ("lang", "term_key", "k", "s"), (pa.string(), pa.string(), pa.int64(), pa.int64()),
            )

    met = types.where("n > 2").select("lang", "term_key", "f").mapInArrow(run, "lang string, term_key string, k long, s long")
    return met.groupBy("lang", "term_key").agg(F.sum("k").alias("nested_in"), F.sum("s").alias("f_nested"))


def top_terms(types: DataFrame, k: int) -> DataFrame:
    """``ranked(termhood(types))`` up to rank ``k``, of which only those types are scored that can get there.

    No score is above that of a type without containers.  So the types that would come first without containers are scored;
    where their k-th best score is above what any other type could have, they hold the best, else all types that could
    reach that score are scored too."""
    types = written(types)
    bound = types.withColumn("bound", F.round(F.log2(F.col("n").cast("double")) * F.col("f"), 6))
    first = max(k, min(4 * k, 1000))  # up to 1,000 rows Spark cuts a ranking before its exchange
    few = written(ranked(bound, "bound").where(F.col("rank") <= first).drop("rank"))
    scores = lambda some: written(_scored(some, _containers(types, some)))
    out = scores(few)
    best = ranked(out).where(F.col("rank") == k).select("lang", F.col("score").alias("least"))
    ends = {r["lang"]: r for r in few.groupBy("lang").agg(F.count("*").alias("c"), F.min("bound").alias("last")).collect()}
    least = {r["lang"]: r["least"] for r in best.collect()}
    if any(e["c"] == first and least[lang] <= e["last"] for lang, e in ends.items()):
        able = F.lit(False)
        for lang in ends:
            able = able | (F.col("lang").eqNullSafe(F.lit(lang).cast("string")) & (F.col("bound") >= least.get(lang, float("-inf"))))
        out = scores(written(bound.where(able)))
    dropped(types.sparkSession, types)
    return ranked(out).where(F.col("rank") <= k)


def balanced_top(terms: DataFrame, k: int | None = None, by: str = "score") -> DataFrame:
    """The same number of best terms in every language; by default as many as the smallest language has."""
    if k is None:
        k = terms.groupBy("lang").count().agg(F.min("count")).first()[0] or 0
    return ranked(terms, by).where(F.col("rank") <= k)


#: Context words of at most this many (language, word) rows are sent to all tasks; beyond, all neighbours are joined.
CONTEXT_WORDS = 500_000


def context_weighted(terms: DataFrame, tagged: DataFrame, alpha: float = 0.8, top: int = 100, most_words: int = CONTEXT_WORDS) -> DataFrame:
    """Second-stage score: alpha * termhood + (1 - alpha) * weight of the words next to a term's occurrences.

    A neighbour word weighs the share of the ``top`` best terms of its language that it stands next to.  Neighbours are looked
    up in the sentence's own row: first those of the best terms alone, then, by the few words that have a weight, those of
    all; one number a term is exchanged, never sentences or pairs of terms and words."""
    spark = terms.sparkSession
    rows = tagged.select("lang", "tokens", "tags").where("lang is not null")
    best = {(r["lang"], r["term_key"]) for r in ranked(terms).where(F.col("rank") <= top).select("lang", "term_key").where("lang is not null").collect()}
    asked = spark.sparkContext.broadcast(best)

    def neighbours(batches):
        known: dict = {}
        for b in batches:
            yield _batch(window_counts(*b.columns, NOUN_PATTERN, 2, 6, known, asked=asked.value), ("lang", "term_key", "word"), (pa.string(), pa.string(), pa.string()))

    near = rows.mapInArrow(neighbours, "lang string, term_key string, word string")
    weight = materialize(near.groupBy("lang", "word").agg(F.count_distinct("term_key").alias("k")))
    if weight.limit(most_words + 1).count() > most_words:
        at = windows(tagged).join(tagged.select("sent_id", "tokens"), "sent_id")
        words = at.select("lang", "term_key", F.explode(F.array_compact(F.array(F.get("tokens", (F.col("start") - 1).cast("int")), F.get("tokens", (F.col("start") + F.col("n")).cast("int"))))).alias("word"))
        sums = words.join(weight, ["lang", "word"]).select("lang", "term_key", "k")
    else:
        worth = spark.sparkContext.broadcast({(r["lang"], r["word"]): r["k"] for r in weight.collect()})

        def weighed(batches):
            known: dict = {}
            for b in batches:
                yield _batch(window_counts(*b.columns, NOUN_PATTERN, 2, 6, known, worth=worth.value), ("lang", "term_key", "k"), (pa.string(), pa.string(), pa.int64()))

        sums = rows.mapInArrow(weighed, "lang string, term_key string, k long")
    context = sums.groupBy("lang", "term_key").agg((F.sum("k") / F.lit(float(top))).alias("context"))
    out = terms.join(context, ["lang", "term_key"], "left")
    return out.select("lang", "term_key", "score", F.round(alpha * F.col("score") + (1 - alpha) * F.coalesce("context", F.lit(0.0)), 6).alias("weighted"))


def _batch(rows: list[tuple], names: tuple, types: tuple) -> pa.RecordBatch:
    columns = zip(*rows, strict=True) if rows else [()] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], list(names))

"""Twin corpora: bitexts derived from the given tables, with a target side of known inverse and known truth."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import dedup_sentences, md5_number, sentences, tag, tokenize
from .vectors import number, twins

VOWELS, ACCENTED = "aeiou", "áéíóú"
LOAN, NATIVE = "ŵ", "ø"


def order_sources(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """(sent_id, src, tags, swapped): one sentence an order; its part names as adjective and noun, a break token
    after odd lines; ``swapped`` has the noun first.  One join, one aggregate."""
    rows = lineitem.select(F.col("l_orderkey").alias("sent_id"), "l_linenumber", "l_partkey", F.lower("l_linestatus").alias("brk")).join(
        part.select(F.col("p_partkey").alias("l_partkey"), F.split("p_name", " ").alias("w")), "l_partkey"
    )
    one = F.struct("l_linenumber", "l_partkey", "brk", F.col("w")[0].alias("a"), F.col("w")[1].alias("b"))
    lines = rows.groupBy("sent_id").agg(F.array_sort(F.collect_list(one)).alias("lines"))
    odd = lambda x: x["l_linenumber"] % 2 == 1
    side = lambda p, q: F.flatten(F.transform("lines", lambda x: F.when(odd(x), F.array(x[p], x[q], x["brk"])).otherwise(F.array(x[p], x[q]))))
    return lines.select("sent_id", side("a", "b").alias("src"), F.array_join(F.transform("lines", lambda x: F.when(odd(x), "JNX").otherwise("JN")), "").alias("tags"), side("b", "a").alias("swapped"))


def role(w: Column) -> Column:
    """The target form of a word by its hash: shared letters, loan script, or a native ending."""
    h = md5_number(w)
    accented = F.translate(w, VOWELS, ACCENTED)
    return F.when(h % 10 <= 6, accented).when(h % 10 <= 8, F.concat(F.lit(LOAN), F.reverse(w))).otherwise(F.concat(accented, F.lit(NATIVE)))


def is_right(src: Column, tgt: Column) -> Column:
    """Whether a pair of marked terms of the prose corpus is true: the target spells the source's words in order,
    wherever its own boundaries stand."""
    return F.replace(tgt, F.lit("__"), F.lit("")) == F.array_join(F.transform(F.split(src, "__"), role), "")


def _parts(word: str) -> list[str]:
    """The target form of a word, as ``role``, cut in two if the word is long and its hash says so."""
    h = number(word)
    accented = word.translate(str.maketrans(VOWELS, ACCENTED))
    r = accented if h % 10 <= 6 else LOAN + word[::-1] if h % 10 <= 8 else accented + NATIVE
    half = len(r) // 2
    return [r[:half], r[half:]] if len(word) >= 8 and h // 10 % 3 == 0 else [r]


def twin_tokens(tokens: Column) -> Column:
    """The target side: roles by hash (shared, loan, native), long tokens cut in two, some neighbours merged.

    In Arrow batches: hashes are taken once for each word and pair of parts of a batch."""

    @F.arrow_udf("array<string>")
    def target(tokens):
        return twins(tokens, _parts)

    return target(tokens)


def order_bitext(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """(sent_id, src, tgt, tags)."""
    return order_sources(lineitem, part).select("sent_id", "src", twin_tokens(F.col("swapped")).alias("tgt"), "tags")


def prose_bitext(docs: DataFrame, least: int = 3, most: int = 80) -> DataFrame:
    """(sent_id, lang, src, tgt, tags) of distinct sentences of ``least`` to ``most`` tokens in each language."""
    toks = sentences(docs).select("sent_id", "lang", tokenize(F.col("raw")).alias("src")).where(F.size("src").between(least, most))
    one = dedup_sentences(toks, "lang", "src")
    return one.select("sent_id", "lang", "src", twin_tokens(F.col("src")).alias("tgt"), tag(F.col("src"), F.col("lang")).alias("tags"))


def control_pairs(conversations: DataFrame) -> DataFrame:
    """Paired, not parallel: a user's turn and the assistant's next one."""
    user = conversations.where("role = 'user'").select("conv_id", "turn", tokenize(F.col("text")).alias("src"))
    reply = conversations.where("role = 'assistant'").select("conv_id", (F.col("turn") - 1).alias("turn"), tokenize(F.col("text")).alias("tgt"))
    return user.join(reply, ["conv_id", "turn"]).select((F.col("conv_id") * 1000 + F.col("turn")).alias("sent_id"), "src", "tgt")


def truth_terms(part: DataFrame) -> DataFrame:
    """(src_term, tgt_term, src_words, tgt_words, shared): the true pairs of the order corpus, where a name's own
    tokens are neither cut into nor merged with its neighbours."""
    names = part.select(F.split("p_name", " ").alias("w")).distinct()
    out = names.select(F.array_join("w", "__").alias("src_term"), F.size("w").cast("long").alias("src_words"), twin_tokens(F.reverse("w")).alias("t"), F.forall("w", lambda x: md5_number(x) % 10 <= 6).alias("shared"))
    return out.select("src_term", F.array_join("t", "__").alias("tgt_term"), "src_words", F.size("t").cast("long").alias("tgt_words"), "shared")

"""Sentences, tokens, tags and the small predicates over marked tokens, all as columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.vectors import letters

MARK = "__"
#: More than an array can hold: sent_id is doc_id times this, plus the piece's number; document ids must stay below 2**32.
PIECES = 1 << 31

#: Function words by language (fixed list).
STOP_WORDS = {
    "en": "the of and to in is that it for was with as on be at by are this from an or".split(),
    "de": "der die und den von zu mit das ist im ein eine auf dem nicht des sich als auch es an".split(),
    "es": "de la que el en y los se del las un por con una su para es al lo como".split(),
    "fr": "de la le et les des en un du une que est pour qui dans par sur pas au il".split(),
}
#: Endings that make an adjective, by language.
ADJECTIVE_ENDINGS = {"en": ("ble", "ing"), "de": ("lich",), "es": ("ado",), "fr": ("eux", "ier")}
#: Tags of two common tag sets as letters (J adjective, N noun, X other); verbal nouns count as nouns.
TAG_NAMES = {"JJ": "J", "JJR": "J", "NN": "N", "NNS": "N", "NNP": "N", "VBG": "N", "VB": "X", "IN": "X", "DT": "X", "VA": "J", "NR": "N", "NT": "N", "VV": "X", "ADJ": "J", "NOUN": "N", "PROPN": "N"}


def sentences(df: DataFrame, text: str = "text", key: str = "doc_id", keep: tuple[str, ...] = ("lang",)) -> DataFrame:
    """(sent_id, key, ordinal, kept columns, raw): pieces between sentence ends; row-local."""
    pieces = df.select(key, *keep, F.posexplode(F.split(F.coalesce(F.col(text), F.lit("")), r"[.!?\n]+")).alias("ordinal", "raw"))
    return pieces.select((F.col(key) * PIECES + F.col("ordinal")).alias("sent_id"), key, F.col("ordinal").cast("long").alias("ordinal"), *keep, "raw")


def tokenize(raw: Column, scheme: str = "letters", lower: bool = True) -> Column:
    """Tokens of a sentence: letter runs, white-space runs, or single characters that aren't white space."""
    raw = F.lower(raw) if lower else raw
    if scheme == "char":
        parts = F.split(F.regexp_replace(raw, r"\s+", ""), "")
    else:
        parts = F.split(raw, {"letters": r"[^\p{L}]+", "whitespace": r"\s+"}[scheme])
    return F.filter(parts, lambda t: t != "")


def tag_letter(token: Column, lang: Column) -> Column:
    """S stop word, X other short word, J adjective, N noun: lexicon first, then endings, then length."""
    stop = adjective = F.lit(False)
    for code, words in STOP_WORDS.items():
        stop = stop | ((lang == code) & token.isin(words))
        for ending in ADJECTIVE_ENDINGS[code]:
            adjective = adjective | ((lang == code) & F.endswith(token, F.lit(ending)))
    return F.when(stop, "S").when(F.length(token) < 5, "X").when(adjective, "J").otherwise("N")


def _letter(word: str | None, lang: str | None) -> str:
    """As ``tag_letter``."""
    if word is None:
        return "N"
    if word in STOP_WORDS.get(lang, ()):
        return "S"
    if len(word) < 5:
        return "X"
    return "J" if word.endswith(ADJECTIVE_ENDINGS.get(lang, ())) else "N"


def tag(tokens: Column, lang: Column) -> Column:
    """One letter a token, joined, so that a tag pattern is a regular expression.

    In Arrow batches: a word is looked at once a batch, while lambdas of the engine would run for each token."""

    @F.arrow_udf("string")
    def tags(tokens, lang):
        return letters(tokens, lang, _letter)

    return tags(tokens, lang)


def map_tags(tags: Column) -> Column:
    """Tag names of a tagger to letters; unknown names to X."""
    names = F.create_map(*(F.lit(x) for pair in TAG_NAMES.items() for x in pair))
    return F.array_join(F.transform(tags, lambda t: F.coalesce(F.try_element_at(names, t), F.lit("X"))), "")


def tagged_sentences(docs: DataFrame) -> DataFrame:
    """(sent_id, doc_id, lang, tokens, tags) of documents; sentences without tokens are left out."""
    out = sentences(docs).withColumn("tokens", tokenize(F.col("raw"))).where(F.size("tokens") > 0)
    return out.select("sent_id", "doc_id", "lang", "tokens", tag(F.col("tokens"), F.col("lang")).alias("tags"))


def clean_pairs(bitext: DataFrame, least: int = 1, most: int = 80) -> DataFrame:
    """Pairs with a length between the bounds on both sides."""
    return bitext.where(F.size("src").between(least, most) & F.size("tgt").between(least, most))


def extract_exact(df: DataFrame, sizes: dict[str, int], seed: str = "7", key: str = "sent_id") -> DataFrame:
    """(key, split): disjoint random extractions of exactly these sizes (fewer only if the rows run out).

    The rows that come first by a hash of the key are the sample; only so many as are asked for meet in one task."""
    order = [F.md5(F.concat(F.lit(seed), F.col(key).cast("string")).cast("binary")), F.col(key)]
    first = df.select(key).orderBy(*order).limit(sum(sizes.values()))
    placed = first.withColumn("_at", F.row_number().over(Window.orderBy(*order)))
    split, until = F.lit(None).cast("string"), 0
    for name, n in sizes.items():
        split = F.coalesce(split, F.when(F.col("_at").between(until + 1, until + n), F.lit(name)))
        until += n
    return placed.select(key, split.alias("split"))


def dedup_sentences(df: DataFrame, *columns: str) -> DataFrame:
    """One row, that of the smallest sent_id, for each distinct content."""
    return df.groupBy(*columns).agg(F.min("sent_id").alias("sent_id"))


def is_marked(token: Column) -> Column:
    return F.contains(token, F.lit(MARK))


def n_words(token: Column) -> Column:
    return F.size(F.split(token, MARK))


def strip_marks(token: Column) -> Column:
    return F.replace(token, F.lit(MARK), F.lit(""))


def in_bucket(key: Column, cut: int, of: int = 100, salt: str = "") -> Column:
    """Portable hash bucket: the first eight hex digits of md5 modulo ``of``, below ``cut``."""
    return md5_number(F.concat(F.lit(salt), key.cast("string"))) % of < cut


def md5_number(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def script_class(term: Column, ideograph: str = r"\x{3400}-\x{9fff}\x{3005}", loan: str = r"\x{30a0}-\x{30ff}", native: str = r"\x{3040}-\x{309f}") -> Column:
    """Class of a target term by the scripts its letters belong to."""
    bare = strip_marks(term)
    has = lambda ranges: bare.rlike(f"[{ranges}]")
    return (
        F.when(bare.rlike(f"^[{ideograph}]+$"), "ideograph")
        .when(has(loan) & ~has(native), "loan")
        .when(has(ideograph) & has(native) & ~has(loan), "ideograph+native")
        .when(has(ideograph) & has(native) & has(loan), "ideograph+native+loan")
        .otherwise("other")
    )

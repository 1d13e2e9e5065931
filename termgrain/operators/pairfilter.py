"""Filters over aligned pairs, character conversion, and the union of what they keep."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import is_marked, n_words, script_class, strip_marks

RATIOS = (1.0, 1.5, 2.0, 2.5)
#: Letters of the twin corpora by role.
TWIN_SCRIPTS = {"ideograph": "a-zßàáâäæçèéêëìíîïñòóôöùúûüÿœ", "loan": "ŵ", "native": "ø"}
#: Code-point ranges of real text in three scripts, for targets that are not twins.
CJK_SCRIPTS = {"ideograph": r"\x{3400}-\x{9fff}\x{3005}", "loan": r"\x{30a0}-\x{30ff}", "native": r"\x{3040}-\x{309f}"}
#: Character map by origin: variant letters, other diacritics, letters proper to the target (fixed table).
CHARMAP = {1: ("áéíóú", "aeiou"), 2: ("àâäçèêëîïñôöùûüßœ", "aaaceeeiinoouuuso"), 3: ("ŵø", "wo")}


def both_marked(df: DataFrame) -> DataFrame:
    return df.where(is_marked(F.col("src")) & is_marked(F.col("tgt")))


def least_prob() -> Column:
    return F.least("p_ts", "p_st")


def filter_a(probs: DataFrame, threshold: float) -> DataFrame:
    """Both sides marked, both probabilities at least the threshold."""
    return both_marked(probs).where(least_prob() >= threshold)


def ratio_expr() -> Column:
    s, t = n_words(F.col("src")), n_words(F.col("tgt"))
    return F.greatest(s, t) / F.least(s, t)


def has_native(scripts=TWIN_SCRIPTS) -> Column:
    return strip_marks(F.col("tgt")).rlike(f"[{scripts['native']}]")


def filter_b(pairs: DataFrame, ratio: float = 2.0, scripts=TWIN_SCRIPTS) -> DataFrame:
    """Lengths in words within the ratio, and no native-script letter in the target."""
    return pairs.where((ratio_expr() <= ratio) & ~has_native(scripts))


def sweep(pairs: DataFrame) -> DataFrame:
    """(p, n): pairs at every threshold 0.0 .. 0.9 in one pass: a bucket each, then sums from the top."""
    bucket = F.least(F.floor(least_prob() * 10 + 1e-9), F.lit(9)).cast("int")
    counts = pairs.groupBy(bucket.alias("b")).count()
    grid = pairs.sparkSession.range(10).select(F.col("id").cast("int").alias("b"))
    # ten rows: one task is enough
    order = Window.orderBy(F.desc("b")).rowsBetween(Window.unboundedPreceding, 0)
    return grid.join(counts, "b", "left").select((F.col("b") / 10).cast("decimal(2,1)").alias("p"), F.sum(F.coalesce("count", F.lit(0))).over(order).alias("n"))


def reject_reasons(probs: DataFrame, threshold: float = 0.6, ratio: float = 2.0) -> DataFrame:
    """(src, tgt, reasons): why a pair isn't kept, in a fixed order; empty if it is."""
    reasons = F.array_compact(
        F.array(
            F.when(~(is_marked(F.col("src")) & is_marked(F.col("tgt"))), "not multi-word"),
            F.when(least_prob() < threshold, "below threshold"),
            F.when(ratio_expr() > ratio, "length ratio"),
            F.when(has_native(), "native script"),
        )
    )
    return probs.select("src", "tgt", F.array_join(reasons, ",").alias("reasons"))


def script_distribution(pairs: DataFrame, scripts=TWIN_SCRIPTS) -> DataFrame:
    """(class, n, share) of the target terms."""
    counts = pairs.groupBy(script_class(F.col("tgt"), **scripts).alias("class")).agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n").alias("total"))
    return counts.crossJoin(F.broadcast(total)).select("class", "n", F.round(F.col("n") / F.col("total"), 6).alias("share"))


def either_marked(df: DataFrame) -> DataFrame:
    return df.where(is_marked(F.col("src")) | is_marked(F.col("tgt")))


def all_shared(df: DataFrame, scripts=TWIN_SCRIPTS) -> DataFrame:
    """Targets made of shared-script letters only."""
    return df.where(strip_marks(F.col("tgt")).rlike(f"^[{scripts['ideograph']}]+$"))


def charmap(origins=(1, 2, 3)) -> tuple[str, str]:
    """The two alphabets of the map; a character of several origins is mapped as the first says."""
    seen: dict[str, str] = {}
    for o in origins:
        for a, b in zip(*CHARMAP[o], strict=True):
            seen.setdefault(a, b)
    return "".join(seen), "".join(seen.values())


def convert(column: Column, origins=(1, 2, 3)) -> Column:
    frm, to = charmap(origins)
    return F.translate(column, frm, to) if frm else column


def triples(df: DataFrame, origins=(1, 2, 3)) -> DataFrame:
    return df.select("src", "tgt", convert(F.col("tgt"), origins).alias("converted"))


def conversion_pairs(align: DataFrame, origins=(1, 2, 3), scripts=TWIN_SCRIPTS) -> DataFrame:
    """Alignments of which either side is marked, whose target is of shared letters and, converted, spells the source."""
    kept = triples(all_shared(either_marked(align), scripts), origins)
    return kept.where(strip_marks(F.col("converted")) == strip_marks(F.col("src")))


def conversion_origin(align: DataFrame) -> DataFrame:
    """(src, tgt, origin): 0 if equal without conversion, else the first origin up to which conversion suffices."""
    same = lambda origins: strip_marks(convert(F.col("tgt"), origins)) == strip_marks(F.col("src"))
    origin = F.when(same(()), 0).when(same((1,)), 1).when(same((1, 2)), 2).when(same((1, 2, 3)), 3)
    return either_marked(align).select("src", "tgt", origin.alias("origin")).where("origin is not null")


def third_case(align: DataFrame, scripts=TWIN_SCRIPTS, origins=(1, 2, 3)) -> DataFrame:
    """(src, tgt, kind): alignments with a marked side whose target holds loan script (``loan``), or is of shared
    letters and yet, converted, doesn't spell the source (``unshared``): left to future methods."""
    bare = strip_marks(F.col("tgt"))
    loan = bare.rlike(f"[{scripts['loan']}]")
    unshared = bare.rlike(f"^[{scripts['ideograph']}]+$") & (convert(bare, origins) != strip_marks(F.col("src")))
    return either_marked(align).select("src", "tgt", F.when(loan, "loan").when(unshared, "unshared").alias("kind")).where("kind is not null")


def level(pairs: DataFrame) -> Column:
    """The highest tenth that both probabilities reach, 0 .. 9."""
    return F.least(F.floor(least_prob() * 10 + 1e-9), F.lit(9)).cast("long")


def judged_sweep(probs: DataFrame, right: Column, ratio: float = 2.0, scripts=TWIN_SCRIPTS, origins=(1, 2, 3)) -> DataFrame:
    """(p, and for the pairs by threshold alone, with filter b, and joined with those of conversion: their number and
    how many are ``right``), at ten thresholds in one pass: every pair counts up to its own level, a pair of
    conversion at all."""
    a = is_marked(F.col("src")) & is_marked(F.col("tgt"))
    b = a & (ratio_expr() <= ratio) & ~has_native(scripts)
    bare = strip_marks(F.col("tgt"))
    c = (is_marked(F.col("src")) | is_marked(F.col("tgt"))) & bare.rlike(f"^[{scripts['ideograph']}]+$") & (convert(bare, origins) == strip_marks(F.col("src")))
    kinds = F.struct(
        F.when(a, level(probs)).otherwise(-1).alias("a"), F.when(b, level(probs)).otherwise(-1).alias("ab"), F.when(c, 9).when(b, level(probs)).otherwise(-1).alias("abc"),
    )
    counts = probs.select(kinds.alias("k"), right.alias("good")).groupBy("k", "good").agg(F.count("*").alias("n"))  # at most 2 * 11**3 rows
    grid = probs.sparkSession.range(10).select(F.col("id").alias("t"))
    at = F.broadcast(grid).crossJoin(counts)
    total = lambda kind, only: F.coalesce(F.sum(F.when((F.col(f"k.{kind}") >= F.col("t")) & (F.col("good") if only else F.lit(True)), F.col("n"))), F.lit(0))
    columns = [total(kind, only).alias(f"{name}_{kind}") for kind in ("a", "ab", "abc") for name, only in (("n", False), ("right", True))]
    out = at.groupBy("t").agg(*columns)
    return out.select((F.col("t") / 10).cast("decimal(2,1)").alias("p"), *(c for c in out.columns if c != "t"))


def combine(ab: DataFrame, c: DataFrame) -> DataFrame:
    """(src, tgt, by_filter, by_conversion): the distinct union with the origin of each pair."""
    flag = lambda df, x: df.select("src", "tgt", F.lit(x).alias("by_filter"), F.lit(not x).alias("by_conversion"))
    return flag(ab, True).unionByName(flag(c, False)).groupBy("src", "tgt").agg(F.bool_or("by_filter").alias("by_filter"), F.bool_or("by_conversion").alias("by_conversion"))

"""Accuracy measures: BLEU from per-sentence statistics, paired significance, precision with its interval."""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import md5_number

ORDER = 4
STATS = (*(f"m{n}" for n in range(1, ORDER + 1)), *(f"t{n}" for n in range(1, ORDER + 1)), "c", "r")


def _grams(column: str, n: int) -> Column:
    return F.expr(f"case when size({column}) >= {n} then transform(sequence(1, size({column}) - {n - 1}), i -> array_join(slice({column}, i, {n}), ' ')) else array() end")


def bleu_stats(pairs: DataFrame) -> DataFrame:
    """Ten sums a sentence (matched and total n-grams of each order, both lengths) from (sent_id, hyp, ref).

    Row-local: the clipped matches of an order are the sum over distinct n-grams of the smaller count."""

    def matched(n):
        hyp, ref = _grams("hyp", n), _grams("ref", n)
        count = lambda grams, g: F.size(F.filter(grams, lambda x: x == g))
        both = F.transform(F.array(F.struct(hyp.alias("h"), ref.alias("r"))), lambda s: F.aggregate(F.array_intersect(s["h"], s["r"]), F.lit(0), lambda a, g: a + F.least(count(s["h"], g), count(s["r"], g))))
        return both[0].cast("long")

    return pairs.select(
        "sent_id",
        *(matched(n).alias(f"m{n}") for n in range(1, ORDER + 1)),
        *(F.greatest(F.size("hyp") - (n - 1), F.lit(0)).cast("long").alias(f"t{n}") for n in range(1, ORDER + 1)),
        F.size("hyp").cast("long").alias("c"),
        F.size("ref").cast("long").alias("r"),
    )


def bleu_expr(smooth: bool = False) -> Column:
    """BLEU from the ten sums; 0 where an order has no match.  ``smooth`` adds one to orders above the first."""
    one = F.lit(1 if smooth else 0)
    logs = [F.log((F.col(f"m{n}") + (one if n > 1 else 0)) / (F.col(f"t{n}") + (one if n > 1 else 0))) for n in range(1, ORDER + 1)]
    brevity = F.when(F.col("c") > F.col("r"), F.lit(1.0)).otherwise(F.exp(1 - F.col("r") / F.col("c")))
    least = reduce(F.least, [F.col(f"m{n}") + (one if n > 1 else 0) for n in range(1, ORDER + 1)]) if not smooth else F.col("m1")
    return F.when((least > 0) & (F.col("c") > 0), brevity * F.exp(reduce(add, logs) / ORDER)).otherwise(F.lit(0.0))


def bleu(pairs: DataFrame) -> DataFrame:
    return bleu_stats(pairs).agg(*(F.sum(x).alias(x) for x in STATS)).select(F.round(bleu_expr(), 6).alias("bleu"), "c", "r")


def replicate_stats(stats: DataFrame, replicates: int, seed: str = "7") -> DataFrame:
    """(replicate, system, ten sums): sentence multiplicities are Poisson(1) by hash, the same for every system.

    ``stats`` has a column ``system``.  Only the ten numbers of a sentence are repeated, never its text."""
    u = md5_number(F.concat_ws("|", F.lit(seed), F.col("replicate").cast("string"), F.col("sent_id").cast("string"))) / F.lit(float(1 << 32))
    # cumulative Poisson(1) probabilities (fixed values)
    times = reduce(add, [F.when(u >= p, 1).otherwise(0) for p in (0.367879441, 0.735758882, 0.919698603, 0.981011843, 0.996340153, 0.999405815)])
    rows = stats.withColumn("replicate", F.explode(F.sequence(F.lit(1), F.lit(replicates)))).withColumn("k", times).where("k > 0")
    return rows.groupBy("replicate", "system").agg(*(F.sum(F.col(x) * F.col("k")).alias(x) for x in STATS))


def paired_bootstrap(stats: DataFrame, new: str, old: str, replicates: int = 1000, seed: str = "7") -> DataFrame:
    """(replicates, not_better, p): share of replicates in which the new system doesn't beat the old one."""
    per = replicate_stats(stats, replicates, seed).select("replicate", "system", bleu_expr().alias("bleu"))
    side = per.groupBy("replicate").agg(F.max(F.when(F.col("system") == new, F.col("bleu"))).alias("a"), F.max(F.when(F.col("system") == old, F.col("bleu"))).alias("b"))
    return side.agg(F.count("*").alias("replicates"), F.count_if(F.col("a") <= F.col("b")).alias("not_better")).withColumn("p", F.round(F.col("not_better") / F.col("replicates"), 6))


def approx_randomization(stats: DataFrame, new: str, old: str, rounds: int = 1000, seed: str = "7") -> DataFrame:
    """(rounds, as_large, p): swaps the systems' outputs sentence by sentence by a hash bit."""
    wide = stats.where(F.col("system") == new).alias("a").join(stats.where(F.col("system") == old).alias("b"), "sent_id")
    observed = wide.agg(*(F.sum(F.col(f"a.{x}") * F.lit(1)).alias(x) for x in STATS)).select(bleu_expr().alias("x")).crossJoin(wide.agg(*(F.sum(f"b.{x}").alias(x) for x in STATS)).select(bleu_expr().alias("y")))
    rows = wide.select("sent_id", *(F.col(f"a.{x}").alias(f"a_{x}") for x in STATS), *(F.col(f"b.{x}").alias(f"b_{x}") for x in STATS)).withColumn("round", F.explode(F.sequence(F.lit(1), F.lit(rounds))))
    swap = md5_number(F.concat_ws("|", F.lit(seed), F.col("round").cast("string"), F.col("sent_id").cast("string"))) % 2 == 1
    sums = rows.groupBy("round").agg(*(F.sum(F.when(swap, F.col(f"b_{x}")).otherwise(F.col(f"a_{x}"))).alias(f"a_{x}") for x in STATS), *(F.sum(F.when(swap, F.col(f"a_{x}")).otherwise(F.col(f"b_{x}"))).alias(f"b_{x}") for x in STATS))
    scored = sums.select("round", *(F.col(f"a_{x}").alias(x) for x in STATS), *(F.col(f"b_{x}") for x in STATS)).withColumn("x2", bleu_expr()).select("round", "x2", *(F.col(f"b_{x}").alias(x) for x in STATS)).withColumn("y2", bleu_expr())
    out = scored.crossJoin(F.broadcast(observed)).agg(F.count("*").alias("rounds"), F.count_if(F.abs(F.col("x2") - F.col("y2")) >= F.abs(F.col("x") - F.col("y"))).alias("as_large"))
    return out.withColumn("p", F.round((F.col("as_large") + 1) / (F.col("rounds") + 1), 6))


def against(stats: DataFrame, baseline: str, replicates: int = 200, seed: str = "7") -> DataFrame:
    """(system, bleu, c, r, p_bootstrap, p_randomization) from the ten sums of every sentence of every system: BLEU, and
    how likely so great a lead over ``baseline`` is by chance, both ways.  Null for the baseline itself.

    Only the ten numbers are repeated, once a replicate; both tests draw the same for all systems."""
    total = stats.groupBy("system").agg(*(F.sum(x).alias(x) for x in STATS)).select("system", F.round(bleu_expr(), 6).alias("bleu"), "c", "r")
    per = replicate_stats(stats, replicates, seed).select("replicate", "system", bleu_expr().alias("x"))
    base = per.where(F.col("system") == baseline).select("replicate", F.col("x").alias("y"))
    boot = per.where(F.col("system") != baseline).join(base, "replicate").groupBy("system").agg(F.round(F.count_if(F.col("x") <= F.col("y")) / F.count("*"), 6).alias("p_bootstrap"))
    old = stats.where(F.col("system") == baseline).select("sent_id", *(F.col(x).alias(f"b_{x}") for x in STATS))
    rows = stats.where(F.col("system") != baseline).join(old, "sent_id").withColumn("round", F.explode(F.sequence(F.lit(0), F.lit(replicates))))
    # round 0 swaps nothing: the lead as observed
    swap = (F.col("round") > 0) & (md5_number(F.concat_ws("|", F.lit(seed), F.col("round").cast("string"), F.col("sent_id").cast("string"))) % 2 == 1)
    sums = rows.groupBy("system", "round").agg(*(F.sum(F.when(swap, F.col(f"b_{x}")).otherwise(F.col(x))).alias(x) for x in STATS), *(F.sum(F.when(swap, F.col(x)).otherwise(F.col(f"b_{x}"))).alias(f"b_{x}") for x in STATS))
    first = sums.select("system", "round", bleu_expr().alias("x"), *(F.col(f"b_{x}") for x in STATS))
    lead = first.select("system", "round", "x", *(F.col(f"b_{x}").alias(x) for x in STATS)).select("system", "round", F.abs(F.col("x") - bleu_expr()).alias("lead"))
    seen = lead.where("round = 0").select("system", F.col("lead").alias("observed"))
    rand = lead.where("round > 0").join(seen, "system").groupBy("system").agg(F.round((F.count_if(F.col("lead") >= F.col("observed")) + 1) / (F.count("*") + 1), 6).alias("p_randomization"))
    return total.join(boot, "system", "left").join(rand, "system", "left")


def span_usage(decoded: DataFrame) -> DataFrame:
    """(words, spans) of the source spans in ``trace``."""
    spans = decoded.select(F.explode("trace").alias("span")).select(F.split("span", "-").alias("s"))
    return spans.groupBy((F.col("s")[1].cast("long") - F.col("s")[0].cast("long")).alias("words")).agg(F.count("*").alias("spans"))


def wilson(correct: Column, n: Column, z: float = 1.96) -> tuple[Column, Column]:
    """The Wilson interval of a share."""
    p = correct / n
    mid, half = p + z * z / (2 * n), z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n))
    return (mid - half) / (1 + z * z / n), (mid + half) / (1 + z * z / n)

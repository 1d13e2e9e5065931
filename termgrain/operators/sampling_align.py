"""Sampling aligner: perfect alignments in many small random sub-corpora ("draws").

Draws address their sentences by hash, so the work is the sum of the draws' sizes, not sentences times
draws, and any number of partitions gives the same draws.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import md5_number
from ..sources.store import dropped, mapped_folder, materialize, written
from .vectors import draw_groups, draw_pairs, pair_groups, store_sentences

BUCKETS = 64
LARGEST = 1000
#: Slots of all draws together for each sentence, where the number of draws follows the corpus; about exp(-10) of
#: the sentences are then never drawn.
PER_SENTENCE = 10.0
#: Sizes whose weights are held at once where no size is left out.
SIZES_AT_ONCE = 1 << 16
#: Bytes of a coded corpus (8 a token) that draws look their sentences up in, in mapped files of the shared folder; beyond, sentences
#: are joined to the draws.
MAPPED_BYTES = 16 << 30


def size_weights(sentences: int, largest: int = LARGEST) -> list[float]:
    """Cumulative weights of the draw sizes 1, 2, ... ``largest``; small draws far more often.  The sizes beyond, together
    under a thousandth, are left out; ``size_blocks`` has them all."""
    top = max(1, min(largest, sentences - 1))
    raw = [-1.0 / (k * math.log1p(-k / sentences)) if k < sentences else 1.0 for k in range(1, top + 1)]
    total, at, out = sum(raw), 0.0, []
    for w in raw:
        at += w / total
        out.append(round(at, 12))
    return out


def _sums(sentences: int, block: int, before: float) -> np.ndarray:
    """Sums of the weights of all sizes up to each of a block's sizes; ``before`` is that of the blocks before."""
    k = np.arange(1 + block * SIZES_AT_ONCE, 1 + min(max(1, sentences - 1), (block + 1) * SIZES_AT_ONCE), dtype=np.float64)
    w = -1.0 / (k * np.log1p(-k / sentences)) if sentences > 1 else np.ones(1)
    return np.cumsum(np.concatenate([[before], w]))[1:]


def size_blocks(sentences: int) -> tuple[np.ndarray, float]:
    """(the sums of weights before each block of sizes, and of all; the mean size) of every draw size from 1 to one less than
    the sentences.  One block is held at a time, so memory doesn't follow the corpus."""
    ends = [0.0]
    for block in range(-(-max(1, sentences - 1) // SIZES_AT_ONCE)):
        ends.append(float(_sums(sentences, block, ends[-1])[-1]))
    beyond = sum(float((1.0 - np.round(_sums(sentences, block, before) / ends[-1], 12)).sum()) for block, before in enumerate(ends[:-1]))
    return np.array(ends), 1.0 + beyond


def draws_for(sentences: int, per_sentence: float = PER_SENTENCE, largest: int | None = LARGEST) -> int:
    """How many draws hold ``per_sentence`` slots for each sentence in expectation; of all sizes without ``largest``."""
    if largest is None:
        mean = size_blocks(sentences)[1]
    else:
        mean = 1.0 + sum(1.0 - c for c in size_weights(sentences, largest))
    return max(1, math.ceil(per_sentence * sentences / mean))


def dense_ids(df: DataFrame) -> DataFrame:
    """Adds ``idx``, 0 .. rows - 1, without a global sort: by hash bucket, then sent_id inside the bucket."""
    df = df.withColumn("_bucket", md5_number(F.col("sent_id").cast("string")) % BUCKETS)
    counts = df.groupBy("_bucket").count()
    before = counts.alias("a").join(counts.alias("b"), F.col("b._bucket") < F.col("a._bucket"), "left").groupBy("a._bucket").agg(F.coalesce(F.sum("b.count"), F.lit(0)).alias("_offset"))
    order = Window.partitionBy("_bucket").orderBy("sent_id")
    return df.join(F.broadcast(before), "_bucket").withColumn("idx", F.col("_offset") + F.row_number().over(order) - 1).drop("_bucket", "_offset")


def draw_plan(spark, sentences: int, draws: int, seed: str = "7", largest: int | None = LARGEST, first: int = 0) -> DataFrame:
    """(draw, size) for draws first .. first + draws - 1; of all sizes without ``largest``."""
    u = md5_number(F.concat(F.lit(seed + "|"), F.col("id").cast("string"), F.lit("|size"))) / F.lit(float(1 << 32))
    plan = spark.range(first, first + draws).select(F.col("id").alias("draw"), u.alias("u"))
    if largest is None:
        return plan.select("draw", _any_size(sentences)("u").alias("size"))
    cumulative = size_weights(sentences, largest)
    return plan.select("draw", F.least(_position(cumulative, F.col("u")) + 1, F.lit(min(largest, max(1, sentences - 1)))).cast("long").alias("size"))


def _any_size(sentences: int):
    """The size, of all sizes, whose share of the weights a number from 0 to 1 falls in.  Its block is found first, and only the
    blocks that are met are made again."""
    ends, _ = size_blocks(sentences)
    last = np.round(ends[1:] / ends[-1], 12)
    known: dict = {}

    @F.arrow_udf("long")
    def size(u: pa.Array) -> pa.Array:
        asked = u.to_numpy()
        block = np.minimum(np.searchsorted(last, asked), len(last) - 1)
        out = np.empty(len(asked), np.int64)
        for b in np.unique(block).tolist():
            if b not in known:
                for other in [k for k in known if k]:  # small sizes are met in every batch
                    del known[other]
                known[b] = np.round(_sums(sentences, b, ends[b]) / ends[-1], 12)
            own = block == b
            out[own] = 1 + b * SIZES_AT_ONCE + np.minimum(np.searchsorted(known[b], asked[own]), len(known[b]) - 1)
        return pa.array(out)

    return size


def _position(ascending: list[float], u: Column, plain: int = 8) -> Column:
    """How many of the ascending numbers lie below ``u``: the first few are asked in turn, since most draws are small,
    the others by halving steps."""
    steps = [1 << k for k in reversed(range(len(ascending).bit_length()))]
    padded = F.array(*(F.lit(w) for w in [*ascending, *[math.inf] * (2 * steps[0] - 1 - len(ascending))]))
    halved = F.aggregate(F.array(*(F.lit(s) for s in steps)), F.lit(0), lambda at, s: at + F.when(F.get(padded, at + s - 1) < u, s).otherwise(0))
    out = F.when(u <= ascending[0], 0)
    for k, w in enumerate(ascending[1:plain], 1):
        out = out.when(u <= w, k)
    return out.otherwise(halved)


def _slots(plan: DataFrame, sentences: int, seed: str) -> Column:
    """The sentences of a draw, each once: slot j of draw d takes the sentence hash(d, j) modulo their number."""
    slot = lambda j: md5_number(F.concat_ws("|", F.lit(seed), F.col("draw").cast("string"), j.cast("string"))) % sentences
    return F.array_distinct(F.transform(F.expr("sequence(1L, size)"), slot))


def draw_members(plan: DataFrame, sentences: int, seed: str = "7") -> DataFrame:
    """(draw, idx): slot j of draw d takes the sentence hash(d, j) modulo their number; repeats are dropped.

    A draw's repeats meet in its own row, so nothing is exchanged."""
    return plan.select("draw", F.explode(_slots(plan, sentences, seed)).alias("idx"))


def perfect_groups(members: DataFrame, bitext: DataFrame) -> DataFrame:
    """(draw, src array, tgt array, size): tokens of either side with the same set of member sentences.

    A set is known by its size and sums of two 64-bit hashes of its members, so no task gathers a frequent token's
    sentences: two sets are taken for one with a probability of about 2**-120."""
    own = members.join(bitext.select("idx", "src", "tgt"), "idx")
    side = lambda column, name: own.select("draw", "idx", F.lit(name).alias("side"), F.explode(F.array_distinct(column)).alias("token"))
    mark, other = F.xxhash64("idx"), F.xxhash64(F.lit(7), "idx")
    # the sum of the upper halves and the xor of the whole; sums of 32 bits can't overflow below 2**31 sentences
    signature = [F.count("*").alias("size"), F.bit_xor(mark).alias("x"), F.struct(F.bit_xor(other).alias("o"), F.sum(F.shiftrightunsigned(other, 32)).alias("u")).alias("s")]
    sets = side("src", "s").unionByName(side("tgt", "t")).groupBy("draw", "side", "token").agg(*signature)
    pick = lambda name: F.sort_array(F.collect_list(F.when(F.col("side") == name, F.col("token"))))
    groups = sets.groupBy("draw", "size", "x", "s").agg(pick("s").alias("src"), pick("t").alias("tgt"))
    return groups.where((F.size("src") > 0) & (F.size("tgt") > 0)).select("draw", "src", "tgt", F.col("size").cast("long").alias("size"))


def contiguous_groups(groups: DataFrame, members: DataFrame, bitext: DataFrame, max_tokens: int) -> DataFrame:
    """The groups of at most ``max_tokens`` tokens a side whose tokens stand next to each other, once and in one order,
    in every one of their sentences; ``src`` and ``tgt`` in that order."""
    small = groups.where((F.size("src") <= max_tokens) & (F.size("tgt") <= max_tokens)).withColumn("g", F.monotonically_increasing_id())
    small = materialize(small)
    own = members.join(bitext.select("idx", "src", "tgt"), "idx")

    def ordered(column: str) -> DataFrame:
        wanted = small.select("g", "draw", F.size(column).alias("n"), F.explode(column).alias("token"))
        at = own.select("draw", "idx", F.posexplode(column).alias("pos", "token")).join(wanted, ["draw", "token"])
        lines = at.groupBy("g", "n", "idx").agg(F.count("*").alias("c"), F.min("pos").alias("lo"), F.max("pos").alias("hi"), F.sort_array(F.collect_list(F.struct("pos", "token"))).alias("w"))
        together = (F.col("n") == 1) | ((F.col("c") == F.col("n")) & (F.col("hi") - F.col("lo") + 1 == F.col("n")))
        lines = lines.select("g", together.alias("ok"), F.array_distinct(F.transform("w", lambda x: x["token"])).alias("w"))
        return lines.groupBy("g").agg(F.bool_and("ok").alias("ok"), F.min("w").alias("least"), F.max("w").alias("most")).where("ok and least = most").select("g", F.col("least").alias(column))

    return small.select("g", "draw", "size").join(ordered("src"), "g").join(ordered("tgt"), "g").select("draw", "src", "tgt", "size")


def count_pairs(groups: DataFrame, max_tokens: int = 1) -> DataFrame:
    """(src, tgt, c): groups with at most ``max_tokens`` tokens a side add the size of their sentence set."""
    small = groups.where((F.size("src") <= max_tokens) & (F.size("tgt") <= max_tokens))
    return small.select(F.array_join("src", " ").alias("src"), F.array_join("tgt", " ").alias("tgt"), "size").groupBy("src", "tgt").agg(F.sum("size").alias("c"))


def _mapped(dense: DataFrame, mapped_bytes: int, ordered: bool = False) -> tuple[list[str], DataFrame | None]:
    """(files of the sentences, names (h, token) of their words); no names where the sentences can't be mapped or two words
    share a number."""
    folder = mapped_folder(dense.sparkSession)
    if not folder or 8 * (dense.agg(F.sum(F.size("src") + F.size("tgt"))).first()[0] or 0) > mapped_bytes:
        return [], None
    told = written(dense.select("idx", "src", "tgt").mapInArrow(store_sentences(folder, ordered), "file string, h long, token string"))
    names = written(told.where("h is not null").groupBy("h").agg(F.min("token").alias("token"), F.max("token").alias("other")))
    files = sorted(r["file"] for r in told.where("file is not null").select("file").collect())
    dropped(dense.sparkSession, told)
    if names.where("token <> other").limit(1).count():
        return [], None
    return files, names


def ngram_counts(plan: DataFrame, dense: DataFrame, sentences: int, max_tokens: int, seed: str = "7", mapped_bytes: int = MAPPED_BYTES) -> DataFrame:
    """``count_pairs`` of the ``contiguous_groups`` of all draws.  As in ``pair_counts``, up to ``mapped_bytes`` a draw's sentences
    are looked up and its groups are tested in one task; beyond, all is joined."""
    files, names = _mapped(dense, mapped_bytes, ordered=True)
    if names is None:
        members = draw_members(plan, sentences, seed)
        return count_pairs(contiguous_groups(perfect_groups(members, dense), members, dense, max_tokens), max_tokens)
    groups = plan.select("draw", "size").mapInArrow(draw_groups(files, sentences, seed, max_tokens), "src array<long>, tgt array<long>, size long")
    counts = groups.groupBy("src", "tgt").agg(F.sum("size").alias("c"))
    each = counts.select("src", "tgt", "c", F.posexplode(F.concat("src", "tgt")).alias("pos", "h")).join(names, "h")
    words = each.groupBy("src", "tgt", "c").agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "token"))), lambda w: w["token"]).alias("w"))
    return words.select(F.array_join(F.slice("w", 1, F.size("src")), " ").alias("src"), F.array_join(F.slice("w", F.size("src") + 1, F.size("tgt")), " ").alias("tgt"), "c").groupBy("src", "tgt").agg(F.sum("c").alias("c"))


def pair_counts(plan: DataFrame, dense: DataFrame, sentences: int, seed: str = "7", mapped_bytes: int = MAPPED_BYTES) -> DataFrame:
    """``count_pairs`` of the ``perfect_groups`` of all draws, one token a side; ``dense`` (idx, src, tgt).

    Tokens travel as 64-bit hashes, of which it is made sure that no two tokens share one; a draw's sentences meet once, in
    one task, and its sets are compared there in Arrow batches.  Up to ``mapped_bytes`` the draws look their sentences up
    in mapped files, and no sentence is exchanged; beyond, they are joined.  Memory follows the largest draw."""
    name = lambda side: names.select(F.col("h").alias(side), F.col("token").alias(f"_{side}"))
    named = lambda groups: groups.groupBy("src", "tgt").agg(F.sum("size").alias("c")).join(name("src"), "src").join(name("tgt"), "tgt").select(F.col("_src").alias("src"), F.col("_tgt").alias("tgt"), "c")
    files, names = _mapped(dense, mapped_bytes)
    if names is not None:
        counts = written(named(plan.select("draw", "size").mapInArrow(draw_pairs(files, sentences, seed), "src long, tgt long, size long")))
        dropped(dense.sparkSession, *{f.rsplit("/", 1)[0] for f in files})
        return counts
    tokens = dense.select(F.explode(F.array_distinct(F.concat("src", "tgt"))).alias("token")).distinct()
    names = materialize(tokens.groupBy(F.xxhash64("token").alias("h")).agg(F.min("token").alias("token"), F.count("*").alias("n")))
    if names.where("n > 1").limit(1).count():
        return count_pairs(perfect_groups(draw_members(plan, sentences, seed), dense))
    coded = lambda c: F.transform(F.array_distinct(c), lambda t: F.xxhash64(t))
    own = written(dense.select("idx", coded("src").alias("src"), coded("tgt").alias("tgt")))
    slots = plan.select("draw", _slots(plan, sentences, seed).alias("slots"))
    members = slots.select("draw", (F.size("slots") == 1).alias("alone"), F.explode("slots").alias("idx"))
    # all tokens of a draw of one sentence are in the same set
    rows = members.join(own, "idx").where("not alone or (size(src) = 1 and size(tgt) = 1)").select("draw", "src", "tgt")
    groups = rows.repartition("draw").sortWithinPartitions("draw").mapInArrow(pair_groups, "src long, tgt long, size long")
    return named(groups)


def translation_probs(counts: DataFrame) -> DataFrame:
    """(src, tgt, c, c_s, c_t, p_ts, p_st): shares of each pair among all pairs of its source and of its target.

    Two aggregates joined back, not windows: a frequent token's pairs needn't meet in one task."""
    by_s = counts.groupBy("src").agg(F.sum("c").alias("c_s"))
    by_t = counts.groupBy("tgt").agg(F.sum("c").alias("c_t"))
    out = counts.join(by_s, "src").join(by_t, "tgt")
    return out.select("src", "tgt", "c", "c_s", "c_t", F.round(F.col("c") / F.col("c_s"), 6).alias("p_ts"), F.round(F.col("c") / F.col("c_t"), 6).alias("p_st"))


def align(bitext: DataFrame, draws: int | None = None, seed: str = "7", largest: int = LARGEST, max_tokens: int = 1) -> DataFrame:
    """Counts of one run of draws; ``bitext`` (sent_id, src, tgt).  Without ``draws`` their number follows the corpus."""
    dense = written(dense_ids(bitext.select("sent_id", "src", "tgt")))
    n = dense.count()
    if n == 0:
        return bitext.sparkSession.createDataFrame([], "src string, tgt string, c long")
    if draws is None:
        draws = draws_for(n, largest=largest)
    plan = draw_plan(bitext.sparkSession, n, draws, seed, largest)
    counts = pair_counts(plan, dense, n, seed) if max_tokens == 1 else ngram_counts(plan, dense, n, max_tokens, seed)
    if not set(dense.inputFiles()) & set(counts.inputFiles()):  # draws look their sentences up elsewhere
        dropped(bitext.sparkSession, dense)
    return counts


def align_until(bitext: DataFrame, batch: int, min_new_rate: float, most_batches: int, written, seed: str = "7", largest: int = LARGEST) -> tuple[DataFrame, list[int]]:
    """Batches of draws until a batch's share of new pairs falls below the rate; ``written`` stores a table and
    reads it back.  The driver sees two counts a batch."""
    spark, n = bitext.sparkSession, bitext.count()
    dense = written(dense_ids(bitext.select("sent_id", "src", "tgt")))
    total, new = None, []
    for b in range(most_batches):
        members = draw_members(draw_plan(spark, n, batch, seed, largest, b * batch), n, seed)
        own = written(count_pairs(perfect_groups(members, dense)))
        met = own.count()
        fresh = met if total is None else own.join(total, ["src", "tgt"], "left_anti").count()
        new.append(fresh)
        total = own if total is None else written(total.unionByName(own).groupBy("src", "tgt").agg(F.sum("c").alias("c")))
        if met == 0 or fresh / met < min_new_rate:
            break
    return total, new


def align_full(bitext: DataFrame) -> DataFrame:
    """The whole corpus as one draw: tokens of either side that stand in exactly the same sentences."""
    whole = bitext.select(F.lit(0).cast("long").alias("draw"), F.col("sent_id").alias("idx"))
    return count_pairs(perfect_groups(whole, bitext.select(F.col("sent_id").alias("idx"), "src", "tgt")))


def _present(bitext: DataFrame, least: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The words of either side by sentence, and (src, tgt, both) of the pairs that meet in ``least`` sentences and more.

    A sentence's words stand in one row, so pairs are made and counted there, before the one exchange."""
    once = bitext.select(F.array_distinct("src").alias("s"), F.array_distinct("tgt").alias("t"))
    pairs = once.select(F.explode("s").alias("src"), "t").select("src", F.explode("t").alias("tgt"))
    both = pairs.groupBy("src", "tgt").agg(F.count("*").alias("both")).where(F.col("both") >= least)
    return once.select(F.explode("s").alias("src")), once.select(F.explode("t").alias("tgt")), both


def association(bitext: DataFrame, least: int = 2) -> DataFrame:
    """(src, tgt, both, dice, pmi, log_likelihood) of sentence presence: the plain association baselines."""
    s, t, both = _present(bitext, least)
    out = both.join(s.groupBy("src").agg(F.count("*").alias("n_s")), "src").join(t.groupBy("tgt").agg(F.count("*").alias("n_t")), "tgt")
    out = out.crossJoin(F.broadcast(bitext.agg(F.count("*").cast("double").alias("n"))))
    n, a, x, y = F.col("n"), F.col("both"), F.col("n_s"), F.col("n_t")
    cell = lambda k, row, col: F.when(k > 0, k * F.log(k * n / (row * col))).otherwise(F.lit(0.0))
    likelihood = 2 * (cell(a, x, y) + cell(x - a, x, n - y) + cell(y - a, n - x, y) + cell(n - x - y + a, n - x, n - y))
    return out.select("src", "tgt", "both", F.round(2 * a / (x + y), 6).alias("dice"), F.round(F.log2(a * n / (x * y)), 6).alias("pmi"), F.round(likelihood, 4).alias("log_likelihood"))


def dice(bitext: DataFrame, least: int = 2) -> DataFrame:
    """(src, tgt, both, score): Dice coefficient of sentence presence; the plain association baseline."""
    s, t, both = _present(bitext, least)
    out = both.join(s.groupBy("src").agg(F.count("*").alias("n_s")), "src").join(t.groupBy("tgt").agg(F.count("*").alias("n_t")), "tgt")
    return out.select("src", "tgt", "both", F.round(2 * F.col("both") / (F.col("n_s") + F.col("n_t")), 6).alias("score"))

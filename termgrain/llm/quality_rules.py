"""Weak supervision over quality rules.

Each rule votes +1 (clean), -1 (junk) or 0 (abstains).  Expectation-maximisation over the counts of vote
patterns estimates, without labels, how each rule votes on clean and on junk documents; the
posterior probability of "clean" then decides, in place of "all rules must pass".

Cases: null text counts as an empty text (no words, every ratio rule abstains); repeated rows and repeated
doc_ids are each judged on their own; an empty table gives an empty result and the starting model;
other input columns are ignored.  Ties (posterior exactly 0.5) are kept.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .store import written

FEATURES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_upper long, n_letters long, n_stop_words long, n_marked_words long"
SYMBOLS = b"#*$%&|<>"
STOP_WORDS = "the of and to in is that it for was with as on be at by der die und den von zu mit ist im ein la de que el en los las por con una le les des et est dans pour un une".split()


def _features(batches):
    symbol, letter, upper, marked_last = (np.zeros(256, dtype=bool) for _ in range(4))
    symbol[list(SYMBOLS)] = True
    letter[65:91] = letter[97:123] = True
    upper[65:91] = True
    marked_last[list(SYMBOLS + b"!")] = True
    newline = np.zeros(256, dtype=bool)
    newline[10] = True
    fold = K.lower_ascii()
    stop = np.frombuffer(" ".join(STOP_WORDS).encode(), dtype=np.uint8)
    sw = K.words_of(stop, np.array([0, len(stop)]))
    stop_hashes = np.sort(K.span_hashes(stop, sw.starts, sw.ends))
    for rows, data, offsets in K.blocks(batches):
        n = rows.num_rows
        w = K.words_of(data, offsets)
        n_words = np.diff(w.first)
        heads = (data & 0xC0) != 0x80
        hashes = K.span_hashes(data, w.starts, w.ends)
        lowered = K.span_hashes(data, w.starts, w.ends, fold)
        at = np.minimum(np.searchsorted(stop_hashes, lowered), len(stop_hashes) - 1)
        is_stop = stop_hashes[at] == lowered
        # words inside 3-word windows that the row holds twice or more
        tri, first = K.windows(hashes, w.row, 3)
        again = K.repeated(K.mix(tri + w.row[first].astype(np.uint64) * np.uint64(0xA24BAED4963EE407)))
        covered = np.zeros(len(hashes), dtype=bool)
        for j in range(3):
            covered[first[again] + j] = True
        # lines with a word, equal to an earlier line of the row
        lines = K.words_of(data, offsets, newline)
        has_word = np.searchsorted(w.starts, lines.ends, "left") > np.searchsorted(w.starts, lines.starts, "left")
        ls, le, lrow = lines.starts[has_word], lines.ends[has_word], lines.row[has_word]
        lkey = K.mix(K.span_hashes(data, ls, le) + lrow.astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
        _, kept = np.unique(lkey, return_index=True)
        n_lines = np.bincount(lrow, minlength=n)
        distinct = np.bincount(lrow[kept], minlength=n)
        yield pa.RecordBatch.from_arrays(
            [
                rows.column(rows.schema.get_field_index("doc_id")),
                *(
                    pa.array(x.astype(np.int64))
                    for x in (
                        n_words,
                        K.per_row(heads & ~K.SPACE[data], offsets),
                        K.per_row(symbol[data], offsets),
                        n_lines - distinct,
                        K.per_row(covered, w.first),
                        n_lines,
                        K.per_row(upper[data], offsets),
                        K.per_row(letter[data], offsets),
                        K.per_row(is_stop, w.first),
                        K.per_row(marked_last[data[w.ends - 1]], w.first),
                    )
                ),
            ],
            names=[f.split()[0] for f in FEATURES.split(", ")],
        )


def rule_features(docs: DataFrame) -> DataFrame:
    """Counts of each whole text, one row per input row; null texts count as empty."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_features, FEATURES)


def _vote(good, bad):
    return F.when(bad, -1).when(good, 1).otherwise(0)


def rules() -> dict:
    """name -> vote column over the columns of ``rule_features``.  Rules that look for one kind of junk abstain
    where they don't find it: its absence says little about the other kinds."""
    n, c = F.col("n_words"), F.col
    some, never = n > 0, F.lit(False)
    return {
        "length": _vote(n >= 60, n < 10),
        "mean_word": _vote(some & (c("word_chars") >= 4 * n) & (c("word_chars") <= 7 * n), some & ((2 * c("word_chars") < 5 * n) | (c("word_chars") > 12 * n))),
        "symbols": _vote(never, some & (100 * c("n_symbols") > 10 * n)),
        "marked": _vote(never, some & (100 * c("n_marked_words") > 15 * n)),
        "upper": _vote(never, (c("n_letters") > 20) & (100 * c("n_upper") > 30 * c("n_letters"))),
        "dup_lines": _vote(never, (c("n_lines") >= 3) & (100 * c("n_dup_lines") > 30 * c("n_lines"))),
        "repeats": _vote(never, (n >= 30) & (100 * c("n_repeat_words") > 40 * n)),
        "stop_words": _vote((n >= 10) & (100 * c("n_stop_words") >= 10 * n), (n >= 30) & (100 * c("n_stop_words") < 2 * n)),
    }


@dataclass
class RuleModel:
    """prior: P(clean); clean, junk: for each rule P(vote = -1, 0, 1) on either class."""

    prior: float
    clean: list[list[float]]
    junk: list[list[float]]

    def accuracies(self) -> list[float]:
        """For each rule, the probability that it is right when it votes."""
        out = []
        for c, j in zip(self.clean, self.junk, strict=True):
            right = self.prior * c[2] + (1 - self.prior) * j[0]
            wrong = self.prior * c[0] + (1 - self.prior) * j[2]
            out.append(right / (right + wrong))
        return out


#: P(vote = -1, 0, 1) on clean and on junk documents before any is seen, and its weight in documents.
START_CLEAN, START_JUNK, START_WEIGHT = (0.02, 0.38, 0.6), (0.4, 0.4, 0.2), 2.0


def estimate(patterns: list[tuple[tuple[int, ...], int]], n_rules: int, rounds: int = 40, prior: float = 0.8) -> RuleModel:
    """EM from (votes, count) rows, in a fixed order, so that the result doesn't depend on partitioning."""
    clean, junk = np.array([START_CLEAN] * n_rules), np.array([START_JUNK] * n_rules)
    patterns = sorted(patterns)
    if patterns:
        votes = np.array([p for p, _ in patterns], dtype=np.int8).reshape(len(patterns), n_rules)
        count = np.array([c for _, c in patterns], dtype=np.float64)
        is_vote = [votes == v for v in (-1, 0, 1)]
        for _ in range(rounds):
            odds = math.log(prior / (1 - prior)) + sum(x @ np.log(clean[:, v] / junk[:, v]) for v, x in enumerate(is_vote))
            p = 1 / (1 + np.exp(-np.clip(odds, -60, 60)))
            c1, c0 = count * p, count * (1 - p)
            clean = np.stack([c1 @ x + START_WEIGHT * START_CLEAN[v] for v, x in enumerate(is_vote)], 1) / (c1.sum() + START_WEIGHT)
            junk = np.stack([c0 @ x + START_WEIGHT * START_JUNK[v] for v, x in enumerate(is_vote)], 1) / (c0.sum() + START_WEIGHT)
            prior = float(np.clip((c1.sum() + 1) / (count.sum() + 2), 0.05, 0.95))
    return RuleModel(prior, clean.tolist(), junk.tolist())


def fit_rules(features: DataFrame) -> RuleModel:
    """Counts vote patterns in Spark; at most 3 to the number of rules of them (6,561) reach the driver."""
    names = list(rules())
    counted = features.select(*(v.cast("tinyint").alias(k) for k, v in rules().items())).groupBy(*names).count().collect()
    return estimate([(tuple(int(r[k]) for k in names), int(r["count"])) for r in counted], len(names))


def posterior(model: RuleModel):
    """P(clean | votes) as a column over the features."""
    odds = F.lit(math.log(model.prior / (1 - model.prior)))
    for (_, vote), c, j in zip(rules().items(), model.clean, model.junk, strict=True):
        odds = odds + F.when(vote == 1, math.log(c[2] / j[2])).when(vote == -1, math.log(c[0] / j[0])).otherwise(math.log(c[1] / j[1]))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-odds))


def judge(docs: DataFrame) -> DataFrame:
    """Features, ``votes`` and ``posterior`` of every document.

    The features are written to the shared folder once: estimating and applying both read them there."""
    features = written(rule_features(docs), "rule-features")
    model = fit_rules(features)
    return features.withColumns({"votes": F.array(*(v.cast("int") for v in rules().values())), "posterior": F.round(posterior(model), 6)})


def quality_rules(docs: DataFrame) -> DataFrame:
    """doc_id, the base counts, ``base_failed`` (under 50 words, or more than half the words inside repeated
    3-word windows), ``kept`` (posterior at least 0.5 and base passed), ``posterior``."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), (~base & (F.col("posterior") >= 0.5)).alias("kept"), "posterior")

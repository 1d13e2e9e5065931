"""The whole method as one object: terms, re-tokenisation, alignment, filters, conversion, training, evaluation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import lexical_em, measures, pairfilter, phrases, retoken, sampling_align, termhood
from ..sources.store import materialize


@dataclass
class TermPipeline:
    """Steps share their results through materialised tables, so that many systems reuse one alignment.

    draws: None for as many as the corpus asks for (``sampling_align.PER_SENTENCE``)."""

    draws: int | None = None
    seed: str = "7"
    threshold: float = 0.6
    ratio: float = 2.0

    def extract_terms(self, tagged: DataFrame, pattern: str = termhood.NOUN_PATTERN, min_freq: int = 1) -> DataFrame:
        return termhood.termhood(termhood.frequencies(termhood.windows(tagged, pattern), min_freq))

    def balanced(self, terms: DataFrame, k: int | None = None) -> DataFrame:
        return termhood.balanced_top(terms, k)

    def retokenize_mono(self, bitext: DataFrame, src_terms: DataFrame, tgt_terms: DataFrame) -> DataFrame:
        return materialize(retoken.retokenize_both(bitext, src_terms, tgt_terms))

    def align(self, bitext: DataFrame) -> DataFrame:
        return materialize(sampling_align.translation_probs(sampling_align.align(bitext, self.draws, self.seed)))

    def filter(self, probs: DataFrame, components: bool = True) -> DataFrame:
        kept = pairfilter.filter_a(probs, self.threshold)
        return pairfilter.filter_b(kept, self.ratio) if components else kept

    def convert(self, probs: DataFrame) -> DataFrame:
        return pairfilter.conversion_pairs(probs)

    def combine(self, ab: DataFrame, c: DataFrame) -> DataFrame:
        return pairfilter.combine(ab, c)

    def train(self, bitext: DataFrame, rounds: int = 3, longest: int = 4) -> DataFrame:
        """Phrase table of a corpus, marks stripped."""
        back = bitext.select("sent_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))
        forward = lexical_em.viterbi(bitext, lexical_em.lexical_em(bitext, rounds))
        backward = lexical_em.viterbi(back, lexical_em.lexical_em(back, rounds)).select("sent_id", F.col("j").alias("i"), F.col("i").alias("j"))
        table = phrases.extract_phrases(lexical_em.symmetrize(forward, backward), bitext, longest)
        return materialize(phrases.score_phrases(retoken.strip_markers(table)))

    def decode(self, bitext: DataFrame, table: DataFrame) -> DataFrame:
        return phrases.decode_monotone(bitext, table)

    def evaluate(self, hyp_ref: DataFrame) -> DataFrame:
        return measures.bleu(hyp_ref)

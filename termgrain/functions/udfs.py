"""User functions: SQL macros without Python at run time, and an Arrow function for external taggers."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """Temporary SQL functions termhood(n, f, k, s), strip_marks(t) and script_class(t)."""
    spark.sql("create or replace temporary function termhood(n double, f double, k double, s double) returns double return log2(n) * (f - if(coalesce(k, 0) > 0, s / k, 0))")
    spark.sql("create or replace temporary function strip_marks(t string) returns string return replace(t, '__', '')")
    spark.sql(
        "create or replace temporary function script_class(t string) returns string return case"
        " when replace(t, '__', '') rlike '^[\\\\x{3400}-\\\\x{9fff}\\\\x{3005}]+$' then 'ideograph'"
        " when t rlike '[\\\\x{30a0}-\\\\x{30ff}]' and not t rlike '[\\\\x{3040}-\\\\x{309f}]' then 'loan'"
        " when t rlike '[\\\\x{3400}-\\\\x{9fff}\\\\x{3005}]' and t rlike '[\\\\x{3040}-\\\\x{309f}]' and not t rlike '[\\\\x{30a0}-\\\\x{30ff}]' then 'ideograph+native'"
        " when t rlike '[\\\\x{3400}-\\\\x{9fff}\\\\x{3005}]' and t rlike '[\\\\x{3040}-\\\\x{309f}]' and t rlike '[\\\\x{30a0}-\\\\x{30ff}]' then 'ideograph+native+loan' else 'other' end"
    )


def tag_with(df: DataFrame, tagger: Callable[[list[str]], list[str]]) -> DataFrame:
    """Adds ``tags`` from an external tagger, called with one sentence's tokens at a time in Arrow batches."""

    @F.pandas_udf("array<string>")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for tokens in batches:
            yield tokens.map(lambda t: list(tagger(list(t))))

    return df.withColumn("tags", run("tokens"))


def geometric_mean():
    """A grouped aggregate in Arrow batches: exp of the mean logarithm of positive values."""
    import numpy as np

    @F.pandas_udf("double")
    def run(x: pd.Series) -> float:
        return float(np.exp(np.log(x).mean()))

    return run


def term_parts():
    """A table function: (part, n) for every prefix of a term of two words and more."""

    class Parts:
        def eval(self, term: str):
            words = (term or "").split(" ")
            for n in range(2, len(words) + 1):
                yield " ".join(words[:n]), n

    return F.udtf(Parts, returnType="part string, n int")

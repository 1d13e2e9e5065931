"""Streaming forms: counts of arriving terms, event windows, de-duplication, and re-tokenisation in flight.

Termhood can fall when a new container of a term arrives, so only counts are streamed; scores are computed
from the counts of each batch.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tagged_sentences
from ..operators import retoken, termhood


def document_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def streaming_term_counts(docs: DataFrame) -> DataFrame:
    """(lang, term_key, n, f) of all documents so far; write in update or complete mode."""
    return termhood.frequencies(termhood.windows(tagged_sentences(docs)))


def score_counts(counts: DataFrame) -> DataFrame:
    """For foreachBatch in complete mode: scores from a batch's counts."""
    return termhood.termhood(counts)


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts by event type in tumbling or sliding windows; events later than the watermark are dropped."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy(F.window("ts", width, slide or width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def unique_events(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Repeated event_ids within the watermark go; state is bounded by it."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def late_rows(query) -> int:
    """How many rows a finished or running query has dropped for being later than its watermark."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def new_terms(found: DataFrame, least: int = 3) -> DataFrame:
    """(lang, term_key, f) once for every term, when its count over all batches reaches ``least``; ``found`` has a row an
    occurrence.  State is one number a term."""
    import pandas as pd

    def step(key, batches, state):
        before = state.get[0] if state.exists else 0
        now = before + sum(len(b) for b in batches)
        state.update((now,))
        if before < least <= now:
            yield pd.DataFrame({"lang": [key[0]], "term_key": [key[1]], "f": [now]})

    return found.select("lang", "term_key").groupBy("lang", "term_key").applyInPandasWithState(step, "lang string, term_key string, f long", "f long", "append", "NoTimeout")


def followed_by(events: DataFrame, first: str, second: str, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(user_id, ts, next_ts): events of one type that another type of the same user follows in time; a join of two
    streams whose state both watermarks bound."""
    side = lambda kind, name: events.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{name}_user"), F.col("ts").cast("timestamp").alias(f"{name}_ts")).withWatermark(f"{name}_ts", late)
    a, b = side(first, "a"), side(second, "b")
    out = a.join(b, F.expr(f"a_user = b_user and b_ts > a_ts and b_ts <= a_ts + interval {within}"))
    return out.select(F.col("a_user").alias("user_id"), F.col("a_ts").alias("ts"), F.col("b_ts").alias("next_ts"))


def retokenize_stream(docs: DataFrame, terms: DataFrame, sink: str, checkpoint: str):
    """Joins listed terms in arriving sentences; the term list is static.  Returns the started query.

    A batch is written aside and its files moved in under names that begin with its number, after those of an earlier
    attempt are gone: a replayed batch leaves its rows once."""
    spark = docs.sparkSession

    def batch(df: DataFrame, number: int) -> None:
        sentences = tagged_sentences(df).select("sent_id", "tokens")
        aside = f"{sink}/_aside/{number}"
        retoken.retokenize(sentences, terms).write.mode("overwrite").parquet(aside)
        path = spark._jvm.org.apache.hadoop.fs.Path
        fs = path(sink).getFileSystem(spark._jsc.hadoopConfiguration())
        for old in fs.globStatus(path(f"{sink}/batch-{number}-*")) or []:
            fs.delete(old.getPath(), False)
        for k, new in enumerate(fs.globStatus(path(f"{aside}/part-*")) or []):
            fs.rename(new.getPath(), path(f"{sink}/batch-{number}-{k}.parquet"))
        fs.delete(path(aside), True)

    return docs.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

"""Lexical EM aligner, the comparison aligner: one translation table, expectation and maximisation as joins."""

from __future__ import annotations

import os

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import dropped, mapped_folder, materialize, written
from .vectors import column_counts, expected_links, link_index, store_columns, store_links

EMPTY = "<none>"
#: A table of at most this many rows is sent to all tasks, and no links are written.
BROADCAST_TABLE = 300_000
#: Beyond, up to this many, tasks look links up in mapped files of the shared folder (16 bytes a row); beyond, or where the store
#: has no local paths, written links are joined to the table.
MAPPED_TABLE = 1_000_000_000
#: Rows of such a file.
_FILE_ROWS = 1_000_000
#: Distinct words up to which their numbers and totals pass the driver (8 bytes a word each).
LISTED_WORDS = 10_000_000
#: Target words of the text that a task weighs, about.
_SHARE = 500_000


def word_links(bitext: DataFrame) -> DataFrame:
    """(sent_id, j, tgt, src, k): every target position with every distinct source word, the empty word included."""
    s = bitext.select("sent_id", F.posexplode("tgt").alias("j", "tgt"), F.concat(F.array(F.lit(EMPTY)), "src").alias("src"))
    return s.select("sent_id", "j", "tgt", F.explode("src").alias("src")).groupBy("sent_id", "j", "tgt", "src").agg(F.count("*").alias("k"))


def em_round(links: DataFrame, table: DataFrame | None) -> DataFrame:
    """One round: (src, tgt, t).  Without a table every source word is equally likely."""
    weighted = links.withColumn("w", F.col("k").cast("double")) if table is None else links.join(table, ["src", "tgt"]).withColumn("w", F.col("k") * F.col("t"))
    share = F.col("w") / F.sum("w").over(Window.partitionBy("sent_id", "j"))
    return _shares(weighted.withColumn("share", share).groupBy("src", "tgt").agg(F.sum("share").alias("c")))


def _shares(counts: DataFrame) -> DataFrame:
    """(src, tgt, t): the share of each target word in its source word's counts (src, tgt, c)."""
    total = counts.groupBy("src").agg(F.sum("c").alias("total"))
    return counts.join(total, "src").select("src", "tgt", (F.col("c") / F.col("total")).alias("t"))


def _numbered(corpus: DataFrame) -> tuple[DataFrame, DataFrame, int] | None:
    """(the corpus with words as 64-bit hashes, names (h, token), the empty word's); None if two words share a hash."""
    words = corpus.select(F.explode(F.array_distinct(F.concat("src", "tgt"))).alias("token")).where("token is not null").distinct()
    words = words.unionByName(corpus.sparkSession.createDataFrame([(EMPTY,)], "token string")).distinct()
    names = written(words.groupBy(F.xxhash64("token").alias("h")).agg(F.min("token").alias("token"), F.count("*").alias("n")))
    if names.where("n > 1").limit(1).count():
        return None
    coded = lambda c: F.transform(c, lambda w: F.when(w.isNotNull(), F.xxhash64(w)))
    empty = names.where(F.col("token") == EMPTY).first()["h"]
    return written(corpus.select(coded("src").alias("src"), coded("tgt").alias("tgt"))), names.drop("n"), empty


def _stored(table: DataFrame, folder: str, rows: int) -> tuple[str, int]:
    """(folder, files) of the table's rows; each file is written by one task."""
    files = 1
    while files * _FILE_ROWS < rows:
        files *= 2
    known = table.where("src is not null and tgt is not null").select("src", "tgt", "t")
    dealt = known.repartitionById(files, F.col("src").bitwiseXOR(F.col("tgt")).bitwiseAND(F.lit(files - 1)).cast("int"))
    dealt.mapInArrow(store_links(folder, files), "n long").agg(F.sum("n")).collect()
    return folder, files


def _mapped_rounds(corpus: DataFrame, table: DataFrame, rounds: int, mapped: int) -> DataFrame | None:
    """``rounds`` more after the table, whose words travel as numbers and are looked up in mapped files; None if that can't be."""
    spark = corpus.sparkSession
    coded = _numbered(corpus) if mapped_folder(spark) else None
    if coded is None:
        return None
    corpus, names, empty = coded
    table = table.select(F.xxhash64("src").alias("src"), F.when(F.col("tgt").isNotNull(), F.xxhash64("tgt")).alias("tgt"), "t")
    for _ in range(rounds):
        rows = table.count()
        if rows > mapped:
            return None
        index = _stored(table, mapped_folder(spark), rows)
        counts = corpus.mapInArrow(expected_links(index, empty), "src long, tgt long, c double")
        table = written(_shares(counts.groupBy("src", "tgt").agg(F.sum("c").alias("c"))))
    name = lambda side: names.select(F.col("h").alias(side), F.col("token").alias(f"_{side}"))
    return table.join(name("src"), "src").join(name("tgt"), "tgt").select(F.col("_src").alias("src"), F.col("_tgt").alias("tgt"), "t")


def listed_words(bitext: DataFrame, words: int = LISTED_WORDS) -> tuple[DataFrame, np.ndarray, int] | None:
    """(names (h, token) of both sides' words, their numbers ascending, the empty word's place), of either direction; None if a
    word or side is null, or words are too many or share a hash."""
    null = F.col("src").isNull() | F.col("tgt").isNull() | F.exists(F.concat("src", "tgt"), lambda w: w.isNull())
    if bitext.where(null).limit(1).count():
        return None
    tokens = bitext.select(F.explode(F.array_distinct(F.concat("src", "tgt"))).alias("token")).distinct()
    tokens = tokens.unionByName(bitext.sparkSession.createDataFrame([(EMPTY,)], "token string")).distinct()
    names = written(tokens.groupBy(F.xxhash64("token").alias("h")).agg(F.min("token").alias("token"), F.count("*").alias("n")))
    if names.count() > words or names.where("n > 1").limit(1).count():
        return None
    numbers = np.sort(names.select("h").toArrow().column("h").to_numpy())
    return names, numbers, int(np.searchsorted(numbers, names.where(F.col("token") == EMPTY).first()["h"]))


def lexical_em_columns(bitext: DataFrame, rounds: int = 5, least: float = 0.0, listed: tuple | None = None) -> DataFrame:
    """The rows (src, tgt, t) of ``lexical_em`` with t of ``least`` and more, for corpora of many different words.

    A target word's counts follow from its own sentences and the totals of the source words, so that a task makes those of a
    share of the target words from the first round on, and only totals, one number a source word and task, are exchanged: of the
    table, which may be larger than the corpus by far, only the rows asked for are stored.  A round makes those before again.  Where the store
    has no local paths or there are no ``listed_words``: ``lexical_em``.

    One task weighs all sentences of a target word, so the longest follows the most frequent word."""
    spark = bitext.sparkSession
    folder = mapped_folder(spark)
    listed = (listed or listed_words(bitext)) if folder and rounds else None
    size = bitext.agg(F.sum(F.size("tgt"))).first()[0] if listed else 0
    if not size:
        return lexical_em(bitext, rounds).where(F.col("t") >= least)
    names, numbers, empty = listed
    os.makedirs(folder)
    numbers.tofile(f"{folder}/words")
    totals: list[str] = []

    def told(counts: DataFrame) -> None:
        """The next round's totals, as a file that tasks map."""
        own = written(counts.groupBy("id").agg(F.sum("c").alias("c")))  # its exchange goes
        sums, rows = np.zeros(len(numbers)), own.toArrow()
        dropped(spark, own)
        np.add.at(sums, rows.column("id").to_numpy(), rows.column("c").to_numpy())
        totals.append(f"{folder}/totals-{len(totals)}")
        sums.tofile(totals[-1])

    coded = lambda c: F.transform(c, lambda w: F.xxhash64(w))
    stored = written(bitext.select(coded("src").alias("src"), coded("tgt").alias("tgt")).mapInArrow(store_columns(folder), "file string, id long, c double"))
    files = sorted(r["file"] for r in stored.where("file is not null").select("file").collect())
    told(stored.where("file is null").select(F.when(F.col("id") < 0, empty).otherwise(F.col("id")).alias("id"), "c"))
    shares = max(2 * spark.sparkContext.defaultParallelism, -(-size // _SHARE))
    made = spark.range(0, shares, 1, shares)
    for _ in range(rounds - 1):
        told(made.mapInArrow(column_counts(files, folder, totals[:], shares, empty), "id long, c double"))
    table = written(made.mapInArrow(column_counts(files, folder, totals, shares, empty, least), "src long, tgt long, t double"))
    dropped(spark, folder, stored)
    name = lambda side: names.select(F.col("h").alias(side), F.col("token").alias(f"_{side}"))
    return table.join(name("src"), "src").join(name("tgt"), "tgt").select(F.col("_src").alias("src"), F.col("_tgt").alias("tgt"), "t")


def lexical_em(bitext: DataFrame, rounds: int = 5, broadcast: int = BROADCAST_TABLE, mapped: int = MAPPED_TABLE) -> DataFrame:
    """(src, tgt, t) after the rounds; each round's table is written so that plans don't grow.

    A sentence's links are made and counted in its own row, by a table that all tasks hold while it has at most ``broadcast``
    rows, and map up to ``mapped`` rows; a larger one is joined to written links."""
    spark = bitext.sparkSession
    corpus = written(bitext.select("sent_id", "src", "tgt"))
    table = links = None
    for done in range(rounds):
        if table is not None and table.limit(broadcast + 1).count() > broadcast:
            found = _mapped_rounds(corpus, table, rounds - done, mapped) if links is None and mapped else None
            if found is not None:
                return found
            links = materialize(word_links(corpus)) if links is None else links
            table = materialize(em_round(links, table))
            continue
        index = spark.sparkContext.broadcast(None if table is None else link_index(table.collect()))
        counts = corpus.select("src", "tgt").mapInArrow(expected_links(index, EMPTY), "src string, tgt string, c double")
        table = written(_shares(counts.groupBy("src", "tgt").agg(F.sum("c").alias("c"))))
    return table


def viterbi(bitext: DataFrame, table: DataFrame) -> DataFrame:
    """(sent_id, i, j): each target position's best source position; none for the empty word.  Ties: the first."""
    s = bitext.select("sent_id", F.posexplode("tgt").alias("j", "tgt"), F.concat(F.array(F.lit(EMPTY)), "src").alias("src"))
    links = s.select("sent_id", "j", "tgt", F.posexplode("src").alias("i", "src")).join(table, ["src", "tgt"])
    best = links.groupBy("sent_id", "j").agg(F.max(F.struct("t", (-F.col("i")).alias("i"))).alias("b"))
    return best.select("sent_id", (-F.col("b.i") - 1).alias("i"), "j").where("i >= 0")


def symmetrize(forward: DataFrame, backward: DataFrame, how: str = "intersection") -> DataFrame:
    """Links (sent_id, i, j) of two directions: those of both, or of either."""
    if how == "intersection":
        return forward.join(backward, ["sent_id", "i", "j"], "left_semi")
    return forward.unionByName(backward).distinct()


def grow(forward: DataFrame, backward: DataFrame) -> DataFrame:
    """Grow-diagonal-final-and: from the intersection along neighbours of the union, then free rows and columns.

    A sentence's links are few, so each is one Arrow group."""

    def one(rows):
        import pandas as pd

        both = set(map(tuple, rows.loc[rows.f & rows.b, ["i", "j"]].values.tolist()))
        union = set(map(tuple, rows[["i", "j"]].values.tolist()))
        near = [(-1, 0), (0, -1), (1, 0), (0, 1), (-1, -1), (-1, 1), (1, -1), (1, 1)]
        taken, added = set(both), True
        free = lambda i, j, any_free: (i not in {x for x, _ in taken}, j not in {y for _, y in taken})
        while added:
            added = False
            for i, j in sorted(taken):
                for a, b in near:
                    p = (i + a, j + b)
                    if p in union and p not in taken and any(free(*p, True)):
                        taken.add(p)
                        added = True
        for p in sorted(union - taken):
            if all(free(*p, False)):
                taken.add(p)
        out = pd.DataFrame(sorted(taken), columns=["i", "j"])
        out.insert(0, "sent_id", rows.sent_id.iloc[0])
        return out

    f = forward.withColumns({"f": F.lit(True), "b": F.lit(False)})
    rows = f.unionByName(backward.withColumns({"f": F.lit(False), "b": F.lit(True)})).groupBy("sent_id", "i", "j").agg(F.bool_or("f").alias("f"), F.bool_or("b").alias("b"))
    return rows.groupBy("sent_id").applyInPandas(one, "sent_id long, i int, j int")

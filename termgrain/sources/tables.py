"""Scans of the given tables and the readers and writers the terminology methods need."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Parquet scan; columns are pruned and filters pushed down by what follows it."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """(file, line_no, value): files of one item a line; ``file`` counts the files by name, ``line_no`` the lines of one.

    Each file is one value here: use for aligned line files, whose two sides must agree line by line; keep files small
    enough for a task."""
    whole = spark.read.text(path, wholetext=True).select(F.regexp_extract(F.input_file_name(), "[^/]*$", 0).alias("name"), F.regexp_replace("value", r"\n$", "").alias("body"))
    names = whole.select("name").distinct().withColumn("file", F.row_number().over(Window.orderBy("name")) - 1)  # one row a file
    lines = whole.select("name", F.posexplode(F.split("body", "\n")).alias("line_no", "value"))
    return lines.join(F.broadcast(names), "name").select("file", "line_no", "value")


def zip_lines(spark: SparkSession, src_path: str, tgt_path: str) -> DataFrame:
    """Two aligned line files, or folders of them in the same order, as a bitext: joined on file and line."""
    src = read_lines(spark, src_path).select("file", "line_no", F.split("value", " ").alias("src"))
    tgt = read_lines(spark, tgt_path).select("file", "line_no", F.split("value", " ").alias("tgt"))
    return src.join(tgt, ["file", "line_no"]).select((F.col("file").cast("long") * (1 << 31) + F.col("line_no")).alias("sent_id"), "src", "tgt")


def read_lexicon(spark: SparkSession, path: str, schema: StructType | str) -> DataFrame:
    """Tab-separated lexicon with an explicit schema; malformed rows keep nulls."""
    return spark.read.schema(schema).option("sep", "\t").option("mode", "PERMISSIVE").csv(path)


def write_partitioned(df: DataFrame, path: str, by: str, sort: str, fmt: str = "parquet") -> None:
    """One folder per value of ``by``, sorted inside files: later scans prune folders and skip row groups.

    Dealt by ranges of both columns, so that a frequent value is written by many tasks."""
    df.repartitionByRange(by, sort).sortWithinPartitions(by, sort).write.mode("overwrite").partitionBy(by).format(fmt).save(path)


def write_bucketed(df: DataFrame, table: str, by: str, buckets: int = 64) -> None:
    """Bucketed and sorted table: joins and aggregates on ``by`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def write_lines(df: DataFrame, path: str, *columns: str) -> None:
    """Tab-separated text, as phrase tables and term lists are exchanged."""
    df.select(F.concat_ws("\t", *(F.col(c).cast("string") for c in columns)).alias("value")).write.mode("overwrite").text(path)


def page_text(html):
    """Text of a page: without scripts, styles, comments and tags; the common entities resolved."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    bare = F.regexp_replace(F.regexp_replace(bare, r"(?s)<!--.*?-->", " "), r"<[^>]+>", " ")
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(bare, r"[ \t\r\n]+", " "))

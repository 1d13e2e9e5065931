from pyspark.sql import functions as F

from termgrain.functions import udfs
from termgrain.functions.text import tagged_sentences
from termgrain.operators import retoken, termhood
from termgrain.sources import tables
from termgrain.streaming import terms as S


def run(df, name, mode):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()


def test_streamed_counts_and_joins_equal_batch(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang").where("lang = 'de'")
    docs.repartition(3).write.parquet(str(tmp_path / "in"))
    run(S.streaming_term_counts(S.document_stream(spark, str(tmp_path / "in"), docs.schema)), "counts", "complete")
    batch = termhood.frequencies(termhood.windows(tagged_sentences(docs)))
    assert spark.table("counts").exceptAll(batch).count() == 0 == batch.exceptAll(spark.table("counts")).count()
    top = termhood.ranked(S.score_counts(batch)).where("rank <= 50").select("term_key")
    S.retokenize_stream(S.document_stream(spark, str(tmp_path / "in"), docs.schema), top, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    want = retoken.retokenize(tagged_sentences(docs).select("sent_id", "tokens"), top)
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.exceptAll(want).count() == 0 == want.exceptAll(got).count()


def test_event_windows(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "ev"))
    run(S.windowed_counts(stream), "tumbling", "update")
    total = spark.table("tumbling").agg(F.sum("n")).first()[0]
    assert total == events.count()
    run(S.unique_events(stream.unionByName(stream)), "unique", "append")
    assert spark.table("unique").count() == events.select("event_id").distinct().count()


def test_sql_macros_and_external_tagger(spark):
    udfs.register(spark)
    assert spark.sql("select termhood(2, 10, 2, 6) as t, strip_marks('a__b') as s").first()[:] == (7.0, "ab")
    df = spark.createDataFrame([(["red", "ring"],)], "tokens array<string>")
    assert udfs.tag_with(df, lambda w: ["JJ"] * (len(w) - 1) + ["NN"]).first()["tags"] == ["JJ", "NN"]


def test_sources_round_trip(spark, tmp_path):
    df = spark.createDataFrame([(1, "en", "a b"), (2, "de", "c d")], "id long, lang string, term_key string")
    tables.write_partitioned(df, str(tmp_path / "p"), "lang", "term_key")
    assert spark.read.parquet(str(tmp_path / "p")).where("lang = 'de'").count() == 1
    tables.write_partitioned(df, str(tmp_path / "o"), "lang", "term_key", "orc")
    assert spark.read.orc(str(tmp_path / "o")).count() == 2
    (tmp_path / "s.txt").write_text("a b\nc\n")
    (tmp_path / "t.txt").write_text("A B\nC\n")
    got = tables.zip_lines(spark, str(tmp_path / "s.txt"), str(tmp_path / "t.txt")).orderBy("sent_id").collect()
    assert [(r["src"], r["tgt"]) for r in got] == [(["a", "b"], ["A", "B"]), (["c"], ["C"])]
    for side, rows in (("fs", ("a\nb\n", "c\nd\n")), ("ft", ("A\nB\n", "C\nD\n"))):
        (tmp_path / side).mkdir()
        for k, text in enumerate(rows):
            (tmp_path / side / f"{k}.txt").write_text(text)
    many = tables.zip_lines(spark, str(tmp_path / "fs"), str(tmp_path / "ft")).orderBy("sent_id").collect()
    assert [(r["src"], r["tgt"]) for r in many] == [(["a"], ["A"]), (["b"], ["B"]), (["c"], ["C"]), (["d"], ["D"])]
    (tmp_path / "lex.tsv").write_text("the\tS\nring\tN\n")
    assert tables.read_lexicon(spark, str(tmp_path / "lex.tsv"), "word string, tag string").where("tag = 'N'").first()["word"] == "ring"


def test_new_terms_followers_and_late_rows(spark, tmp_path):
    rows = [("en", "a b"), ("en", "a b"), ("en", "c d"), ("en", "a b"), ("en", "a b")]
    spark.createDataFrame(rows, "lang string, term_key string").coalesce(1).write.parquet(str(tmp_path / "t"))
    run(S.new_terms(spark.readStream.schema("lang string, term_key string").parquet(str(tmp_path / "t")), 3), "new_terms", "append")
    assert [tuple(r)[:2] for r in spark.table("new_terms").collect()] == [("en", "a b")]
    schema = "event_id long, user_id long, event_type string, ts timestamp"
    spark.sql("select * from values (1L, 1L, 'view', timestamp'2024-01-01 10:00:00'), (2L, 1L, 'buy', timestamp'2024-01-01 10:30:00'), (3L, 1L, 'buy', timestamp'2024-01-01 12:30:00') t(event_id, user_id, event_type, ts)").coalesce(1).write.parquet(str(tmp_path / "e1"))
    stream = spark.readStream.schema(schema).parquet(str(tmp_path / "e1"))
    run(S.followed_by(stream, "view", "buy"), "followers", "append")
    assert [str(r["next_ts"]) for r in spark.table("followers").collect()] == ["2024-01-01 10:30:00"]


def test_late_rows_are_counted(spark, tmp_path):
    schema = "event_id long, user_id long, event_type string, ts timestamp"
    path = str(tmp_path / "late")

    def arrive(k, ts):
        spark.sql(f"select {k}L as event_id, 1L as user_id, 'view' as event_type, timestamp'{ts}' as ts").coalesce(1).write.mode("append").parquet(path)

    arrive(0, "2024-01-02 10:00:00")
    counts = S.windowed_counts(spark.readStream.schema(schema).parquet(path))
    start = lambda: counts.writeStream.format("noop").option("checkpointLocation", str(tmp_path / "cp")).outputMode("update").trigger(availableNow=True).start()
    start().awaitTermination()
    arrive(1, "2024-01-01 01:00:00")
    query = start()
    query.awaitTermination()
    assert S.late_rows(query) == 1


def test_a_replayed_batch_leaves_its_rows_once(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang").where("lang = 'de'").limit(20)
    docs.coalesce(1).write.parquet(str(tmp_path / "in"))
    top = spark.createDataFrame([("a b",)], "term_key string")
    for attempt in ("one", "two"):  # a new checkpoint: batch 0 again
        S.retokenize_stream(S.document_stream(spark, str(tmp_path / "in"), docs.schema), top, str(tmp_path / "out"), str(tmp_path / attempt)).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == tagged_sentences(spark.read.parquet(str(tmp_path / "in"))).count()

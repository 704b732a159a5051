"""Streams give what batches give."""

from __future__ import annotations

import datetime

import pytest
from pyspark.sql import functions as F

from seqdist import dsf, io, streaming, tags, text, udf
from seqdist.featurize import Featurizer
from seqdist.taggers import crf

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("stream") / "in")
    docs = io.load(spark, SF, "documents", ["doc_id", "text"]).where("doc_id < 30").withColumn("ts", (F.lit(1_700_000_000) + F.col("doc_id") * 60).cast("timestamp"))
    docs.repartition(3).write.parquet(path)
    return path


def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_counts_kept_up_to_date_are_the_batch_counts(spark, folder, tmp_path):
    stream = streaming.read_sentences(spark, folder, files=1)
    streaming.maintain_counts(stream, str(tmp_path / "gen"), str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination(180)
    got = streaming.latest_counts(spark, str(tmp_path / "gen")).select("template", "ctx", "total", "counts")
    want = dsf.context_counts(tags.encode_bmes(text.sentences(spark.read.parquet(folder)))).select("template", "ctx", "total", "counts")
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_tagging_windows_and_dedup(spark, folder):
    stream = streaming.read_sentences(spark, folder)
    gold = tags.encode_bmes(text.sentences(spark.read.parquet(folder)))
    model = crf.fit(gold.limit(50), Featurizer(bits=10), epochs=1)
    tagged = drain(streaming.tag(stream.select("doc_id", "sent_no", "chars"), model), "tagged")
    batch = model.transform(gold.select("doc_id", "sent_no", "chars"))
    assert tagged.exceptAll(batch.select(tagged.columns)).count() == 0 and tagged.count() == gold.count()
    mix = drain(streaming.tag_mix(stream), "mix", "complete")
    assert mix.agg(F.sum("n")).first()[0] == gold.agg(F.sum(F.size("tags"))).first()[0]
    assert drain(streaming.dedup(stream), "once").count() == gold.select("chars").distinct().count()
    segment = udf.segmenter(spark, model, "segment")
    row = spark.createDataFrame([("ab c",), (None,), ("",)], "t string").select(segment("t").alias("w")).collect()
    assert "".join(row[0].w) == "abc" and row[1].w is None and row[2].w == []


def test_online_decoder_gives_every_symbol_but_the_last(spark, folder, tmp_path):
    gold = tags.encode_bmes(text.sentences(spark.read.parquet(folder)))
    model = crf.fit(gold.limit(50), Featurizer(bits=10), epochs=1)
    rows = [(i, c) for i in (1, 2) for c in "theofandthe"]
    for k in range(2):
        spark.createDataFrame(rows[k * 11 : k * 11 + 11], "doc_id long, symbol string").write.mode("append").parquet(str(tmp_path / "s"))
    stream = spark.readStream.schema("doc_id long, symbol string").parquet(str(tmp_path / "s"))
    got = drain(streaming.online_segments(stream, model, lag=4, quiet_ms=3_600_000), "online").collect()
    assert sorted((r.doc_id, r.pos) for r in got) == [(i, p) for i in (1, 2) for p in range(7)]


def test_online_decoder_ends_quiet_sequences_as_the_batch_does(spark, folder, tmp_path):
    import time

    gold = tags.encode_bmes(text.sentences(spark.read.parquet(folder)))
    model = crf.fit(gold.limit(50), Featurizer(bits=10), epochs=1, max_iter=3)
    for k in (1, 2):
        spark.createDataFrame([(k, c) for c in "theofandthecat"], "doc_id long, symbol string").coalesce(1).write.mode("append").parquet(str(tmp_path / "q"))
        time.sleep(1.1)  # files are taken in order of their times
    stream = spark.readStream.schema("doc_id long, symbol string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    got = drain(streaming.online_segments(stream, model, lag=100, quiet_ms=1), "ended").collect()
    batch = model.transform(spark.createDataFrame([(1, 0, list("theofandthecat"))], "doc_id long, sent_no int, chars array<string>")).first().tags
    assert [r.tag for r in sorted(got, key=lambda r: r.pos) if r.doc_id == 1] == batch


def test_late_rows_and_static_side(spark, tmp_path):
    import time

    at = lambda h: datetime.datetime(2024, 1, 1) + datetime.timedelta(hours=h)
    for rows in ([(1, at(0), ["B", "E"])], [(2, at(5), ["S"])], [(4, at(9), ["S"])], [(3, at(0), ["S", "S"])]):  # the last comes after its window is closed
        spark.createDataFrame(rows, "doc_id long, ts timestamp, tags array<string>").coalesce(1).write.mode("append").parquet(str(tmp_path / "late"))
        time.sleep(1.1)
    stream = spark.readStream.schema("doc_id long, ts timestamp, tags array<string>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "late"))
    got = {(r.window.start, r.tag): r.n for r in drain(streaming.tag_mix(stream, "1 hour", delay="1 hour"), "late").collect()}
    assert got[at(0), "B"] == got[at(0), "E"] == 1 and (at(0), "S") not in got
    known = spark.createDataFrame([(1, "s1", "en"), (2, "s2", "de")], "doc_id long, source string, lang string")
    joined = drain(streaming.with_documents(stream.select("doc_id"), known), "static").collect()
    assert sorted((r.doc_id, r.source) for r in joined) == [(1, "s1"), (2, "s2"), (3, None), (4, None)]


def test_event_streams(spark, tmp_path):
    at = lambda m: datetime.datetime(2024, 1, 1, 0, 0) + datetime.timedelta(minutes=m)
    rows = [(1, 7, "click", at(0)), (2, 7, "purchase", at(30)), (3, 7, "purchase", at(90)), (4, 8, "click", at(5)), (5, 7, "view", at(2000))]
    spark.createDataFrame(rows, "event_id long, user_id long, event_type string, ts timestamp").write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema("event_id long, user_id long, event_type string, ts timestamp").parquet(str(tmp_path / "e"))
    assert [(r.click_id, r.purchase_id) for r in drain(streaming.click_to_purchase(stream), "bought").collect()] == [(1, 2)]
    assert drain(streaming.sessions(stream, "8 hours", "1 hour"), "gaps", "append").count() >= 2


def test_functions(spark):
    udf.register_ngrams(spark)
    assert {(r.len, r.s) for r in spark.sql("SELECT * FROM ngrams('abc', 2)").collect()} == {(1, "a"), (1, "b"), (1, "c"), (2, "ab"), (2, "bc")}
    df = spark.createDataFrame([("B",), ("B",), ("S",), ("E",)], "l string")
    assert list(df.agg(udf.dsf_agg(F.col("l"), ("B", "M", "E", "S")).alias("d")).first().d) == [0.5, 0.0, 0.25, 0.25]
    assert list(df.agg(udf.dsf_agg_open()("l").alias("d")).first().d) == [0.5, 0.25, 0.25]

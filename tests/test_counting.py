"""Counts on Arrow batches: as by hand, one scan, and no row that carries its sequence along."""

from __future__ import annotations

from collections import Counter
from dataclasses import replace

from pyspark.sql import functions as F

from seqdist import baselines, corpora, evaluate, ngrams, ssf, tags
from seqdist.session import generation
from seqdist.taggers import hmm

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def table(spark, *rows):
    return spark.createDataFrame([(i, 0, list(c), list(t)) for i, (c, t) in enumerate(rows)], "doc_id long, sent_no int, chars array<string>, tags array<string>")


def test_hmm_counts_in_one_pass(spark):
    rows = table(spark, ("abab", "BEBE"), ("a", "S"), ("", ""), (["ab", "a"], "SS"))
    got = {(r.kind, r.label, r.what): r.n for r in hmm.counts(rows).collect()}
    want = Counter()
    for r in rows.collect():
        want.update(("emission", t, c) for t, c in zip(r.tags, r.chars))
        want.update(("step", x, y) for x, y in zip(["^", *r.tags], [*r.tags, "$"]))
    assert got == want
    text = plan(hmm.counts(corpora.documents(spark, SF, 0, 3)))
    assert text.count("Scan parquet") == 1 and text.count("Exchange") == 1 and text.count("Generate") == 1  # that of the sentences
    assert corpora.documents(spark, SF).select(F.size("chars")).count() > 0


LONG = (["ab", "c", "ab", "."], ["c", "ab", "c", "d", "."])


def test_static_statistics_of_one_string_table(spark):
    """Punctuation rates and varieties of counted strings are those of explode-and-count, also for symbols longer than a character."""
    for sents in (table(spark, *[(c, "S" * len(c)) for c in LONG]), corpora.documents(spark, SF, 0, 1)):
        rows = ngrams.occurrences(sents, 3)
        want = rows.groupBy("len", "s").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("prev").alias("lav"), F.count_distinct("next").alias("rav"), F.count_if(F.coalesce(F.col("prev").rlike(r"^\p{P}$"), F.lit(False))).alias("n_after"), F.count_if(F.coalesce(F.col("next").rlike(r"^\p{P}$"), F.lit(False))).alias("n_before"))
        every = generation(ssf.strings(sents, 3))
        got = ssf.accessor_variety(sents, 3, every=every).select("len", "s", "n", "lav", "rav").join(ssf.punctuation_rate(sents, 3, every=every).select("len", "s", "n_after", "n_before"), ["len", "s"])
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    text = plan(ssf.punctuation_rate(corpora.documents(spark, SF, 0, 3), every=every))
    assert "MapInArrow" not in text


def test_segmenters_move_no_position(spark):
    sents = corpora.documents(spark, SF, 0, 1)
    plain = sents.select("doc_id", "sent_no", "chars")
    for fn, statistics in ((baselines.unsup_mi_segment, ssf.mutual_information(sents, ((1, 1),))), (baselines.unsup_av_segment, ssf.accessor_variety(sents, 2))):
        one, two = fn(plain, statistics), fn(plain, statistics, most=3)  # broadcast, joined
        assert "Exchange" not in plan(one) and "Exchange" in plan(two)
        a, b = (sorted((r.doc_id, r.sent_no, "".join(r.tags)) for r in x.collect()) for x in (one, two))
        assert a == b and len(a) > 100


def test_scores_of_tags_in_one_row(spark):
    rows = table(spark, ("abcde", "BEBES"), ("ab", "SS"), ("a", "S")).withColumnRenamed("tags", "gold")
    both = rows.withColumn("tags", F.when(F.col("doc_id") == 0, F.array(*map(F.lit, "BEBME"))).otherwise(F.array_repeat(F.lit("S"), F.size("chars"))))
    vocabulary = spark.createDataFrame([("ab",), ("a",)], "word string")
    g, p = (tags.decode_bmes(both.select("doc_id", "sent_no", "chars", F.col(c).alias("tags"))) for c in ("gold", "tags"))
    assert evaluate.prf_tags(both).first() == evaluate.prf(g, p).first()
    assert evaluate.oov_recall_tags(both, vocabulary).first() == evaluate.oov_recall(g, p, vocabulary).first()
    assert "Exchange hashpartitioning" not in plan(evaluate.prf_tags(both))


def test_loop_tags_counted_text(spark):
    """A light tagger's loop gives the same curve on counted text as on sentences, and shared corpora stay."""
    from seqdist import cotrain, queries

    c, cfg = corpora.make(spark, SF, u_chars=4000), replace(queries._light(spark), max_rounds=2)
    a, b = cotrain.prepared(c.u_a, cfg), cotrain.prepared(c.u_b, cfg)
    assert a.columns == ["before", "c", "after", "n"]
    counted = cotrain.run(c.labeled, a, b, c.dev, cfg).history
    assert a.count() and b.count()
    assert counted == cotrain.run(c.labeled, generation(c.u_a), generation(c.u_b), c.dev, cfg).history

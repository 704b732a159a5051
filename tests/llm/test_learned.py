"""Toxicity and language: held-out accuracy on the given tables, and edges."""

from __future__ import annotations

import random

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from seqdist.llm import langid, toxicity
from seqdist.llm.shared import counted, list_array, mix64, ranges, rows_that_may_be_in

SF = "/root/testdata/sf0.01"


def test_ordinal_regression_orders_grades():
    rng = random.Random(0)
    words = {0: ["calm", "kind"], 1: ["rude"], 2: ["rude", "vile"]}
    texts, grades = [], []
    for i in range(600):
        g = i % 3
        texts.append(" ".join([*(f"w{rng.randrange(300)}" for _ in range(30)), *words[g]]))
        grades.append(g)
    column = pa.array(texts, pa.string())
    buckets, sizes = toxicity.features(column)
    ends = np.cumsum(sizes)
    rows = [buckets[e - s : e] for s, e in zip(sizes, ends)]
    model = toxicity.fit_ordinal(rows[:450], np.array(grades[:450]))
    assert (np.diff(model.thresholds) > 0).all()
    expected = model.expected(texts[450:])
    assert np.mean(np.round(expected) == grades[450:]) > 0.95
    p = model.at_least(model.scores(column))
    assert (p[:, 0] >= p[:, 1]).all()


def test_one_grade_and_no_rows():
    assert toxicity.fit_ordinal([], np.zeros(0, dtype=np.int64)).expected(["x"])[0] < 0.1
    only = toxicity.fit_ordinal([np.array([1, 2])] * 5, np.zeros(5, dtype=np.int64))
    assert only.expected([None, ""]).max() < 0.1


def test_likelihood_and_its_gradient():
    """The likelihood against probabilities written out, the gradient against differences of it."""
    rng = np.random.default_rng(3)
    n, k = 12, 5
    doc, col, grades = np.repeat(np.arange(n), 3), rng.integers(0, k, 3 * n), np.arange(n) % 3
    w, theta = rng.normal(size=k), np.array([-0.4, 0.9])
    loss, gw, gt = toxicity.likelihood(doc, col, grades, n, w, theta)
    x = np.zeros((n, k))
    np.add.at(x, (doc, col), 1)
    up = 1 / (1 + np.exp(-(x @ w)[:, None] + theta[None, :]))  # P(grade >= 1), P(grade >= 2)
    p = np.stack([1 - up[:, 0], up[:, 0] - up[:, 1], up[:, 1]], axis=1)[np.arange(n), grades]
    assert np.isclose(loss, -np.log(p).mean())
    for i in range(k + 2):
        step = np.zeros(k + 2)
        step[i] = 1e-6
        ahead, back = (toxicity.likelihood(doc, col, grades, n, w + s * step[:k], theta + s * step[k:])[0] for s in (1, -1))
        assert np.isclose((ahead - back) / 2e-6, np.concatenate([gw, gt])[i], atol=1e-5)


def test_severity_against_plain_sums(spark):
    """The query's severity is the sum of the two probabilities, from the weights of the distinct features of each text."""
    model = toxicity.OrdinalModel(np.random.default_rng(1).normal(size=1 << toxicity.BITS).astype(np.float32) * 0.1, np.array([0.1, 0.7]))
    texts = ["some rude words", "Some RUDE words", "", None, "a " * 400, "vile vileness"]
    got = [r.severity for r in toxicity.severity(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), model).orderBy("doc_id").collect()]
    for text, severity in zip(texts, got):
        found, _ = toxicity.features(pa.array([text], pa.string()))
        s = sum(float(model.weights[b]) for b in set(found.tolist()))
        assert np.isclose(severity, sum(1 / (1 + np.exp(t - s)) for t in model.thresholds), atol=1e-5)
    assert got[0] == got[1]


def test_grades_come_from_labels(spark):
    labels = spark.createDataFrame([(1, 0, 0), (2, 1, 1), (3, 1, 0), (3, 0, 1), (4, 1, None), (None, 1, 1), (5, None, 0)], "doc_id long, toxic int, quality int")
    assert {r._id: r._label for r in toxicity.grades(labels, severe_col="quality").collect()} == {1: 0, 2: 1, 3: 2, 4: 1}
    assert {r._id: r._label for r in toxicity.grades(labels, label_col="quality").collect()} == {1: 0, 2: 1, 3: 1, 5: 0}


def test_toxicity_held_out(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    model = toxicity.fit(docs, labels.where("doc_id % 3 <> 0"))
    got = toxicity.severity(docs, model).withColumnRenamed("toxic", "found").join(labels.where("doc_id % 3 = 0").select("doc_id", "toxic"), "doc_id")
    right, false = got.agg(F.avg(F.when(F.col("toxic") == 1, F.col("found").cast("int"))), F.avg(F.when(F.col("toxic") == 0, F.col("found").cast("int")))).first()
    assert right > 0.6 and false < 0.02
    assert got.where("severity < 0 or severity > 2").count() == 0
    clean = toxicity.keep_clean(docs, model)
    assert clean.columns == docs.columns and clean.count() == toxicity.severity(docs, model).where("not toxic").count()


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (2, "", "x"), (None, "w " * 30000, "x")], "doc_id long, text string, toxic string")
    labels = spark.createDataFrame([(1, 0), (2, 1), (2, 1), (None, 1), (3, None)], "doc_id long, toxic int")
    assert toxicity.severity(docs, toxicity.fit(docs, labels)).count() == 4
    assert toxicity.severity(docs.limit(0), toxicity.fit(docs.limit(0), labels.limit(0))).count() == 0


def test_language_held_out_and_edges(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    model = langid.fit(docs.where(~held))
    got = langid.identify(docs.where(held), model).join(docs.select("doc_id", "lang"), "doc_id")
    assert got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.97
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 ... !"), (4, "日本語の文"), (5, "the " * 50000)], "doc_id long, text string")
    rows = {r.doc_id: r for r in langid.identify(odd, model).collect()}
    assert [rows[i].lang_pred for i in (1, 2, 3)] == ["und"] * 3 and rows[1].score == 0
    assert rows[4].lang_pred in set(model.languages) and rows[4].rejected and rows[5].lang_pred in set(model.languages)
    empty = langid.fit(docs.limit(0))
    assert {r.lang_pred for r in langid.identify(odd, empty).collect()} == {"und"}


def test_language_against_plain_cosines(spark):
    """Prediction, cosine and rejection against dictionaries of trigram counts and every centroid."""
    import math
    from collections import Counter

    train = [("en", "the cat and the dog sat on the mat"), ("en", "a house by the sea and the wind"), ("de", "der hund und die katze auf dem dach"), ("de", "ein haus am meer und der wind"), ("fr", "le chat et le chien sur le toit")] * 3
    model = langid.fit_centroids([langid.counted(t) for _, t in train], [x for x, _ in train], k=2)
    texts = ["the dog and the sea", "das dach und der hund", "le toit et le chat", "zzz qqq xxx", "x", "12 34"]
    got = langid.identify(spark.createDataFrame([*enumerate(texts), (0, texts[0])], "doc_id long, text string"), model).collect()
    assert len(got) == 7
    for r in got:
        counts = Counter(langid.grams(texts[r.doc_id]).tolist())
        v = {b: math.log1p(n) * float(model.idf[b]) for b, n in counts.items()}
        norm = math.sqrt(sum(x * x for x in v.values())) or 1
        cosines = [sum(x * float(c[b]) for b, x in v.items()) / norm for c in model.centroids]
        best = max(range(len(cosines)), key=lambda j: cosines[j])
        if r.doc_id == 5:
            assert (r.lang_pred, r.score, r.rejected) == ("und", 0, True)
        else:
            assert r.lang_pred == model.languages[best] and math.isclose(r.score, max(0.0, cosines[best]), abs_tol=1e-4) and r.rejected == (cosines[best] < model.least[best])
    assert [r.rejected for r in sorted(got, key=lambda r: r.doc_id)][-3:] == [True, True, True]


def test_no_language_is_dropped(spark):
    docs = spark.createDataFrame([(i, f"word{chr(97 + i % 26)}{chr(97 + i // 26 % 26)} text", f"l{i}") for i in range(600)], "doc_id long, text string, lang string")
    assert len(set(langid.fit(docs).languages)) == 600
    clash = docs.withColumns({"_lang": F.lit(1), "buckets": F.lit(2), "score": F.lit("x")}).limit(5)
    assert langid.identify(clash, langid.fit(clash)).columns == ["doc_id", "lang_pred", "score", "rejected"]


def test_shared_helpers(spark):
    assert ranges(np.array([5, 0, 9]), np.array([2, 0, 3])).tolist() == [5, 6, 9, 10, 11]
    assert list_array(np.arange(3), np.array([1, 0, 2]), pa.int64()).to_pylist() == [[0], [], [1, 2]]
    x = np.arange(1000, dtype=np.uint64)
    assert len(set(mix64(x).tolist())) == 1000
    rows = spark.createDataFrame([(i, "t") for i in range(500)] + [(None, "n")], "k long, t string")
    some = rows.where("k % 7 = 0").select("k")
    inside = {r.k for r in rows_that_may_be_in(rows, some, "k").collect()}
    outside = [r.k for r in rows_that_may_be_in(rows, some, "k", outside=True).collect()]
    assert {i for i in range(0, 500, 7)} <= inside and None in inside and not inside & set(outside) and len(inside) + len(outside) == 501
    assert counted(rows, 501) and not counted(rows, 500)

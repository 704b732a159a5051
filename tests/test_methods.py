"""Worked examples, hand-computed values, invariants and wiring of the sequence-labeling methods."""

from __future__ import annotations

import math
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from seqdist import api, baselines, corpora, cotrain, discretize, dsf, evaluate, events, experiments, html, io, ner, ngrams, schema, ssf, tags, templates, text
from seqdist.taggers import hmm, majority

SF = "/root/testdata/sf0.001"


def sents(spark, *lists):
    return tags.encode_bmes(spark.createDataFrame([(i, 0, w) for i, w in enumerate(lists)], "doc_id long, sent_no int, words array<string>"))


@pytest.fixture(scope="module")
def micro(spark):
    return sents(spark, ["ab", ",", "abc"]).cache()


def test_printed_examples(spark):
    rows = {r.doc_id: r for r in experiments.worked_examples(spark).collect()}
    assert "".join(rows[0].tags) == "SSBEBME" and rows[0].chars == list("我爱北京天安门")
    assert rows[1].tags[1] == rows[2].tags[1] == "B"
    own = lambda d: {(a, c) for a, c in (("-1", rows[d].chars[0]), ("0", rows[d].chars[1]), ("1", rows[d].chars[2]))}
    assert not own(1) & own(2)
    at = templates.baseline(spark.createDataFrame([(3, 0, list("十全十美"))], "doc_id long, sent_no int, chars array<string>")).collect()
    twice = {(r.pos, a) for r in at for a in r.attrs if a.startswith("R2") and a.endswith("=1")}
    assert twice == {(0, "R2[0]=1"), (1, "R2[-1]=1"), (2, "R2[-2]=1"), (3, "R2[-3]=1")}
    assert not any(a.startswith("R1") and a.endswith("=1") for r in at for a in r.attrs)
    assert all(len(r.attrs) == 17 for r in at)


def test_micro_distributions(micro):
    got = {(r.template, r.ctx): list(r.counts) for r in dsf.context_counts(micro).collect()}
    want = {("basic", "a"): [2, 0, 0, 0], ("basic", "b"): [0, 1, 1, 0], ("basic", ","): [0, 0, 0, 1], ("basic", "c"): [0, 0, 1, 0]}
    want |= {("bigram0", "ab"): [2, 0, 0, 0], ("bigram0", "b,"): [0, 0, 1, 0], ("bigram0", ",a"): [0, 0, 0, 1], ("bigram0", "bc"): [0, 1, 0, 0]}
    want |= {("bigram1", "ab"): [0, 1, 1, 0], ("bigram1", "b,"): [0, 0, 0, 1], ("bigram1", ",a"): [1, 0, 0, 0], ("bigram1", "bc"): [0, 0, 1, 0]}
    want |= {("window", "a,"): [0, 0, 1, 0], ("window", "ba"): [0, 0, 0, 1], ("window", ",b"): [1, 0, 0, 0], ("window", "ac"): [0, 1, 0, 0]}
    assert got == want
    disc = {r.ctx: list(r.disc) for r in dsf.build(dsf.context_counts(micro), "basic").collect()}
    assert disc["b"] == [0, 5, 5, 0] and disc["a"] == [10, 0, 0, 0]


def test_micro_statistics(micro):
    n = {(r.len, r.s): r.n for r in ngrams.counts(micro).collect()}
    assert n == {(1, "a"): 2, (1, "b"): 2, (1, "c"): 1, (2, "ab"): 2, (2, "bc"): 1, (3, "abc"): 1}
    mi = {(r.a, r.b): (round(r.mi, 3), r.mi_int) for r in ssf.mutual_information(micro).collect()}
    assert mi == {("a", "b"): (1.427, 1), ("b", "c"): (1.427, 1), ("a", "bc"): (2.015, 2), ("ab", "c"): (2.015, 2)}
    pr = {r.s: (round(r.lpr, 3), r.lpr_int, round(r.rpr, 3), r.rpr_int) for r in ssf.punctuation_rate(micro).collect()}
    assert pr == {"a": (2.5, 1, 0, None), "ab": (1.5, 0, 1.5, 0), "abc": (1.0, 0, 0, None), "b": (0, None, 2.5, 1), "c": (0, None, 0, None), "bc": (0, None, 0, None)}
    av = {r.s: (r.lav, r.rav, r.lav_int, r.rav_int) for r in ssf.accessor_variety(micro).collect()}
    assert av["a"] == (1, 1, 0, 0) and av["b"] == (1, 2, 0, 1) and av["ab"] == (1, 2, 0, 1) and av["c"] == (1, 0, 0, None)
    one = {r.s: (r.lav, r.rav) for r in ssf.accessor_variety(micro, edges="one").collect()}
    each = {r.s: (r.lav, r.rav) for r in ssf.accessor_variety(micro, edges="each").collect()}
    assert one["a"] == (2, 1) and one["c"] == (1, 1) and each["a"] == (2, 1)
    about = {r.s: (r.lav, r.rav) for r in ssf.accessor_variety(micro, approx=True).collect()}
    assert about == {s: v[:2] for s, v in av.items()}


def test_micro_scores(spark, micro):
    pred = sents(spark, ["ab", ",", "a", "bc"])
    g, p = tags.decode_bmes(micro), tags.decode_bmes(pred)
    r = evaluate.prf(g, p).first()
    assert (r.n_gold, r.n_pred, r.n_hit) == (3, 4, 2) and math.isclose(r.f, 4 / 7)
    o = evaluate.oov_recall(g, p, spark.createDataFrame([("ab",), (",",)], "word string")).first()
    assert (o.n_oov, o.n_oov_hit, o.oov_r) == (1, 0, 0.0)
    assert evaluate.prf(g, g).first().f == 1
    churn = evaluate.label_churn(micro, pred).first()
    assert (churn.n, churn.n_changed) == (6, 2)
    same = evaluate.dsf_divergence(dsf.context_counts(micro), dsf.context_counts(micro)).collect()
    assert all(x.l1 == 0 and abs(x.kl) < 1e-9 and x.n_first == x.n_second == 0 for x in same)


def test_decoding_repairs_illegal_tags(spark):
    rows = [(0, 0, list("abc"), list("MEB")), (1, 0, list("ab"), list("BB")), (2, 0, ["a"], ["E"]), (3, 0, [], []), (4, 0, list("abcd"), list("EMMS"))]
    got = {}
    for r in tags.decode_bmes(spark.createDataFrame(rows, "doc_id long, sent_no int, chars array<string>, tags array<string>")).collect():
        got.setdefault(r.doc_id, []).append((r.start, r.end, r.word))
    assert got == {0: [(0, 2, "ab"), (2, 3, "c")], 1: [(0, 1, "a"), (1, 2, "b")], 2: [(0, 1, "a")], 4: [(0, 1, "a"), (1, 3, "bc"), (3, 4, "d")]}


def test_tag_sets():
    for t in (tags.bmes(), tags.bi(), tags.bio(("X", "Y")), tags.bioes(("X",))):
        start, end, step = t.allowed()
        assert start.any() and end.any() and step.any(axis=1).all()
    assert tags.bioes(("X",)).follows["B-X"] == {"I-X", "E-X"}


def test_text_edges(spark):
    rows = [(1, None), (2, ""), (3, " \n . ! ?"), (4, "Ab1.2c\U0001f600 é! x")]
    out = text.sentences(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id for r in out} == {3, 4}
    assert [w for r in sorted(out, key=lambda r: (r.doc_id, r.sent_no)) if r.doc_id == 4 for w in r.words] == ["Ab", "1", ".", "2", "c", "\U0001f600", "é", "!", "x"]
    page = spark.range(1).select(html.article_text(F.lit('<p>no</p><article><h1>A&amp;B</h1>x &quot;y&quot;</article>')).alias("t")).first().t
    assert page.split() == ["A&B", "x", '"y"']


def test_discretization(spark):
    row = spark.range(1).select(discretize.nearest(F.lit(2.5)).alias("a"), discretize.log_nearest(F.lit(0.0)).alias("b"), discretize.log_nearest(F.lit(100.0)).alias("c"), discretize.scale_floor(F.lit(2), F.lit(3), 10).alias("d"), discretize.thresholds(F.lit(0.5), [0.25, 0.5, 0.75]).alias("e")).first()
    assert (row.a, row.b, row.c, row.d, list(row.e)) == (3, None, 5, 6, [True, True, False])


def test_invariants_on_documents(spark):
    gold = corpora.documents(spark, SF, 0, 3).cache()
    table = dsf.build(dsf.context_counts(gold))
    bad = table.where((F.abs(F.aggregate("dist", F.lit(0.0), lambda a, x: a + x) - 1) > 1e-9) | (F.aggregate("disc", F.lit(0), lambda a, x: a + x) <= 10 - 4) | (F.aggregate("disc", F.lit(0), lambda a, x: a + x) > 10))
    assert bad.count() == 0
    size = {r.template: r.n for r in table.groupBy("template").agg(F.sum("total").alias("n")).collect()}
    n, docs, ones = gold.agg(F.sum(F.size("chars")), F.count(F.lit(1)), F.count_if(F.size("chars") == 1)).first()
    assert size["basic"] == n and size["bigram0"] == size["bigram1"] == n - docs and size["window"] == n - 2 * (docs - ones) - ones
    one, two = dsf.context_counts(gold.where("doc_id % 2 = 0")), dsf.context_counts(gold.where("doc_id % 2 = 1"))
    merged = dsf.merge(one, two).select("template", "ctx", "total", "counts")
    assert merged.exceptAll(dsf.context_counts(gold).select("template", "ctx", "total", "counts")).count() == 0
    flipped = gold.select("doc_id", "sent_no", F.reverse("chars").alias("chars"))
    left = ssf.accessor_variety(gold, 2).select("len", "s", "lav")
    right = ssf.accessor_variety(flipped, 2).select("len", F.reverse("s").alias("s"), F.col("rav").alias("lav"))
    assert left.exceptAll(right).count() == 0
    model = majority.fit(gold)
    assert majority.fit(model.transform(gold.drop("tags"))).table.exceptAll(model.table).count() == 0
    capped = corpora.cap(gold, 20)
    assert capped.agg(F.max(F.size("chars")), F.sum(F.size("chars"))).first()[:] == (20, n)


def test_corpora_do_not_leak(spark):
    c = corpora.make(spark, SF)
    assert c.u_a.columns == c.u_b.columns == ["doc_id", "sent_no", "chars"]
    for df in (c.u_a, c.u_b, c.labeled):
        assert df.where(F.exists("chars", lambda x: x.rlike(r"\s"))).count() == 0
    for df in (c.dev, c.test):
        assert df.join(c.labeled.select("chars"), "chars", "left_semi").count() == 0
    assert corpora.take_chars(c.u_a, 1000).agg(F.sum(F.size("chars"))).first()[0] >= 1000
    assert corpora.take_chars(c.u_a, 0).count() == 0


def test_crossed_wiring(spark, monkeypatch):
    """U_a is tagged by T_b, which looks it up in the table of b, and U_b by T_a with that of a."""
    labeled = sents(spark, ["ab", "c"], ["c", "ab"]).cache()
    u_a, u_b = (labeled.select(F.lit(d).cast("long").alias("doc_id"), "sent_no", "chars") for d in (100, 200))
    t_a, t_b = (u.withColumn("tags", F.transform("chars", lambda c: F.lit(x))) for u, x in ((u_a, "B"), (u_b, "S")))
    seen = []

    def spy(model, corpus):
        table = model.featurizer.dsf["basic"].values
        seen.append((corpus.first().doc_id, "a" if table[0][0] == 10 else "b"))
        return corpus.withColumn("tags", F.transform("chars", lambda c: F.lit("S")))

    cotrain.step(labeled, u_a, u_b, t_a, t_b, {}, cotrain.Config(bits=10, epochs=1, features=frozenset({"base", "dsf"})), {}, spy)
    assert sorted(seen) == [(100, "b"), (200, "a")]


def test_loop_and_variants_run(spark):
    c = corpora.make(spark, SF, u_chars=3000)
    cfg = cotrain.Config(bits=12, epochs=1, max_iter=2, max_rounds=2)
    small = c.dev.limit(40)
    out = cotrain.run(c.labeled.limit(60), c.u_a, c.u_b, small, cfg)
    assert [h["round"] for h in out.history][:2] == [0, 1] and out.model.featurizer.dsf and out.model.featurizer.ssf
    assert out.curve(spark).count() == len(out.history)
    single = cotrain.run_single(c.labeled.limit(60), c.u_a, small, replace(cfg, max_rounds=1))
    assert single.history[-1]["round"] >= 1
    same = cotrain.StopRule(eps=0.01, patience=2)
    assert [same.done(f) for f in (0.5, 0.6, 0.605, 0.607)] == [False, False, False, True]


def test_loop_with_tables_larger_than_a_broadcast(spark):
    """The same loop with most rows joined instead of broadcast: the same tags."""
    c = corpora.make(spark, SF, u_chars=2000)
    labeled, dev, got = c.labeled.limit(40), c.dev.limit(30), []
    for most in (1_000_000, 100):
        out = cotrain.run(labeled, c.u_a, c.u_b, dev, cotrain.Config(bits=12, epochs=1, max_iter=1, max_rounds=1, most_rows=most))
        assert out.model.featurizer.joined == (most == 100)
        got.append(sorted((r.doc_id, r.sent_no, tuple(r.tags)) for r in out.model.transform(dev.select("doc_id", "sent_no", "chars")).collect()))
    assert got[0] == got[1]


def test_pluggable_taggers(spark):
    """Every trainer goes through the same loop; rivals that use unlabeled text run."""
    from seqdist.taggers import latent, perceptron, semicrf
    from seqdist.taggers.base import FeaturizedTrainer, HmmTrainer

    c = corpora.make(spark, SF, u_chars=1500)
    labeled, dev = c.labeled.limit(60), c.dev.limit(30)
    trainers = [HmmTrainer(), FeaturizedTrainer(lambda rows, own: perceptron.fit(rows, own, epochs=2)), FeaturizedTrainer(lambda rows, own: latent.fit(rows, own, epochs=1, max_iter=1)), FeaturizedTrainer(lambda rows, own: semicrf.fit(rows, own, passes=1))]
    for trainer in trainers:
        cfg = cotrain.Config(trainer=trainer, features=frozenset({"base", "dsf"}), contexts=("basic", "window"), edges="sentinel", bits=12, max_rounds=1)
        out = cotrain.run(labeled, c.u_a, c.u_b, dev, cfg)
        assert [h["round"] for h in out.history] == [0, 1] and all(h["n_gold"] == out.history[0]["n_gold"] for h in out.history) and out.history[-1]["f"] > 0, trainer
    cfg = cotrain.Config(bits=12, epochs=1, max_iter=1)
    for out in (cotrain.self_training(labeled, c.u_a, dev, cfg, threshold=0.5, rounds=1), cotrain.two_view(labeled, c.u_a, dev, cfg, top=5, rounds=1)):
        assert out.history[-1]["f"] > 0.1


def test_maxent_and_perceptron_learn(spark):
    from seqdist.featurize import Featurizer
    from seqdist.taggers import maxent, perceptron

    rows = sents(spark, *[[["ab", "c", "dea"][(i * j + j) % 3] for j in range(1, 6)] for i in range(40)])
    plain = rows.select("doc_id", "sent_no", "chars")
    want = {r.doc_id: r.tags for r in rows.collect()}
    for model in (maxent.fit(rows, max_iter=10), perceptron.fit(rows, Featurizer(bits=12))):
        got = {r.doc_id: r.tags for r in model.transform(plain).collect()}
        assert sum(got[k] == want[k] for k in want) >= 0.9 * len(want)


def test_longest_match_beyond_a_broadcast(spark):
    gold = corpora.documents(spark, SF, 0, 1).limit(60).cache()
    vocab, plain = gold.select(F.explode("words").alias("word")).where("word not in ('.', ',')"), gold.select("doc_id", "sent_no", "chars")
    got = [sorted((r.doc_id, r.sent_no, tuple(r.tags)) for r in baselines.max_match(plain, vocab, limit).collect()) for limit in (1_000_000, 10)]
    assert got[0] == got[1] and len(got[0]) == 60


def test_light_taggers_and_baselines(spark):
    gold = corpora.documents(spark, SF, 0, 3).limit(300).cache()
    plain = gold.select("doc_id", "sent_no", "chars")
    n = gold.count()
    vocab = gold.select(F.explode("words").alias("word"))
    for tagged in (hmm.fit(gold).transform(plain), baselines.max_match(plain, vocab), baselines.unsup_mi_segment(plain, ssf.mutual_information(plain, ((1, 1),))), baselines.crf_plus_rules(gold, vocab)):
        assert tagged.count() == n and tagged.where(F.size("tags") != F.size("chars")).count() == 0
    f = evaluate.prf(tags.decode_bmes(gold), tags.decode_bmes(baselines.max_match(plain, vocab))).first().f
    assert f > 0.5
    glued = baselines.crf_plus_rules(sents(spark, ["x", "y", "ab"]), spark.createDataFrame([("xy",), ("ab",)], "word string"))
    assert "".join(glued.first().tags) == "BEBE"


def test_hmm_against_enumeration(spark):
    import itertools

    import numpy as np

    gold = sents(spark, ["ab", "c"], ["c", "aba"], ["b", "ab", "c"])
    model = hmm.fit(gold)
    p = {r.symbol: list(r.p) for r in model.emission.collect()}
    got = {r.doc_id: "".join(r.tags) for r in model.transform(gold.drop("tags")).collect()}
    for r in gold.collect():
        rows = [p.get(c, model.unknown) for c in r.chars]
        best = max(itertools.product(range(4), repeat=len(rows)), key=lambda y: model.start[y[0]] + sum(rows[i][a] for i, a in enumerate(y)) + sum(model.step[a][b] for a, b in zip(y, y[1:])))
        assert got[r.doc_id] == "".join("BMES"[a] for a in best)
    assert np.isclose(sum(math.exp(p[s][0]) for s in p), 1, atol=0.1)


def test_entities(spark):
    docs = spark.createDataFrame([(1, "mail a.b@c.de now 10.0.0.1\nplain"), (2, ""), (3, "+1 (555) 123-4567 and 1234567812345678")], "doc_id long, text string")
    found = {(r.doc_id, r.kind, r.word) for r in ner.spans(ner.labeled(docs)).collect()}
    assert found == {(1, "EMAIL", "a.b@c.de"), (1, "IP", "10.0.0.1"), (3, "PHONE", "+1(555)123-4567"), (3, "CARD", "1234567812345678")}
    assert {(r.kind, r.surface) for r in ner.surfaces(docs).collect()} == {("EMAIL", "a.b@c.de"), ("IP", "10.0.0.1"), ("PHONE", "+1 (555) 123-4567"), ("CARD", "1234567812345678")}
    by = evaluate.prf(ner.spans(ner.labeled(docs)), ner.spans(ner.labeled(docs)), by="kind").collect()
    assert len(by) == 5 and all(r.f == 1 for r in by)


def test_events_and_long_form(spark):
    labeled = events.labeled(io.load(spark, SF, "events"))
    assert labeled.where(F.size("tags") != F.size("chars")).count() == 0
    long = spark.createDataFrame([(1, 2, "b", "E"), (1, 1, "a", "B"), (2, 1, "x", "S")], "s long, o long, c string, l string")
    rows = {r.doc_id: (r.chars, r.tags) for r in api.SequenceTask.from_long(long, "s", "o", "c", "l").rows.collect()}
    assert rows == {1: (["a", "b"], ["B", "E"]), 2: (["x"], ["S"])}
    api.register(spark, SF)
    assert spark.sql("SELECT bmes_encode('abc') a, dsf_scale(2, 3, 10) b, count_words('a b1') c").first()[:] == ("BME", 6, 3)


def test_files(spark, tmp_path):
    one = sents(spark, ["ab", "c"], ["d"])
    io.write_columns(one, str(tmp_path / "cols"))
    back = {tuple(r.chars): list(r.tags) for r in io.read_columns(spark, str(tmp_path / "cols")).collect()}
    assert back == {("a", "b", "c"): ["B", "E", "S"], ("d",): ["S"]}
    io.write_segmented(one, str(tmp_path / "seg"))
    assert sorted(tuple(r.words) for r in io.read_segmented(spark, str(tmp_path / "seg")).collect()) == [("ab", "c"), ("d",)]
    from seqdist.udf import ColumnFormat

    spark.dataSource.register(ColumnFormat)
    assert {tuple(r.chars) for r in spark.read.format("columns").load(str(tmp_path / "cols")).collect()} == set(back)
    with pytest.raises(ValueError):
        io.read(spark, "x", "csv")
    with pytest.raises(ValueError):
        schema.require(one, schema.SPANS)
    assert schema.require(one, schema.LABELED) is one


def test_costs_of_stages(spark):
    from seqdist.measure import Cost

    with Cost(spark) as cost:
        spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect()
    assert cost.seconds > 0 and cost.total["shuffle_bytes"] > 0 and cost.total["tasks"] >= 2 and cost.stages().count() == len(cost.rows) >= 2


def test_plans(spark):
    """One scan and one exchange for all templates; a filter that reaches the scan."""
    gold = corpora.documents(spark, SF, 0, 3)
    plan = dsf.context_counts(gold)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.count("Scan parquet") == 1
    assert "EqualTo(lang,en)" in plan and "n_chars" not in plan


def test_static_lookup_against_sql(spark):
    import duckdb

    from seqdist import queries

    con = duckdb.connect()
    for t in ("documents", "pages", "conversations"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = dict(con.execute(queries.ssf_sql()).fetchall())
    assert {r.attr: r.n for r in queries.QUERIES["ssf_lookup_position"](spark, SF).collect()} == want

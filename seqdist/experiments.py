"""The experiment workloads on the given tables.  Each gives rows of one score table; scores are for direction only."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, chunking, corpora, cotrain, dsf, evaluate, events, featurize, html, io, ner, ssf, tags
from .cotrain import Config
from .session import generation
from .taggers import crf, hmm, latent, majority, maxent, perceptron, semicrf


def _table(spark: SparkSession, rows: list[dict]) -> DataFrame:
    names = ["run", "round", "n_gold", "n_pred", "n_hit", "p", "r", "f", "oov_r"]
    clean = [tuple(float(r[c]) if c in "prf" or c == "oov_r" else r[c] for c in names) if r.get("oov_r") is not None else (*(r.get(c) if c not in ("p", "r", "f") else float(r[c]) for c in names[:-1]), None) for r in rows]
    return spark.createDataFrame(clean, "run string, round int, n_gold long, n_pred long, n_hit long, p double, r double, f double, oov_r double")


def vocabulary(labeled: DataFrame) -> DataFrame:
    return labeled.select(F.explode("words").alias("word")).distinct()


def _written(c: corpora.Corpora, cfg: Config, test: bool = True) -> corpora.Corpora:
    """The corpora, each cut and written once for all runs that read it."""
    labeled, dev = generation(c.labeled.select("doc_id", "sent_no", "words", "chars", "tags")), generation(c.dev.select("doc_id", "sent_no", "chars", "tags"))
    return corpora.Corpora(labeled, cotrain.prepared(c.u_a, cfg), cotrain.prepared(c.u_b, cfg), dev, generation(c.test.select("doc_id", "sent_no", "chars", "tags")) if test else c.test)


def _scored(name: str, model, test: DataFrame, vocab: DataFrame, round_: int = 0) -> dict:
    return {"run": name, "round": round_} | cotrain.score(model, test, vocab)


def corpus_details(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word types, words, character types and characters of each corpus."""
    each = {"labeled": corpora.documents(spark, sf_dir, 0, 7), "in_domain": corpora.documents(spark, sf_dir, 8, 15), "out_of_domain": corpora.pages(spark, sf_dir), "conversations": corpora.conversations(spark, sf_dir)}
    out = None
    for name, sents in each.items():
        row = corpora.stats(sents).select(F.lit(name).alias("corpus"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def feature_ablation(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    """Baseline, +static, +dynamic, +both: scores on the test sentences."""
    c = corpora.make(spark, sf_dir, u_chars=u_chars, twentieths=twentieths)
    vocab, rows = generation(vocabulary(c.labeled)), []
    for name, features in (("base", {"base"}), ("+ssf", {"base", "ssf"}), ("+dsf", {"base", "dsf"}), ("+ssf+dsf", {"base", "ssf", "dsf"})):
        out = cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, replace(cfg, features=frozenset(features)), name)
        rows.append(_scored(name, out.model, c.test, vocab, out.history[-1]["round"]))
    return _table(spark, rows)


def unlabeled_size(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (50_000, 100_000, 500_000), cfg: Config = Config(), twentieths: int = 20) -> DataFrame:
    """Label statistics from a part of the text; static statistics always from all of it."""
    c = corpora.make(spark, sf_dir, twentieths=twentieths)
    vocab, rows = generation(vocabulary(c.labeled)), []
    for n in sizes:
        out = cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, replace(cfg, dsf_chars=n), f"dsf {n}")
        rows.append(_scored(f"dsf {n}", out.model, c.test, vocab, out.history[-1]["round"]))
    return _table(spark, rows)


def more_unlabeled(spark: SparkSession, sf_dir: str, cfg: Config = Config()) -> DataFrame:
    """All the text there is: pages and conversations together are the out-of-domain corpus."""
    c = corpora.make(spark, sf_dir)
    u_b = c.u_b.unionByName(corpora.unlabeled(corpora.conversations(spark, sf_dir)).withColumn("doc_id", -F.col("doc_id") - 1))
    out = cotrain.run(c.labeled, c.u_a, u_b, c.dev, cfg, "all text")
    return _table(spark, [_scored("all text", out.model, c.test, generation(vocabulary(c.labeled)))])


def labeled_size(spark: SparkSession, sf_dir: str, cfg: Config = Config(), parts: tuple[int, ...] = (2, 5, 10, 20), u_chars: int | None = None) -> DataFrame:
    """Baseline and all features with a tenth, a quarter, half and all of the labels, with gains."""
    c, rows = _written(corpora.make(spark, sf_dir, u_chars=u_chars), cfg), []
    for t in parts:
        labeled = generation(corpora.fraction(c.labeled, t))
        base = cotrain.initialize(labeled, cfg)
        full = cotrain.run(labeled, c.u_a, c.u_b, c.dev, cfg, first=base)
        rows.append((t / 20, *(float(cotrain.score(model, c.test)["f"]) for model in (base, full.model))))
    return evaluate.gains(spark.createDataFrame(rows, "part double, f_base double, f_full double"), "f_base", "f_full")


def label_efficiency(scores: DataFrame) -> DataFrame:
    """The smallest part of the labels with which all features reach the baseline of all labels."""
    goal = scores.agg(F.max_by("f_base", "part").alias("goal"))
    return scores.crossJoin(F.broadcast(goal)).where("f_full >= goal").agg(F.min("part").alias("part"))


def learning_curve(spark: SparkSession, sf_dir: str, cfg: Config = Config(), parts: tuple[int, ...] = (2, 5, 10, 20), rounds: int = 10, u_chars: int | None = None) -> DataFrame:
    c, rows = _written(corpora.make(spark, sf_dir, u_chars=u_chars), cfg, test=False), []
    for t in parts:
        rows += cotrain.run(generation(corpora.fraction(c.labeled, t)), c.u_a, c.u_b, c.dev, replace(cfg, max_rounds=rounds, patience=rounds + 1), f"{t}/20").history
    return evaluate.curve(_table(spark, rows))


def one_or_two_corpora(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    c = _written(corpora.make(spark, sf_dir, u_chars=u_chars, twentieths=twentieths), cfg)
    vocab = generation(vocabulary(c.labeled))
    runs = {"in-domain alone": cotrain.run_single(c.labeled, c.u_a, c.dev, cfg), "out-of-domain alone": cotrain.run_single(c.labeled, c.u_b, c.dev, cfg), "crossed": cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, cfg)}
    return _table(spark, [_scored(name, out.model, c.test, vocab, out.history[-1]["round"]) for name, out in runs.items()])


class _Fixed:
    """A segmenter without training, as a tagger."""

    tagset = tags.BMES

    def __init__(self, fn):
        self.fn = fn

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        return self.fn(sents)


def system_comparison(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    """The method beside its rivals and floors."""
    c = corpora.make(spark, sf_dir, u_chars=u_chars, twentieths=twentieths)
    labeled, vocab = generation(c.labeled), generation(vocabulary(c.labeled))
    plain = labeled.select("doc_id", "sent_no", "chars", "tags")
    own = featurize.Featurizer(bits=cfg.bits)
    base = crf.fit(plain, own, epochs=cfg.epochs)
    mi, av = generation(ssf.mutual_information(c.u_a, ((1, 1),))), generation(ssf.accessor_variety(c.u_a, 2))
    systems = {
        "crf": base,
        "crf+rules": _Fixed(lambda s: baselines.crf_plus_rules(base.transform(s), vocab)),
        "perceptron": perceptron.fit(plain, own),
        "maxent": _Fixed(maxent.fit(plain).transform),
        "latent crf": _Fixed(latent.fit(plain, own).transform),
        "semi-markov crf": _Fixed(semicrf.fit(labeled, own).transform),
        "hmm": _Fixed(hmm.fit(plain).transform),
        "majority": _Fixed(majority.fit(plain).transform),
        "max match": _Fixed(lambda s: baselines.max_match(s, vocab)),
        "mi cuts": _Fixed(lambda s: baselines.unsup_mi_segment(s, mi)),
        "av cuts": _Fixed(lambda s: baselines.unsup_av_segment(s, av)),
        "self-training": cotrain.self_training(labeled, c.u_a, c.dev, cfg).model,
        "two views": cotrain.two_view(labeled, c.u_a, c.dev, cfg, rounds=1).model,
        "crossed": cotrain.run(labeled, c.u_a, c.u_b, c.dev, cfg).model,
    }
    test = generation(c.test)
    return _table(spark, [_scored(name, model, test, vocab) for name, model in systems.items()])


def labels_as_attributes(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    """The majority label of a context as the attribute, beside its distribution: scores on the test sentences."""
    c = corpora.make(spark, sf_dir, u_chars=u_chars, twentieths=twentieths)
    vocab, rows = generation(vocabulary(c.labeled)), []
    for name, values in (("distribution", "integers"), ("majority label", "label")):
        out = cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, replace(cfg, dsf_values=values), name)
        rows.append(_scored(name, out.model, c.test, vocab, out.history[-1]["round"]))
    return _table(spark, rows)


def pseudo_labels_or_distributions(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    """The assumption: how right pseudo-labels are, and how near their distributions are to those of gold labels."""
    c = corpora.make(spark, sf_dir, twentieths=twentieths)
    gold = corpora.documents(spark, sf_dir, 8, 15)
    gold = corpora.take_chars(gold, u_chars) if u_chars else gold
    tagged = generation(cotrain.initialize(c.labeled, cfg).transform(corpora.unlabeled(gold)))
    accuracy = evaluate.tag_accuracy(gold, tagged).first().accuracy
    return evaluate.dsf_divergence(dsf.context_counts(gold), dsf.context_counts(tagged)).withColumn("tag_accuracy", F.lit(float(accuracy)))


def contexts_and_discretization(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None, twentieths: int = 20) -> DataFrame:
    """Context subsets, thresholds against integers, majority label against distribution."""
    c = corpora.make(spark, sf_dir, u_chars=u_chars, twentieths=twentieths)
    vocab, rows = generation(vocabulary(c.labeled)), []
    grid = {f"only {t}": replace(cfg, contexts=(t,)) for t in dsf.TEMPLATES} | {"no window": replace(cfg, contexts=dsf.TEMPLATES[:3]), "all": cfg, "thresholds": replace(cfg, thresholds=(0.25, 0.5, 0.75)), "majority label": replace(cfg, dsf_values="label"), "back-off": replace(cfg, unseen="backoff"), "edge marks": replace(cfg, edges="sentinel"), "N=5": replace(cfg, scale=5), "N=20": replace(cfg, scale=20), "soft counts": replace(cfg, soft=True)}
    for name, own in grid.items():
        out = cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, own, name)
        rows.append(_scored(name, out.model, c.test, vocab, out.history[-1]["round"]))
    return _table(spark, rows)


def larger_labeled_set(spark: SparkSession, sf_dir: str, cfg: Config = Config(), u_chars: int | None = None) -> DataFrame:
    """Sources 0-13 labeled: unlabeled text should add little."""
    c = corpora.make(spark, sf_dir, labeled=(0, 13), u_chars=u_chars)
    vocab, rows = generation(vocabulary(c.labeled)), []
    for name, features in (("base", {"base"}), ("+ssf+dsf", {"base", "ssf", "dsf"})):
        out = cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, replace(cfg, features=frozenset(features)), name)
        rows.append(_scored(name, out.model, c.test, vocab))
    return _table(spark, rows)


def entities(spark: SparkSession, sf_dir: str, cfg: Config = Config(), features: frozenset[str] = frozenset({"base", "ssf", "dsf"})) -> tuple[DataFrame, DataFrame]:
    """Entity recognition: scores by kind, and recall of entities that the labeled lines don't have, of the pure tagger and of
    the loop with the same machinery; pages and conversations are out of domain."""
    docs = io.load(spark, sf_dir, "documents", ["doc_id", "text", "source"]).withColumn("src", corpora.source_number(F.col("source")))
    lines = lambda rows: generation(corpora.cap(ner.labeled(rows)).withColumn("sent_no", F.col("sent_no") * 1000 + F.col("part")).drop("part"))
    part = lambda lo, hi: lines(docs.where(F.col("src").between(lo, hi)).select("doc_id", "text"))
    train, u_a, dev, test = part(0, 7), part(8, 15), part(16, 17), part(18, 19)
    pages = io.load(spark, sf_dir, "pages", ["page_id", "html"]).select(F.col("page_id").alias("doc_id"), html.article_text(F.col("html")).alias("text"))
    turns = io.load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"]).select((-F.col("conv_id") * 1000 - F.col("turn") - 1).alias("doc_id"), "text")
    u_b = lines(pages.unionByName(turns)).drop("tags")
    own = replace(cfg, tagset=tags.bioes(tuple(ner.PATTERNS)), features=features)
    gold, known = generation(ner.spans(test)), generation(ner.spans(train).select("word").distinct())
    outs = []
    for some in (frozenset({"base"}), features):
        model = cotrain.run(train, u_a.drop("tags"), u_b, dev, replace(own, features=some)).model
        found = generation(ner.spans(model.transform(test.drop("tags"))))
        unseen = evaluate.oov_recall(gold, found, known).select("n_oov", "n_oov_hit", "oov_r")
        outs.append(evaluate.prf(gold, found, by="kind").crossJoin(F.broadcast(unseen)))  # one row
    return outs[0], outs[1]


def generic_task(spark: SparkSession, labeled: DataFrame, cfg: Config = Config(), scheme: str = "bmes") -> DataFrame:
    """Any segments of any symbols: three fifths of the sequences train, a fifth tests, and the whole method runs on the
    untagged text of the last fifth and of the test sequences' neighbours: the plain tagger beside the loop."""
    fold = F.pmod(F.xxhash64("doc_id"), F.lit(5))
    rows = generation(labeled.select("doc_id", "sent_no", "chars", "tags", fold.alias("fold")))
    part = lambda *k: rows.where(F.col("fold").isin(*k)).drop("fold")
    train, dev, test = part(2, 3, 4), part(1), part(0)
    out = []
    for name, features in (("generic", {"base"}), ("generic +dsf", {"base", "dsf"})):
        done = cotrain.run(train, train.select("doc_id", "sent_no", "chars"), dev.select("doc_id", "sent_no", "chars"), dev, replace(cfg, features=frozenset(features), max_rounds=1), name)
        out.append({"run": name, "round": done.history[-1]["round"]} | cotrain.score(done.model, test))
    return _table(spark, out)


def event_sessions(spark: SparkSession, sf_dir: str, cfg: Config = Config()) -> DataFrame:
    return generic_task(spark, events.labeled(io.load(spark, sf_dir, "events")), cfg)


def chunks(spark: SparkSession, sf_dir: str, cfg: Config = Config()) -> DataFrame:
    return generic_task(spark, chunking.labeled(corpora.documents(spark, sf_dir)), cfg)


def worked_examples(spark: SparkSession) -> DataFrame:
    """The printed examples: word tags of a sentence, and two phrases that share a tag but no context."""
    rows = [(0, 0, ["我", "爱", "北京", "天安门"]), (1, 0, ["吃", "水果"]), (2, 0, ["打", "籃球"]), (3, 0, ["十全十美"])]
    return tags.encode_bmes(spark.createDataFrame(rows, "doc_id long, sent_no int, words array<string>"))



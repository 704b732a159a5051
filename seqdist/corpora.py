"""The corpora: labeled, unlabeled in-domain and out-of-domain, development and test, and cuts of them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import html, io, tags, text
from .session import generation


def source_number(source) -> F.Column:
    return F.regexp_extract(source, r"(\d+)$", 1).cast("int")


def select(docs: DataFrame, lang: str | None = "en", src_lo: int | None = None, src_hi: int | None = None, labels: DataFrame | None = None, min_quality: int | None = None) -> DataFrame:
    """Documents of a language, a range of sources and a least quality (documents without a label count as 0)."""
    out = docs if lang is None else docs.where(F.col("lang") == lang)
    if src_lo is not None:
        out = out.where(source_number(F.col("source")).between(src_lo, src_hi))
    if min_quality is not None:
        out = out.join(labels.select("doc_id", "quality"), "doc_id", "left").where(F.coalesce("quality", F.lit(0)) >= min_quality).drop("quality")
    return out


def gold(docs: DataFrame) -> DataFrame:
    """Labeled sentences: doc_id, sent_no, words, chars, tags."""
    return tags.encode_bmes(text.sentences(docs.select("doc_id", "text")))


def unlabeled(sents: DataFrame) -> DataFrame:
    """The characters alone: neither words nor tags nor white space pass."""
    return sents.select("doc_id", "sent_no", "chars")


def documents(spark: SparkSession, sf_dir: str, lo: int = 0, hi: int = 19, lang: str | None = "en") -> DataFrame:
    return gold(select(io.load(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source"]), lang, lo, hi))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = io.load(spark, sf_dir, "pages", ["page_id", "html"])
    return gold(rows.select(F.col("page_id").alias("doc_id"), html.article_text(F.col("html")).alias("text")))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = io.load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    return gold(rows.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text"))


@dataclass
class Corpora:
    labeled: DataFrame
    u_a: DataFrame
    u_b: DataFrame
    dev: DataFrame
    test: DataFrame


def without_known(sents: DataFrame, known: DataFrame) -> DataFrame:
    """Sentences whose characters are no sentence of known: no leak of copied lines into development or test."""
    return sents.withColumn("_text", _text()).join(_texts(known), "_text", "left_anti").drop("_text")


def _text() -> F.Column:
    """A sequence as one string, much smaller than its array; separators keep symbols apart."""
    return F.array_join("chars", text.MARK)


def _texts(sents: DataFrame) -> DataFrame:
    return sents if sents.columns == ["_text"] else sents.select(_text().alias("_text")).distinct()


def make(spark: SparkSession, sf_dir: str, *, labeled: tuple[int, int] = (0, 7), twentieths: int = 20, u_chars: int | None = None) -> Corpora:
    """Sources 0-7 are labeled, 8-15 in-domain without labels, 16-17 development, 18-19 test; pages are out of domain."""
    whole = documents(spark, sf_dir, *labeled)
    train = fraction(whole, twentieths)
    u_a, u_b = unlabeled(documents(spark, sf_dir, 8, 15)), unlabeled(pages(spark, sf_dir))
    if u_chars:
        u_a, u_b = take_chars(u_a, u_chars), take_chars(u_b, u_chars)
    known = generation(_texts(whole))  # read for both
    return Corpora(train, u_a, u_b, without_known(documents(spark, sf_dir, 16, 17), known), without_known(documents(spark, sf_dir, 18, 19), known))


def fraction(labeled: DataFrame, twentieths: int) -> DataFrame:
    """A part of the documents; source is doc_id mod 20, so what is left of doc_id after that is hashed."""
    return labeled.where(F.pmod(F.floor(F.col("doc_id") / 20) * 7919, F.lit(20)) < twentieths)


def take_chars(sents: DataFrame, budget: int) -> DataFrame:
    """The first sentences by (doc_id, sent_no), up to and with the one that reaches the budget.

    Sums of documents, of ranges of a thousand documents and of a thousand such ranges: each window sees the rows of one
    range, and only the ranges of ranges, a row for a million documents, are added up in one task.
    """
    n = sents.groupBy("doc_id").agg(F.sum(F.size("chars")).alias("n"))
    slot = lambda c, k: F.floor(F.col(c) / k)
    docs = n.withColumns({"slot": slot("doc_id", 1000), "area": slot("doc_id", 1_000_000)})
    slots = docs.groupBy("area", "slot").agg(F.sum("n").alias("n"))
    areas = slots.groupBy("area").agg(F.sum("n").alias("n"))
    upto = lambda *by, order: F.sum("n").over((Window.partitionBy(*by) if by else Window).orderBy(order)) - F.col("n")
    areas = areas.select("area", upto(order="area").alias("area_before")).where(F.col("area_before") < budget)
    slots = slots.withColumn("within", upto("area", order="slot")).join(areas, "area").select("slot", (F.col("area_before") + F.col("within")).alias("slot_before")).where(F.col("slot_before") < budget)
    docs = docs.withColumn("within", upto("slot", order="doc_id")).join(slots, "slot").select("doc_id", (F.col("slot_before") + F.col("within")).alias("doc_before")).where(F.col("doc_before") < budget)
    in_doc = Window.partitionBy("doc_id").orderBy("sent_no")
    rows = sents.join(docs, "doc_id").withColumn("at", F.col("doc_before") + F.sum(F.size("chars")).over(in_doc) - F.size("chars"))
    return rows.where(F.col("at") < budget).select(sents.columns)


def cap(sents: DataFrame, max_len: int = 512) -> DataFrame:
    """Sequences cut into parts of at most max_len symbols; part numbers the parts."""
    arrays = [c for c in ("chars", "tags") if c in sents.columns]
    rows = sents.withColumn("part", F.explode(F.sequence(F.lit(0), F.floor((F.size("chars") - 1) / max_len).cast("int"))))
    return rows.withColumns({c: F.slice(c, F.col("part") * max_len + 1, F.lit(max_len)) for c in arrays})


def dedup(sents: DataFrame) -> DataFrame:
    """One row of each text: that of the smallest (doc_id, sent_no)."""
    first = sents.groupBy("chars").agg(F.min(F.struct("doc_id", "sent_no")).alias("k")).select(F.col("k.doc_id").alias("doc_id"), F.col("k.sent_no").alias("sent_no"))
    return sents.join(first, ["doc_id", "sent_no"], "left_semi")


def sample(df: DataFrame, share: float, seed: int = 42) -> DataFrame:
    """A repeatable sample by the hash of (doc_id, sent_no)."""
    return df.where(F.pmod(F.xxhash64("doc_id", "sent_no", F.lit(seed)), F.lit(1 << 20)) < share * (1 << 20))


def stats(sents: DataFrame) -> DataFrame:
    """Word types, words, character types, characters: one row."""
    words_ = sents.select(F.explode("words").alias("w")).groupBy("w").count()
    chars_ = sents.select(F.explode("chars").alias("c")).groupBy("c").count()
    return words_.agg(F.count(F.lit(1)).alias("word_types"), F.sum("count").alias("words")).crossJoin(chars_.agg(F.count(F.lit(1)).alias("char_types"), F.sum("count").alias("chars")))

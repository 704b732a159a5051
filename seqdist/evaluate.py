"""Scores of segmentations and entities, gains, curves, divergences."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import counting

KEYS = ("doc_id", "sent_no", "start", "end")


def _scores(df: DataFrame, gold: str = "n_gold", pred: str = "n_pred", hit: str = "n_hit") -> DataFrame:
    p, r = F.try_divide(F.col(hit), F.col(pred)), F.try_divide(F.col(hit), F.col(gold))
    f = F.coalesce(F.try_divide(2 * F.col(hit), F.col(gold) + F.col(pred)), F.lit(0.0))
    return df.withColumns({"p": F.coalesce(p, F.lit(0.0)), "r": F.coalesce(r, F.lit(0.0)), "f": f})


def prf(gold: DataFrame, pred: DataFrame, by: str | None = None) -> DataFrame:
    """Precision, recall and F of spans (doc_id, sent_no, start, end [, kind]): one pass over both, no join of each pair.

    by='kind' gives a row for each kind and one (null kind) for all; the kind must then agree for a hit.
    """
    keys = list(KEYS) + ([by] if by else [])
    both = gold.select(*keys, F.lit(1).alias("g"), F.lit(0).alias("p")).unionByName(pred.select(*keys, F.lit(0).alias("g"), F.lit(1).alias("p")))
    spans = both.groupBy(*keys).agg(F.max("g").alias("g"), F.max("p").alias("p"))
    spans = spans.rollup(by) if by else spans.groupBy()
    out = spans.agg(F.coalesce(F.sum("g"), F.lit(0)).alias("n_gold"), F.coalesce(F.sum("p"), F.lit(0)).alias("n_pred"), F.coalesce(F.sum(F.col("g") * F.col("p")), F.lit(0)).alias("n_hit"))
    return _scores(out)


def oov_recall(gold: DataFrame, pred: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """Recall over reference words (column word) that are not in vocabulary (word); with the rate of such words and recall of the others."""
    known = vocabulary.select("word").distinct().withColumn("known", F.lit(1))
    rows = gold.select(*KEYS, "word").join(pred.select(*KEYS).distinct().withColumn("hit", F.lit(1)), list(KEYS), "left").join(known, "word", "left")
    oov = F.col("known").isNull()
    out = rows.agg(F.count(F.lit(1)).alias("n_gold"), F.count_if(oov).alias("n_oov"), F.count_if(oov & F.col("hit").isNotNull()).alias("n_oov_hit"), F.count_if(~oov & F.col("hit").isNotNull()).alias("n_iv_hit"))
    return _recalls(out)


def _recalls(out: DataFrame) -> DataFrame:
    return out.withColumns({"oov_rate": F.try_divide("n_oov", "n_gold"), "oov_r": F.try_divide("n_oov_hit", "n_oov"), "iv_r": F.try_divide(F.col("n_iv_hit"), F.col("n_gold") - F.col("n_oov"))})


def prf_tags(tagged: DataFrame, gold: str = "gold", pred: str = "tags") -> DataFrame:
    """prf of the words of two taggings that stand in one row: no word leaves its sentence."""
    return prf_hits(counting.word_hits(tagged, gold, pred))


def prf_hits(hits: DataFrame, *by: str) -> DataFrame:
    """Scores of (n_gold, n_pred, n_hit), added up."""
    return _scores(hits.groupBy(*by).agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n_gold", "n_pred", "n_hit")]))


def oov_recall_tags(tagged: DataFrame, vocabulary: DataFrame, gold: str = "gold", pred: str = "tags") -> DataFrame:
    """oov_recall of two taggings that stand in one row: words are counted before they are looked up."""
    known = vocabulary.select("word").distinct().withColumn("known", F.lit(1))
    rows = counting.words_hit(tagged, gold, pred).groupBy("word").agg(F.sum("n").alias("n"), F.sum("n_hit").alias("n_hit")).join(known, "word", "left")
    total = lambda c, ok: F.coalesce(F.sum(F.when(ok, F.col(c))), F.lit(0))
    oov = F.col("known").isNull()
    return _recalls(rows.agg(total("n", F.lit(True)).alias("n_gold"), total("n", oov).alias("n_oov"), total("n_hit", oov).alias("n_oov_hit"), total("n_hit", ~oov).alias("n_iv_hit")))


def surface_prf(gold: DataFrame, pred: DataFrame, seen: DataFrame) -> DataFrame:
    """Scores by kind and in all (null kind) of entities (doc_id, kind, surface), each occurrence counted, and of gold ones
    whose (kind, surface) is not in seen."""
    keys = ["doc_id", "kind", "surface"]
    both = gold.groupBy(*keys).agg(F.count(F.lit(1)).alias("g")).join(pred.groupBy(*keys).agg(F.count(F.lit(1)).alias("p")), keys, "full_outer")
    rows = both.join(seen.select("kind", "surface").distinct().withColumn("known", F.lit(1)), ["kind", "surface"], "left").withColumns({"g": F.coalesce("g", F.lit(0)), "p": F.coalesce("p", F.lit(0))})
    hit, total = F.least("g", "p"), lambda c: F.coalesce(F.sum(c), F.lit(0))
    fresh = lambda c: F.when(F.col("known").isNull(), c).otherwise(0)
    return _scores(rows.rollup("kind").agg(total("g").alias("n_gold"), total("p").alias("n_pred"), total(hit).alias("n_hit"), total(fresh(F.col("g"))).alias("n_oov"), total(fresh(hit)).alias("n_oov_hit")))


def gains(scores: DataFrame, base: str, new: str) -> DataFrame:
    """Absolute gain, relative gain and error reduction of two F columns."""
    b, n = F.col(base), F.col(new)
    return scores.withColumns({"gain_abs": n - b, "gain_rel": n / b - 1, "error_reduction": (n - b) / (1 - b)})


def convergence(history: DataFrame, eps: float = 1e-3) -> DataFrame:
    """First round (round, f) whose F is within eps of the last round's."""
    last = history.agg(F.max_by("f", "round").alias("f_last"))
    return history.crossJoin(F.broadcast(last)).where(F.abs(F.col("f") - F.col("f_last")) <= eps).agg(F.min("round").alias("round"))


def curve(history: DataFrame) -> DataFrame:
    """The learning curve with each round's change."""
    return history.withColumn("delta", F.col("f") - F.lag("f").over(Window.partitionBy("run").orderBy("round")))


def label_churn(before: DataFrame, after: DataFrame) -> DataFrame:
    """Positions, and those whose tag differs, of two taggings of the same sentences (doc_id, sent_no, tags)."""
    rows = before.select("doc_id", "sent_no", F.col("tags").alias("x")).join(after.select("doc_id", "sent_no", F.col("tags").alias("y")), ["doc_id", "sent_no"])
    changed = F.size(F.filter(F.zip_with("x", "y", lambda a, b: a != b), lambda d: d))
    out = rows.agg(F.coalesce(F.sum(F.size("x")), F.lit(0)).alias("n"), F.coalesce(F.sum(changed), F.lit(0)).alias("n_changed"))
    return out.withColumn("churn", F.try_divide("n_changed", "n"))


def tag_accuracy(gold: DataFrame, pred: DataFrame) -> DataFrame:
    return label_churn(gold, pred).select("n", (F.col("n") - F.col("n_changed")).alias("n_right"), (1 - F.col("churn")).alias("accuracy"))


def dsf_divergence(one: DataFrame, two: DataFrame, labels: int = 4) -> DataFrame:
    """For each template: contexts of both tables, of one alone, and the mean L1 distance and KL divergence weighted by the
    first table's totals (add-one smoothing for KL)."""
    a = one.select("template", "ctx", F.col("total").alias("t1"), F.col("counts").alias("c1"))
    b = two.select("template", "ctx", F.col("total").alias("t2"), F.col("counts").alias("c2"))
    rows = a.join(b, ["template", "ctx"], "full_outer")
    both = F.col("t1").isNotNull() & F.col("t2").isNotNull()
    l1 = sum((F.abs(F.get("c1", F.lit(i)) / F.col("t1") - F.get("c2", F.lit(i)) / F.col("t2")) for i in range(labels)), F.lit(0.0))
    smooth = lambda c, t, i: (F.get(c, F.lit(i)) + 1) / (F.col(t) + labels)
    kl = sum((smooth("c1", "t1", i) * F.ln(smooth("c1", "t1", i) / smooth("c2", "t2", i)) for i in range(labels)), F.lit(0.0))
    weight = F.when(both, F.col("t1"))
    return rows.groupBy("template").agg(F.count_if(both).alias("n_both"), F.count_if(F.col("t2").isNull()).alias("n_first"), F.count_if(F.col("t1").isNull()).alias("n_second"), (F.sum(weight * l1) / F.sum(weight)).alias("l1"), (F.sum(weight * kl) / F.sum(weight)).alias("kl"))

"""Hidden Markov tagger: counts by SQL, Viterbi as a fold over the sentence's array; no Python on the data path."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import counting
from ..session import generation, small
from ..tags import BMES, TagSet


def counts(tagged: DataFrame) -> DataFrame:
    """(kind, label, what, n): emissions and steps in one pass."""
    return counting.pairs(tagged).groupBy("kind", "label", "what").agg(F.sum("n").alias("n"))


def emissions(tagged: DataFrame) -> DataFrame:
    """(label, symbol, n)"""
    return counts(tagged).where("kind = 'emission'").select("label", F.col("what").alias("symbol"), "n")


def transitions(tagged: DataFrame) -> DataFrame:
    """(label, next, n); '^' before the first label and '$' after the last."""
    return counts(tagged).where("kind = 'step'").select("label", F.col("what").alias("next"), "n")


@dataclass
class HmmTagger:
    emission: DataFrame  # symbol, p array<double>: log probabilities by label id
    step: list[list[float]]
    start: list[float]
    unknown: list[float]
    tagset: TagSet

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        """Adds tags: the best path, ties to the smallest label id."""
        k = len(self.tagset.labels)
        number = lambda x: F.lit(float(x))
        at = sents.select("doc_id", "sent_no", F.posexplode("chars").alias("pos", "symbol")).join(small(self.emission), "symbol", "left")
        rows = at.groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_list(F.struct("pos", F.coalesce("p", F.array(*map(number, self.unknown))).alias("p"))))["p"].alias("ps"))
        labels = F.array(*map(F.lit, self.tagset.labels))

        def fold(state, p):
            paths = []
            for j in range(k):
                ways = [F.struct((F.get(state, F.lit(i))["score"] + number(self.step[i][j]) + F.get(p, F.lit(j))).alias("score"), F.lit(-i).alias("tie"), F.get(state, F.lit(i))["path"].alias("path")) for i in range(k)]
                best = F.array_max(F.array(*[F.struct(w["score"].alias("score"), w["tie"].alias("tie")) for w in ways]))
                path = F.get(state, -best["tie"])["path"]
                paths.append(F.struct(best["score"].alias("score"), F.concat(path, F.array(F.lit(j))).alias("path")))
            return F.array(*paths)

        first = F.array(*[F.struct((number(self.start[j]) + F.get(F.get("ps", F.lit(0)), F.lit(j))).alias("score"), F.array(F.lit(j)).alias("path")) for j in range(k)])
        last = F.aggregate(F.slice("ps", F.lit(2), F.greatest(F.size("ps") - 1, F.lit(0))), first, fold)
        best = F.array_max(F.transform(last, lambda x, j: F.struct(x["score"].alias("score"), (-j).alias("tie"), x["path"].alias("path"))))["path"]
        tags = rows.select("doc_id", "sent_no", F.transform(best, lambda j: F.get(labels, j)).alias("tags"))
        return sents.drop("tags").join(tags, ["doc_id", "sent_no"])


def fit(labeled: DataFrame, tagset: TagSet = BMES, smooth: float = 0.1) -> HmmTagger:
    import math

    k, place = len(tagset.labels), {x: i for i, x in enumerate(tagset.labels)}
    every = generation(counts(labeled))
    emitted, steps = every.where("kind = 'emission'"), every.where("kind = 'step'")
    wide = emitted.select("label", F.col("what").alias("symbol"), "n").groupBy("symbol").pivot("label", list(tagset.labels)).agg(F.sum("n"))
    totals = {r.label: r.n for r in emitted.groupBy("label").agg(F.sum("n").alias("n")).collect()}  # a row a label
    symbols = wide.count()
    bottom = [math.log(totals.get(x, 0) + smooth * (symbols + 1)) for x in tagset.labels]
    p = F.array(*[F.ln(F.coalesce(F.col(x), F.lit(0)) + F.lit(smooth)) - F.lit(b) for x, b in zip(tagset.labels, bottom)])
    n = [[0] * k for _ in range(k + 1)]
    for r in steps.where("what <> '$'").collect():  # a row a pair of labels
        n[place.get(r.label, k)][place[r.what]] += r.n
    ok_start, _, ok = tagset.allowed()
    log = lambda row, allowed: [math.log((x + smooth) / (sum(row) + k * smooth)) if a else -1e9 for x, a in zip(row, allowed)]
    return HmmTagger(generation(wide.select("symbol", p.alias("p"))), [log(n[i], ok[i]) for i in range(k)], log(n[k], ok_start), [math.log(smooth) - b for b in bottom], tagset)


@dataclass
class DistributionHmm:
    """An HMM whose symbols are characters with the discretized distribution of their context."""

    inner: HmmTagger
    table: DataFrame
    template: str
    tagset: TagSet

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        keep = [c for c in sents.columns if c != "tags"]
        tagged = self.inner.transform(with_keys(sents.select("doc_id", "sent_no", "chars"), self.table, self.template)).select("doc_id", "sent_no", "tags")
        return sents.select(keep).join(tagged, ["doc_id", "sent_no"])


def with_keys(sents: DataFrame, table: DataFrame, template: str) -> DataFrame:
    """sents whose symbols are followed by the key of their context's distribution."""
    from . import majority

    stub = sents.withColumn("tags", F.coalesce("tags", F.array()) if "tags" in sents.columns else F.transform("chars", lambda c: F.lit("")))
    keys = majority.disc_keys(stub, table, template).groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_list(F.struct("pos", "key")))["key"].alias("_keys"))
    return sents.join(keys, ["doc_id", "sent_no"]).withColumn("chars", F.zip_with("chars", "_keys", lambda c, k: F.concat(c, F.lit("|"), k))).drop("_keys")


def with_distributions(labeled: DataFrame, table: DataFrame, template: str = "window", tagset: TagSet = BMES) -> DistributionHmm:
    return DistributionHmm(fit(generation(with_keys(labeled.select("doc_id", "sent_no", "chars", "tags"), table, template)), tagset), table, template, tagset)

"""Light tagger: the majority label of each position's key; joins and aggregations alone, so SQL can check every step."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import dsf, featurize
from ..session import generation, small
from ..tags import BMES, TagSet


@dataclass
class MajorityTagger:
    """Most frequent label of each template context, e.g. of the character itself; `other` where that is unknown."""

    table: DataFrame
    template: str = "basic"
    other: str = "S"
    tagset: TagSet = BMES

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        return by_context(sents, self.table, self.template, self.other, self.tagset)

    def counted(self, rows: DataFrame) -> DataFrame:
        """(before, c, after, n) with label."""
        return _labeled(rows, self.table, self.template, self.other)


def _labeled(rows: DataFrame, known: DataFrame, template: str, other: str) -> DataFrame:
    found = rows.withColumn("ctx", dsf.context_of(template)).join(small(known.select("ctx", "label")), "ctx", "left")
    return found.select("before", "c", "after", F.coalesce("label", F.lit(other)).alias("label"), "n")


def by_context(sents: DataFrame, known: DataFrame, template: str, other: str, tagset: TagSet, most: int = 1_000_000) -> DataFrame:
    """sents with tags: the label of each position's context in known (ctx, label), `other` where it has none.

    At most `most` contexts are broadcast and sentences stay whole; more are joined to the positions.
    """
    known = known.select("ctx", "label")
    if len(known.select(F.lit(1)).limit(most + 1).take(most + 1)) > most:
        stub = sents.withColumn("tags", F.transform("chars", lambda c: F.lit("")))
        rows = dsf.positions(stub, (template,), edges="sentinel", keep=("doc_id", "sent_no")).select("doc_id", "sent_no", "pos", "ctx")
        return collect(rows.join(known, "ctx", "left").withColumn("label", F.coalesce("label", F.lit(other))), sents)
    found = known.toArrow()
    place = {label: i for i, label in enumerate(tagset.labels)}
    lookup = featurize._sorted(featurize._keys_of(found.column("ctx").to_pylist()), np.array([place[x] for x in found.column("label").to_pylist()], dtype=np.int64))
    shared = sents.sparkSession.sparkContext.broadcast((lookup, place[other], tagset.labels))
    keep = [c for c in sents.columns if c != "tags"]
    at, offsets = keep.index("chars"), featurize.OFFSETS[template]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, rest, labels = shared.value
        for batch in batches:
            lengths = featurize.lengths_of(batch.column(at))
            seq = featurize.Sequence(featurize.codes_of(batch.column(at)), lengths)
            ok, row = table.find(featurize.string_key([seq.at(o) for o in offsets]))
            ids = np.where(ok, table.values[row] if len(table.values) else rest, rest)
            ends = pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(ends, pa.array(list(labels), pa.string()).take(pa.array(ids)))], names=[*keep, "tags"])

    return sents.select(keep).mapInArrow(run, T.StructType([*sents.select(keep).schema.fields, T.StructField("tags", T.ArrayType(T.StringType()))]))


def collect(labels: DataFrame, sents: DataFrame) -> DataFrame:
    """Position rows (doc_id, sent_no, pos, label) back to tags arrays of the sentences."""
    tags = labels.groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_list(F.struct("pos", "label"))).alias("x"))
    keep = [c for c in sents.columns if c != "tags"]
    return sents.select(keep).join(tags.select("doc_id", "sent_no", F.col("x.label").alias("tags")), ["doc_id", "sent_no"])


def fit(labeled: DataFrame, template: str = "basic", tagset: TagSet = BMES) -> MajorityTagger:
    return MajorityTagger(generation(dsf.mode_label(dsf.context_counts(labeled, (template,), tagset, edges="sentinel"), tagset)), template, tagset.labels[-1], tagset)


def disc_keys(sents: DataFrame, table: DataFrame, template: str) -> DataFrame:
    """(doc_id, sent_no, pos, label, key): key is the discretized label distribution of the position's context, '-' if unknown."""
    rows = dsf.positions(sents, (template,), edges="sentinel", keep=("doc_id", "sent_no"))
    known = table.where(F.col("template") == template).select("ctx", F.array_join("disc", ",").alias("key"))
    return rows.join(known, "ctx", "left").select("doc_id", "sent_no", "pos", "label", F.coalesce("key", F.lit("-")).alias("key"))


@dataclass
class DistributionTagger:
    """The most frequent label of positions whose context has the same discretized distribution; `other` where that is unknown."""

    known: DataFrame  # ctx, label
    template: str
    other: str  # the label of unknown contexts
    tagset: TagSet = BMES

    def positions(self, sents: DataFrame) -> DataFrame:
        """(doc_id, sent_no, pos, label)"""
        stub = sents.withColumn("tags", F.transform("chars", lambda c: F.lit("")))
        rows = dsf.positions(stub, (self.template,), edges="sentinel", keep=("doc_id", "sent_no"))
        return rows.join(small(self.known.withColumnRenamed("label", "found")), "ctx", "left").select("doc_id", "sent_no", "pos", F.coalesce("found", F.lit(self.other)).alias("label"))

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        return by_context(sents, self.known, self.template, self.other, self.tagset)

    def counted(self, rows: DataFrame) -> DataFrame:
        """(before, c, after, n) with label."""
        return _labeled(rows, self.known, self.template, self.other)


def _counts(labeled: DataFrame, template: str, tagset: TagSet) -> DataFrame:
    """Labels of each context of labeled text; those of a written table are counted once for all rounds."""
    counts = lambda: dsf.context_counts(labeled, (template,), tagset, edges="sentinel").select("ctx", "counts")
    if not hasattr(labeled, "_generation"):
        return counts()
    if (template, tagset.name) not in (found := labeled.__dict__.setdefault("_label_counts", {})):
        found[template, tagset.name] = generation(counts())
    return found[template, tagset.name]


def by_distribution(labeled: DataFrame, table: DataFrame, template: str = "window", tagset: TagSet = BMES) -> DistributionTagger:
    """Labels are counted by context before contexts are looked up, so no join key is hot."""
    known = table.where(F.col("template") == template).select("ctx", F.array_join("disc", ",").alias("key"))
    rows = _counts(labeled, template, tagset).join(known, "ctx", "left").groupBy(F.coalesce("key", F.lit("-")).alias("key"))
    sums = rows.agg(F.array(*[F.sum(F.get("counts", F.lit(i))) for i in range(len(tagset.labels))]).alias("counts"))
    labels = generation(dsf.mode_label(sums.withColumns({"template": F.lit(template), "ctx": F.col("key")}), tagset).select(F.col("ctx").alias("key"), "label"))  # as many keys as there are discretized distributions
    unknown = labels.where("key = '-'").first()
    own = known.join(labels, "key", "left").select("ctx", F.coalesce("label", F.lit(tagset.labels[-1])).alias("label"))
    return DistributionTagger(generation(own), template, unknown.label if unknown else tagset.labels[-1], tagset)


def one_round(labeled: DataFrame, u_a: DataFrame, u_b: DataFrame, tags_a: DataFrame, tags_b: DataFrame, template: str = "window", scale: int = 10) -> dict[str, DataFrame]:
    """One crossed round with majority taggers over discretized distributions: new tags of both corpora, and both tables.

    T_a learns from L looked up in the table of a; U_a is then relabeled by T_b with the table of b, U_b by T_a with that of a.
    """
    table = {k: dsf.build(dsf.context_counts(t, (template,), edges="sentinel"), template, scale) for k, t in (("a", tags_a), ("b", tags_b))}
    taggers = {k: by_distribution(labeled, table[k], template) for k in "ab"}
    return {"a": taggers["b"].positions(u_a), "b": taggers["a"].positions(u_b), "table_a": table["a"], "table_b": table["b"], "own": taggers["a"].positions(u_a)}

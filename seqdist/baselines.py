"""What the method is compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import featurize, text
from .session import generation
from .tags import word_tags


def _at_cuts(sents: DataFrame, tables: list[DataFrame], offsets: list[int], decide) -> DataFrame:
    """sents with the tags of the segmentation that decide makes.

    tables (s, v: string of two symbols, number) are broadcast, and sentences stay whole.  decide gets for
    each table the numbers of the strings that start at offsets from a position (and whether it is in the table), and says where words start.
    """
    found = [t.select("s", F.col("v").cast("double").alias("v")).toArrow() for t in tables]
    lookups = [featurize._sorted(featurize._keys_of(t.column("s").to_pylist()), t.column("v").to_numpy()) for t in found]
    shared, keep = sents.sparkSession.sparkContext.broadcast(lookups), [c for c in sents.columns if c != "tags"]
    at = keep.index("chars")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lengths = featurize.lengths_of(batch.column(at))
            seq = featurize.Sequence(featurize.codes_of(batch.column(at)), lengths)
            columns = []
            for table, o in zip(shared.value, offsets):
                ok, row = table.find(featurize.string_key([seq.at(o), seq.at(o + 1)]))
                ok = ok & seq.inside(min(o, 0), max(o + 1, 0))
                columns.append((ok, table.values[row] if len(table.values) else np.zeros(seq.n)))
            begin = (seq.left == 0) | decide(*columns)
            end = seq.right == 0
            end[:-1] |= begin[1:]
            ids = np.where(begin, np.where(end, 3, 0), np.where(end, 2, 1))
            ends = pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(ends, pa.array(list("BMES")).take(pa.array(ids)))], names=[*keep, "tags"])

    return sents.select(keep).mapInArrow(run, T.StructType([*sents.select(keep).schema.fields, T.StructField("tags", T.ArrayType(T.StringType()))]))


def _few(table: DataFrame, most: int) -> bool:
    return len(table.select(F.lit(1)).limit(most + 1).take(most + 1)) <= most


def _cuts_to_tags(sents: DataFrame, cuts: DataFrame) -> DataFrame:
    """Tags of the segmentation with cuts (doc_id, sent_no, pos: a word starts there)."""
    starts = cuts.where("pos > 0").groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_set("pos")).alias("cuts"))
    rows = sents.drop("tags").join(starts, ["doc_id", "sent_no"], "left")
    every = F.concat(F.array(F.lit(0)), F.coalesce("cuts", F.array().cast("array<int>")), F.array(F.size("chars")))
    lengths = F.zip_with(F.slice(every, F.lit(2), F.size(every) - 1), F.slice(every, F.lit(1), F.size(every) - 1), lambda b, a: b - a)
    return rows.withColumn("tags", F.flatten(F.transform(F.filter(lengths, lambda n: n > 0), lambda n: word_tags(n)))).drop("cuts")


def _pairs(sents: DataFrame, *offsets: int) -> DataFrame:
    """(doc_id, sent_no, pos, s0, s1, ...) of inner positions: the two symbols that start at each offset, null over an edge."""
    own, none = F.col("chars"), lambda n: F.array_repeat(F.lit(None).cast("string"), F.lit(n))
    ahead = lambda o: F.slice(F.concat(none(max(0, -o)), own, none(max(0, o))), F.lit(1 + max(0, o)), F.size(own))
    shifts = sorted({x for o in offsets for x in (o, o + 1)})
    at = sents.select("doc_id", "sent_no", F.posexplode_outer(F.arrays_zip(*[ahead(o).alias(f"c{o + 9}") for o in shifts])).alias("pos", "x")).where("pos > 0")
    return at.select("doc_id", "sent_no", "pos", *[F.concat(text.symbol(F.col(f"x.c{o + 9}")), text.symbol(F.col(f"x.c{o + 10}"))).alias(f"s{i}") for i, o in enumerate(offsets)])


def unsup_mi_segment(sents: DataFrame, mi: DataFrame, mi_cut: float = 0.0, most: int = 1_000_000) -> DataFrame:
    """Unsupervised: a word starts where the mutual information of the two characters is unknown or below mi_cut.

    A table of up to `most` rows is broadcast, a larger one joined to the positions; both ways give the same tags.
    """
    one = generation(mi.where("len_a = 1 and len_b = 1").select(F.concat("a", "b").alias("s"), F.round("mi", 6).alias("v")))
    if _few(one, most):
        return _at_cuts(sents, [one], [-1], lambda x: ~x[0] | (x[1] < mi_cut))
    rows = _pairs(sents, -1).join(one.withColumnRenamed("s", "s0"), "s0", "left")
    return _cuts_to_tags(sents, rows.where(F.coalesce("v", F.lit(-1e9)) < mi_cut))


def unsup_av_segment(sents: DataFrame, av: DataFrame, av_cut: int = 3, most: int = 1_000_000) -> DataFrame:
    """Unsupervised: a word starts between two pairs of characters if the left varies on its right and the right on its
    left in av_cut ways or more (unknown pairs, as at edges and punctuation, vary without end).  Large tables as above."""
    two = generation(av.where("len = 2").select("s", "lav", "rav"))
    left, right = two.select("s", F.col("rav").alias("v")), two.select("s", F.col("lav").alias("v"))
    if _few(two, most):
        return _at_cuts(sents, [left, right], [-2, 0], lambda x, y: (~x[0] | (x[1] >= av_cut)) & (~y[0] | (y[1] >= av_cut)))
    much = F.lit(1 << 40)
    rows = _pairs(sents, -2, 0).join(left.select(F.col("s").alias("s0"), F.col("v").alias("rav")), "s0", "left").join(right.select(F.col("s").alias("s1"), F.col("v").alias("lav")), "s1", "left")
    return _cuts_to_tags(sents, rows.where((F.coalesce("rav", much) >= av_cut) & (F.coalesce("lav", much) >= av_cut)))


def max_match(sents: DataFrame, vocabulary: DataFrame, limit: int = 2_000_000) -> DataFrame:
    """Longest match from the left against a word list.

    Up to limit words the list is broadcast.  A longer one is joined with the strings of the text, and the longest word that
    starts at each position is followed from word to word; both ways give the same tags.
    """
    listed = vocabulary.select("word").distinct()
    longest = listed.agg(F.max(F.length("word"))).first()[0] or 1
    if len(listed.limit(limit + 1).take(limit + 1)) > limit:
        return _max_match_by_join(sents, listed, longest)
    words = [r[0] for r in listed.collect()]
    known = sents.sparkSession.sparkContext.broadcast(frozenset(words))

    @F.pandas_udf("array<string>")
    def segment(texts: pd.Series) -> pd.Series:
        def one(text: str) -> list[str]:
            tags, at = [], 0
            while at < len(text):
                size = next((k for k in range(min(longest, len(text) - at), 1, -1) if text[at : at + k] in known.value), 1)
                tags += ["S"] if size == 1 else ["B", *"M" * (size - 2), "E"]
                at += size
            return tags

        return texts.map(one)

    return sents.withColumn("tags", segment(F.array_join("chars", "")))


def _max_match_by_join(sents: DataFrame, listed: DataFrame, longest: int) -> DataFrame:
    at = sents.select("doc_id", "sent_no", "chars", F.posexplode("chars").alias("pos", "c"))
    sizes = F.sequence(F.lit(1), F.least(F.lit(longest), F.size("chars") - F.col("pos")))
    pieces = at.select("doc_id", "sent_no", "pos", F.explode(F.transform(sizes, lambda k: F.array_join(F.slice("chars", F.col("pos") + 1, k), ""))).alias("word"))
    # strings are looked up once each: a string that many places share is one row of the join
    found = pieces.select("word").distinct().join(listed, "word", "left_semi")
    best = pieces.where(F.length("word") > 1).join(found, "word", "left_semi").groupBy("doc_id", "sent_no", "pos").agg(F.max(F.length("word")).alias("size"))
    rows = at.select("doc_id", "sent_no", "pos").join(best, ["doc_id", "sent_no", "pos"], "left").groupBy("doc_id", "sent_no")
    steps = rows.agg(F.sort_array(F.collect_list(F.struct("pos", F.coalesce("size", F.lit(1)).alias("size"))))["size"].alias("sizes"))
    start = F.struct(F.lit(0).alias("next"), F.array().cast("array<int>").alias("words"))
    walk = F.aggregate(F.sequence(F.lit(0), F.size("sizes") - 1), start, lambda s, i: F.when(i == s["next"], F.struct((i + F.get("sizes", i)).alias("next"), F.concat(s["words"], F.array(F.get("sizes", i))).alias("words"))).otherwise(s))
    tagged = steps.select("doc_id", "sent_no", F.flatten(F.transform(walk["words"], lambda n: word_tags(n))).alias("tags"))
    return sents.drop("tags").join(tagged, ["doc_id", "sent_no"])


def crf_plus_rules(tagged: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """Tagger output with dictionary rules: two neighbouring words that are unknown alone and known together become one."""
    from .tags import decode_bmes

    spans = decode_bmes(tagged)
    known = vocabulary.select("word").distinct()
    from pyspark.sql import Window

    order = Window.partitionBy("doc_id", "sent_no").orderBy("start")
    rows = spans.select("doc_id", "sent_no", "start", "end", "word", F.lead("word").over(order).alias("after")).withColumn("both", F.concat("word", "after"))
    rows = rows.join(known.select(F.col("word"), F.lit(1).alias("k1")), "word", "left").join(known.select(F.col("word").alias("after"), F.lit(1).alias("k2")), "after", "left").join(known.select(F.col("word").alias("both"), F.lit(1).alias("k3")), "both", "left")
    rows = rows.withColumn("glue", F.coalesce(F.col("k1").isNull() & F.col("k2").isNull() & F.col("k3").isNotNull(), F.lit(False)))
    rows = rows.withColumn("taken", F.coalesce(F.lag("glue").over(order), F.lit(False)))
    rows = rows.withColumn("opens", ~(F.col("taken") & ~F.coalesce(F.lag("taken").over(order), F.lit(False))))
    rows = rows.withColumn("word_no", F.sum(F.col("opens").cast("int")).over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    merged = rows.groupBy("doc_id", "sent_no", "word_no").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    tags = merged.groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_list(F.struct("start", word_tags(F.col("end") - F.col("start")).alias("t")))).alias("x"))
    return tagged.drop("tags").join(tags.select("doc_id", "sent_no", F.flatten("x.t").alias("tags")), ["doc_id", "sent_no"])

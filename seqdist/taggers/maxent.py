"""Log-linear token model (each position by itself) and Viterbi over its scores: Spark ML's logistic regression."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.ml.classification import LogisticRegression
from pyspark.ml.linalg import SparseVector, VectorUDT
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..tags import BMES, TagSet
from ..templates import baseline
from . import crf


def vectors(sents: DataFrame, bits: int = 14) -> DataFrame:
    """(doc_id, sent_no, pos, features) with hashed baseline attributes, and label where sents has tags."""
    rows = baseline(sents)
    hashed = F.array_sort(F.array_distinct(F.transform("attrs", lambda a: F.pmod(F.xxhash64(a), F.lit(1 << bits)).cast("int"))))
    make = F.udf(lambda at: SparseVector(1 << bits, at, [1.0] * len(at)), VectorUDT())  # Spark ML has no built-in for this
    out = rows.select("doc_id", "sent_no", "pos", make(hashed).alias("features"))
    if "tags" in sents.columns:
        out = out.join(sents.select("doc_id", "sent_no", F.posexplode("tags").alias("pos", "tag")), ["doc_id", "sent_no", "pos"])
    return out


@dataclass
class MaxentTagger:
    """A CRF whose steps are all alike: state weights by logistic regression, legal paths by Viterbi."""

    model: object
    tagset: TagSet
    bits: int

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        rows = self.model.transform(vectors(sents.drop("tags"), self.bits))
        from pyspark.ml.functions import vector_to_array

        scores = rows.select("doc_id", "sent_no", "pos", F.transform(vector_to_array("probability"), lambda p: F.ln(p + 1e-9)).alias("u"))
        per = scores.groupBy("doc_id", "sent_no").agg(F.sort_array(F.collect_list(F.struct("pos", "u")))["u"].alias("u"))
        tagset = self.tagset

        @F.pandas_udf(T.ArrayType(T.StringType()))
        def path(us):
            k = len(tagset.labels)
            w = crf.Weights(np.zeros((1, k)), np.zeros((k, k)), np.zeros(k), np.zeros(k))
            return us.map(lambda u: [tagset.labels[j] for j in crf.viterbi(np.array(list(map(list, u)))[None], np.array([len(u)]), w, tagset)[0]])

        return sents.drop("tags").join(per.select("doc_id", "sent_no", path("u").alias("tags")), ["doc_id", "sent_no"])


def fit(labeled: DataFrame, tagset: TagSet = BMES, bits: int = 14, max_iter: int = 20, l2: float = 1e-4) -> MaxentTagger:
    rows = vectors(labeled, bits).withColumn("label", (F.array_position(F.array(*map(F.lit, tagset.labels)), F.col("tag")) - 1).cast("double"))
    return MaxentTagger(LogisticRegression(maxIter=max_iter, regParam=l2, family="multinomial").fit(rows.select("features", "label")), tagset, bits)

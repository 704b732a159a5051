"""Character n-grams and what stands before and after them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import counting, text
from .text import PUNCT


def occurrences(sents: DataFrame, max_len: int = 4, drop_punct: bool = True) -> DataFrame:
    """A row for each place of each string of 1..max_len characters within a sentence: len, s, prev, next.

    prev and next are null at the edges.  With drop_punct strings that hold punctuation are left out (neighbours may).
    """
    at = sents.select(F.transform("chars", text.symbol).alias("chars")).select(F.posexplode("chars").alias("i", "c"), "chars")
    cut = lambda k: F.array_join(F.slice("chars", F.col("i") + 1, F.lit(k)), "") if k > 1 else F.col("c")
    each = F.array(*[F.when(F.col("i") + k <= F.size("chars"), F.struct(F.lit(k).alias("len"), cut(k).alias("s"), F.get("chars", F.col("i") - 1).alias("prev"), F.get("chars", F.col("i") + k).alias("next"))) for k in range(1, max_len + 1)])
    rows = at.select(F.explode(each).alias("g")).where("g is not null").select("g.*")
    return rows.where(~F.col("s").rlike(PUNCT)) if drop_punct else rows


def counts(sents: DataFrame, max_len: int = 4, min_count: int = 1, drop_punct: bool = True) -> DataFrame:
    rows = counting.ngrams(sents, max_len)
    rows = rows.where(~F.col("s").rlike(PUNCT)) if drop_punct else rows
    out = rows.groupBy("len", "s").agg(F.sum("n").alias("n"))
    return out.where(F.col("n") >= min_count) if min_count > 1 else out


def totals(ngrams: DataFrame) -> DataFrame:
    """Occurrences of each length: a row a length."""
    return ngrams.groupBy("len").agg(F.sum("n").alias("total"))

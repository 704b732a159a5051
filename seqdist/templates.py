"""Baseline attributes of each position as Catalyst expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Stand for what lies before and after a sentence.
BEFORE, AFTER = "\u0002", "\u0003"


def _symbol(chars: str, i: Column, o: int) -> Column:
    return F.coalesce(F.get(chars, i + o), F.when(i + o < 0, F.lit(BEFORE)).otherwise(F.lit(AFTER)))


def attributes(chars: str, i: Column, unigram: int = 2, bigram: int = 2, redup1: bool = True, redup2: bool = True) -> dict[str, list[Column]]:
    """Attribute strings by family.

    Characters at offsets -unigram..unigram; pairs that start at -bigram..bigram-1; whether the character at -1..1 equals
    the next; whether the one at -3..1 equals the next but one.
    """
    at = lambda o: _symbol(chars, i, o)
    same = lambda o, d: F.when(F.get(chars, i + o) == F.get(chars, i + o + d), "1").otherwise("0")  # noqa: E731  edges equal nothing
    out = {
        "unigram": [F.concat(F.lit(f"U[{o}]="), at(o)) for o in range(-unigram, unigram + 1)],
        "bigram": [F.concat(F.lit(f"Bi[{o}]="), at(o), at(o + 1)) for o in range(-bigram, bigram)],
        "redup1": [F.concat(F.lit(f"R1[{o}]="), same(o, 1)) for o in range(-1, 2)] if redup1 else [],
        "redup2": [F.concat(F.lit(f"R2[{o}]="), same(o, 2)) for o in range(-3, 2)] if redup2 else [],
    }
    return out


def baseline(sents: DataFrame, families: tuple[str, ...] = ("unigram", "bigram", "redup1", "redup2"), keep: tuple[str, ...] = ("doc_id", "sent_no"), **options) -> DataFrame:
    """(keep, pos, attrs): 17 attributes at each position with the default options."""
    at = sents.select(*keep, F.posexplode("chars").alias("pos", "c"), "chars")
    every = attributes("chars", F.col("pos"), **options)
    return at.select(*keep, "pos", F.array(*[a for f in families for a in every[f]]).alias("attrs"))


def family_counts(sents: DataFrame, family: str) -> DataFrame:
    """How often each attribute of a family occurs: the model's size before hashing."""
    return baseline(sents, (family,), keep=()).select(F.explode("attrs").alias("attr")).groupBy("attr").agg(F.count(F.lit(1)).alias("n"))

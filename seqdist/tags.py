"""Position-in-word tags: encoding, decoding, other tag sets."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class TagSet:
    """Labels in id order, which may start and end a sequence, and which may follow which."""

    name: str
    labels: tuple[str, ...]
    start_ok: frozenset[str]
    end_ok: frozenset[str]
    follows: dict[str, frozenset[str]] = field(hash=False)

    def id(self, label: str) -> int:
        return self.labels.index(label)

    def allowed(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Masks of starts, ends and steps."""
        k = self.labels
        return np.array([x in self.start_ok for x in k]), np.array([x in self.end_ok for x in k]), np.array([[y in self.follows[x] for y in k] for x in k])


def bmes() -> TagSet:
    inner, outer = frozenset("ME"), frozenset("BS")
    return TagSet("bmes", ("B", "M", "E", "S"), outer, frozenset("ES"), {"B": inner, "M": inner, "E": outer, "S": outer})


def bi() -> TagSet:
    both = frozenset("BI")
    return TagSet("bi", ("B", "I"), frozenset("B"), both, {"B": both, "I": both})


def bio(kinds: tuple[str, ...] = ("",)) -> TagSet:
    name = lambda p, k: f"{p}-{k}" if k else p
    starts = frozenset(name("B", k) for k in kinds) | {"O"}
    follows = {"O": starts} | {name(p, k): starts | {name("I", k)} for k in kinds for p in "BI"}
    return TagSet("bio", ("O", *(name(p, k) for k in kinds for p in "BI")), starts, frozenset(follows), follows)


def bioes(kinds: tuple[str, ...]) -> TagSet:
    """Entity tags: O, and B/I/E/S for each kind."""
    starts = frozenset(f"{p}-{k}" for k in kinds for p in "BS") | {"O"}
    follows: dict[str, frozenset[str]] = {"O": starts}
    for k in kinds:
        inside = frozenset({f"I-{k}", f"E-{k}"})
        follows |= {f"B-{k}": inside, f"I-{k}": inside, f"E-{k}": starts, f"S-{k}": starts}
    return TagSet("bioes", ("O", *(f"{p}-{k}" for k in kinds for p in "BIES")), starts, frozenset({"O"} | {f"{p}-{k}" for k in kinds for p in "ES"}), follows)


BMES = bmes()


def word_tags(n: Column, scheme: str = "bmes") -> Column:
    """Tags of one word of n characters."""
    first, middle, last, single = {"bmes": "BMES", "bi": "BIIB", "bio": "BIIB"}[scheme]
    return F.when(n == 1, F.array(F.lit(single))).otherwise(F.concat(F.array(F.lit(first)), F.array_repeat(F.lit(middle), n - 2), F.array(F.lit(last))))


def tags_of(word_list: Column, scheme: str = "bmes") -> Column:
    first, middle, last, single = {"bmes": "BMES", "bi": "BIIB", "bio": "BIIB"}[scheme]
    each = F.transform(word_list, lambda w: F.when(F.length(w) == 1, F.lit(single)).otherwise(F.concat(F.lit(first), F.repeat(F.lit(middle), F.length(w) - 2), F.lit(last))))
    joined = F.array_join(each, "")
    return F.when(joined == "", F.array().cast("array<string>")).otherwise(F.split(joined, ""))


def encode_bmes(df: DataFrame, words_col: str = "words", scheme: str = "bmes") -> DataFrame:
    """Adds chars and tags; no UDF, no shuffle."""
    from .text import characters

    return df.withColumns({"chars": characters(F.col(words_col)), "tags": tags_of(F.col(words_col), scheme)})


def starts_of(tags: Column) -> Column:
    """Places (from 0) where words start: the first, every B or S, and what follows E or S - so illegal sequences are repaired."""
    places = F.sequence(F.lit(0), F.size(tags) - 1)
    return F.filter(places, lambda i: (i == 0) | F.get(tags, i).isin("B", "S") | F.get(tags, i - 1).isin("E", "S"))


def spans_of(tags: Column) -> Column:
    """Word spans [start, end) of a tag array; none of an empty one."""
    starts = starts_of(tags)
    ends = F.concat(F.slice(starts, F.lit(2), F.greatest(F.size(starts) - 1, F.lit(0))), F.array(F.size(tags)))
    return F.when(F.size(tags) > 0, F.arrays_zip(starts.alias("start"), ends.alias("end"))).otherwise(F.array().cast("array<struct<start:int,end:int>>"))


def decode_bmes(df: DataFrame, tags_col: str = "tags") -> DataFrame:
    """A row for each word: the keys of df (doc_id, sent_no), start, end, word."""
    rows = df.select("doc_id", "sent_no", "chars", F.inline(spans_of(F.col(tags_col))))
    return rows.select("doc_id", "sent_no", "start", "end", F.array_join(F.slice("chars", F.col("start") + 1, F.col("end") - F.col("start")), "").alias("word"))

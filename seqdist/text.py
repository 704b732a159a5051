"""Words, sentences and characters as Catalyst expressions."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A word is a run of letters, a run of digits, or one other visible character.
WORD = r"\p{L}+|\p{N}+|\S"
SENTENCE = r"[^.!?]*[.!?]+|[^.!?]+"
PUNCT = r"\p{P}"
#: Stands before and after a symbol that is longer than a character, wherever symbols are put together to one string.
MARK = "\u001f"


def symbol(c: Column) -> Column:
    """A symbol as a part of a context or an n-gram: itself, or between marks, so that "ab" + "c" is not "a" + "bc"."""
    return F.when(F.length(c) > 1, F.concat(F.lit(MARK), c, F.lit(MARK))).otherwise(c)


def joined(symbols: Column) -> Column:
    """Several symbols as one string."""
    return F.array_join(F.transform(symbols, symbol), "")


def symbols_of(s: str) -> list[str]:
    """The symbols that joined put together."""
    return [a or b for a, b in re.findall(f"{MARK}([^{MARK}]*){MARK}|([^{MARK}])", s, re.S)]


def words(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(WORD), F.lit(0))


def chars(text: Column) -> Column:
    """Characters (code points) without white space."""
    return F.regexp_extract_all(text, F.lit(r"\S"), F.lit(0))


def characters(word_list: Column) -> Column:
    """Characters of a list of words, one after the other."""
    joined_ = F.array_join(word_list, "")
    return F.when(joined_ == "", F.array().cast("array<string>")).otherwise(F.split(joined_, ""))


def is_punct(c: Column, pattern: str = PUNCT) -> Column:
    return c.rlike(pattern)


def sentence_list(text: Column) -> Column:
    return F.flatten(F.transform(F.split(text, "\n"), lambda line: F.regexp_extract_all(line, F.lit(SENTENCE), F.lit(0))))


def sentences(docs: DataFrame, *, text_col: str = "text") -> DataFrame:
    """A row for each sentence with a word: the other columns, sent_no (of all pieces of the text, from 0) and words.

    Null and empty texts give no row.  The outer form and a filter on the piece itself: for the inner form, and for a filter on
    the words, Spark would run the regular expressions again below, once for each thing that is asked of their result.
    """
    keep = [c for c in docs.columns if c != text_col]
    rows = docs.select(*keep, F.posexplode_outer(sentence_list(F.col(text_col))).alias("sent_no", "sentence"))
    return rows.where(F.col("sentence").rlike(r"\S")).select(*keep, "sent_no", words(F.col("sentence")).alias("words"))

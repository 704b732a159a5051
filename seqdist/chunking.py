"""Chunking: stretches between punctuation marks as segments of words."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tags import word_tags
from .text import PUNCT


def labeled(sents: DataFrame) -> DataFrame:
    """doc_id, sent_no, chars (the words without punctuation), tags of the stretches between punctuation."""
    marked = F.transform("words", lambda w: F.when(w.rlike(f"^{PUNCT}$"), F.lit("\u0000")).otherwise(w))
    chunks = F.filter(F.transform(F.split(F.array_join(marked, " "), "\u0000"), lambda c: F.trim(c)), lambda c: c != "")
    parts = sents.select("doc_id", "sent_no", F.transform(chunks, lambda c: F.split(c, " ")).alias("chunks")).where(F.size("chunks") > 0)
    return parts.select("doc_id", "sent_no", F.flatten("chunks").alias("chars"), F.flatten(F.transform("chunks", lambda c: word_tags(F.size(c)))).alias("tags"))

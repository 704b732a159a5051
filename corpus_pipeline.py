"""The corpus pipeline: documents pass through five of the operators of seqdist.llm, one after the other.

Each stage gets what its predecessor kept, written and read again, and returns the columns of documents; the last returns
the token files' digest: doc_id, start, n_tokens, ids_crc32 for each row that it got, the files being in training order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqdist.llm import decontaminate, mixing, neardup, tokens, toxicity
from seqdist.llm.shared import cut, drop, read, rows_that_may_be_in, unused


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents whose grade of toxicity is 1 or more with probability 0.5 or more."""
    return toxicity.keep_clean(docs, toxicity.fit(docs, read(spark, sf_dir, "labels")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of near-duplicates: of its smallest id, null being the largest.

    Rows are judged one by one, by their texts: rows that share an id, or have none, go only as near-duplicates.  Rows
    without words are no near-duplicates; of those that share an id, one stays.
    """
    key = unused(docs, "_row")
    keyed = cut(docs.withColumn(key, F.monotonically_increasing_id()))
    rows = cut(neardup.groups(keyed, row_col=key).select(F.col(key).alias("_row"), "doc_id", "cls", "kept", "n_shingles"))
    stay = rows.where(F.col("kept") & ((F.col("n_shingles") > 0) | F.col("doc_id").isNotNull()))
    again = cut(stay.groupBy("doc_id", "cls").agg(F.min("_row").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("of"), F.col("cls").alias("of_cls"), "first"))
    copies = stay.join(again, (F.col("cls") == F.col("of_cls")) & F.col("doc_id").eqNullSafe(F.col("of"))).where("_row <> first")
    gone = cut(rows.where(~F.col("kept")).select("_row").unionByName(copies.select("_row")))
    drop(rows, again)
    # only rows that the filter cannot rule out are shuffled: those that go, and a few more
    gone = gone.withColumnRenamed("_row", key)
    suspects = rows_that_may_be_in(keyed, gone, key).join(gone, key, "left_anti")
    sure = rows_that_may_be_in(keyed, gone, key, outside=True)
    return sure.unionByName(suspects).select(docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that hold a benchmark item."""
    return decontaminate.keep_clean(docs, read(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents by the curriculum's plan: a row for each copy taken, in training order."""
    return mixing.mix(docs)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of what is left, read back.

    The files hold the documents in the order in which the mixing stage wrote them, its training order, so start counts the
    ids that are trained on before; docs that are no stored table are taken in ascending doc_id order.
    """
    return tokens.checksums(tokens.write_and_read(docs, order=tokens.stored_order(docs)))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("token_output", write_tokens),
]
#: The learned and tokenizing stages have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        before, docs = docs, cut(stage(spark, docs, sf_dir))
        drop(before)
    out = STAGES[-1][1](spark, docs, sf_dir)
    drop(docs)  # the token files are written
    return out

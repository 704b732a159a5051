"""What a user of any sequence task needs: long rows in, labeled sequences out; SQL functions."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class SequenceTask:
    """Sequences doc_id, sent_no, chars [, tags] of any symbols."""

    rows: DataFrame

    @staticmethod
    def from_long(df: DataFrame, seq: str, order: str, symbol: str, label: str | None = None) -> SequenceTask:
        """One row a symbol; ties of order are settled by the symbol."""
        fields = [F.col(order).alias("o"), F.col(symbol).cast("string").alias("s")] + ([F.col(label).alias("l")] if label else [])
        out = df.groupBy(F.col(seq).cast("long").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct(*fields))).alias("x"))
        return SequenceTask(out.select("doc_id", F.lit(0).alias("sent_no"), F.col("x.s").alias("chars"), *([F.col("x.l").alias("tags")] if label else [])))


FUNCTIONS = {
    "bmes_encode": "CREATE OR REPLACE TEMPORARY FUNCTION bmes_encode(w STRING) RETURNS STRING RETURN CASE WHEN length(w) = 1 THEN 'S' ELSE concat('B', repeat('M', length(w) - 2), 'E') END",
    "dsf_scale": "CREATE OR REPLACE TEMPORARY FUNCTION dsf_scale(n BIGINT, total BIGINT, scale BIGINT) RETURNS INT RETURN CAST((scale * n) div total AS INT)",
    "count_words": r"CREATE OR REPLACE TEMPORARY FUNCTION count_words(t STRING) RETURNS INT RETURN size(regexp_extract_all(t, '\\p{L}+|\\p{N}+|\\S', 0))",
}


def register(spark: SparkSession, sf_dir: str | None = None, tables: tuple[str, ...] = ("documents", "pages", "conversations", "events")) -> None:
    """SQL functions, and views of the given tables."""
    for sql in FUNCTIONS.values():
        spark.sql(sql)
    for t in tables if sf_dir else ():
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)

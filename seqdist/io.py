"""Sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """text, csv, json, orc or parquet, with an explicit schema for csv and json (nothing is inferred)."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema and fmt != "text" else reader).format(fmt).load(path)


def read_segmented(spark: SparkSession, path: str) -> DataFrame:
    """Segmented text, one sentence a line, words parted by blanks: sentence id and words."""
    rows = spark.read.text(path).where(F.trim("value") != "")
    return rows.select(F.monotonically_increasing_id().alias("doc_id"), F.lit(0).alias("sent_no"), F.split(F.trim("value"), r"\s+").alias("words"))


def write_segmented(sents: DataFrame, path: str) -> None:
    sents.select(F.array_join("words", " ").alias("value")).write.text(path)


def read_columns(spark: SparkSession, path: str) -> DataFrame:
    """Column format: symbol TAB label, a blank line ends a sequence."""
    rows = spark.read.option("lineSep", "\n\n").text(path).where(F.trim("value") != "")
    lines = F.filter(F.split("value", "\n"), lambda x: x != "")
    return rows.select(F.monotonically_increasing_id().alias("doc_id"), F.lit(0).alias("sent_no"), F.transform(lines, lambda x: F.split_part(x, F.lit("\t"), F.lit(1))).alias("chars"), F.transform(lines, lambda x: F.split_part(x, F.lit("\t"), F.lit(2))).alias("tags"))


def write_columns(sents: DataFrame, path: str) -> None:
    body = F.array_join(F.zip_with("chars", "tags", lambda c, t: F.concat(c, F.lit("\t"), t)), "\n")
    sents.select(body.alias("value")).write.option("lineSep", "\n\n").text(path)


def write(df: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "errorifexists", max_records: int = 0) -> None:
    writer = df.write.mode(mode).option("maxRecordsPerFile", max_records)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, keys: list[str]) -> None:
    """A table whose rows are hashed by keys, so that later joins on them need no shuffle."""
    df.write.bucketBy(buckets, *keys).sortBy(*keys).mode("overwrite").saveAsTable(table)

"""Sessions for runs of one's own, and the folder that a cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def local(cores: int = 8, partitions: int = 8, memory: str = "12g") -> SparkSession:
    conf = {"spark.sql.shuffle.partitions": partitions, "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": memory, "spark.sql.execution.arrow.maxRecordsPerBatch": 2000, "spark.scheduler.mode": "FAIR"}
    return SparkSession.builder.master(f"local[{cores}]").config(map=conf).getOrCreate()


def shared_folder(spark: SparkSession) -> str:
    """A new path in spark.checkpoint.dir, which all executors share; in a folder of our own where that is unset on one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all its machines share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="seqdist-"))
        root = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{root}/seqdist-{uuid.uuid4().hex}"


def generation(df: DataFrame, path: str | None = None, **options: str | int) -> DataFrame:
    """Writes df as a Parquet generation and reads it back: lineage ends, a lost executor costs nothing."""
    path = path or shared_folder(df.sparkSession)
    df.write.options(**options).mode("overwrite").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._generation = path
    return out


def small_batches(spark: SparkSession, rows: int = 2_000, size: int = 8 << 20) -> None:
    """Arrow batches of so many rows and bytes at most, but for a longer row: Spark doubles a batch's memory as it grows, beside its heap."""
    conf = spark._jsparkSession.sessionState().conf()
    for key, now, most in (("maxRecordsPerBatch", conf.arrowMaxRecordsPerBatch(), rows), ("maxBytesPerBatch", conf.arrowMaxBytesPerBatch(), size)):
        if not 0 < now <= most:
            spark.conf.set(f"spark.sql.execution.arrow.{key}", str(most))


def forget(*tables: DataFrame) -> None:
    """Deletes generations that nothing reads any more."""
    for df in tables:
        if path := getattr(df, "_generation", None):
            at = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def small(df: DataFrame, most: int = 1_000_000) -> DataFrame:
    """df, to be broadcast if it has at most `most` rows; counted no further than that."""
    return F.broadcast(df) if len(df.select(F.lit(1)).limit(most + 1).take(most + 1)) <= most else df

"""Helpers the operators of this package have in common."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The words of most contracts: everything between ASCII blanks (space, tab, newline, VT, FF, CR).
WORD = r"[^\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: what spark.checkpoint.dir says, or one of our own where unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all its machines share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="seqdist-"))
        root = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{root}/llm-{uuid.uuid4().hex}"


def cut(df: DataFrame, **options: str) -> DataFrame:
    """Writes df as a table in the shared folder and reads it back: lineage ends here, lost executors cost nothing."""
    spark, path = df.sparkSession, shared_dir(df.sparkSession)
    df.write.options(**{"compression": "zstd"} | options).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._seqdist_path = path
    return out


def drop(*tables: DataFrame) -> None:
    """Deletes what cut wrote, once nothing that is still to be computed reads it."""
    for df in tables:
        if path := getattr(df, "_seqdist_path", None):
            at = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def small_batches(spark: SparkSession, most: int = 2000) -> None:
    """Rows that go to Python at a time: texts are long, and an executor holds a batch several times over."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= most:
        spark.conf.set(key, str(most))


def give_back() -> None:
    """Hands freed memory back to the system at the end of a task: workers live on, and so would their largest size."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def map_batches(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[dict] | dict], schema: str) -> DataFrame:
    """mapInArrow with fn: record batch -> one dict of columns, or several.  Partition order is kept."""
    small_batches(df.sparkSession)
    target = df.sparkSession.createDataFrame([], schema).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(target)
        for batch in batches:
            out = fn(batch)
            for cols in [out] if isinstance(out, dict) else out:
                arrays = [x if isinstance(x, (pa.Array, pa.ChunkedArray)) else pa.array(x, type=f.type) for f, x in zip(arrow, (cols[f.name] for f in arrow))]
                yield pa.RecordBatch.from_arrays(arrays, schema=arrow)
        give_back()

    return df.mapInArrow(run, target)


def list_array(values: np.ndarray, sizes: np.ndarray, kind: pa.DataType) -> pa.Array:
    """A list column out of flat values and the size of each list."""
    offsets = np.zeros(len(sizes) + 1, dtype=np.int32)
    np.cumsum(sizes, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values, type=kind))


def ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """starts[0], starts[0]+1, ... for sizes[0] values, then the same for the next."""
    total = int(sizes.sum())
    if not total:
        return np.zeros(0, dtype=np.int64)
    ends = np.cumsum(sizes)
    return np.repeat(starts - (ends - sizes), sizes) + np.arange(total)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (xor-shifts and odd multipliers)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


def unused(df: DataFrame, name: str) -> str:
    """name, or with underscores until no column of df is called so (in any case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def counted(df: DataFrame, limit: int) -> bool:
    """Whether df has at most limit rows, without counting further."""
    return len(df.select(F.lit(1)).limit(limit + 1).take(limit + 1)) <= limit


def rows_that_may_be_in(rows: DataFrame, ids: DataFrame, key: str, most_bits: int = 1 << 27, outside: bool = False) -> DataFrame:
    """The rows whose key is among those of ids, and a few others: a Bloom filter, so what follows shuffles little else.

    The filter has 16 bits a key up to most_bits (16 MB), the proven bound of what is collected and broadcast; with more
    keys it lets more through, never less.  Null keys are let through.  outside gives all the other rows instead.
    """
    spark = rows.sparkSession
    bits, keys = 1 << 16, ids.count()
    while bits < most_bits and bits < 16 * keys:
        bits *= 2
    slots = [F.pmod(F.xxhash64(F.col(key), F.lit(seed)), F.lit(bits)) for seed in (1, 2)]
    words = ids.where(F.col(key).isNotNull()).select(F.explode(F.array(*slots)).alias("slot")).groupBy(F.shiftright("slot", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(slot & 63 as int))")).alias("mask"))
    found = words.toArrow()
    filled = np.zeros(bits // 64, dtype=np.int64)
    filled[found.column(0).to_numpy()] = found.column(1).to_numpy()
    shared = spark.sparkContext.broadcast(filled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = np.ones(batch.num_rows, dtype=bool)
            for k in (0, 1):
                slot = batch.column(k).to_numpy(zero_copy_only=False)
                ok &= (shared.value[slot >> 6] >> (slot & 63) & 1) > 0
            ok |= np.asarray(batch.column(2).is_null())
            ok = ~ok if outside else ok
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(ok)) for c in batch.columns[2:]], names=batch.schema.names[2:])

    first = [F.col(key), *(F.col(c) for c in rows.columns if c != key)]
    names = [unused(rows, f"_slot{i}") for i in (0, 1)]
    return rows.select(*(s.alias(n) for n, s in zip(names, slots)), *first).mapInArrow(run, rows.select(*first).schema)

"""Token-ID output: Parquet files of token lists with delta encoding, small row groups and page indexes.

File format: one row per document in ascending doc_id order (or the order asked for) over the files' part numbers
  part          int         number of the range of doc_ids that the file holds
  first         long        ids before this document within its part
  doc_id        long
  n_tokens      long        with the end id
  ids           array<int>  delta-encoded, no dictionary
The Parquet writer (format version 2) stores a column and an offset index for every page, so a reader that asks for
n_tokens never touches the pages of ids, and a reader that asks for a doc_id range reads those pages alone.
Ids before a document = (ids of all smaller parts, from n_tokens alone) + first.
"""

from __future__ import annotations

import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window

from .shared import list_array, map_batches, partitions, ranges, read, shared_dir, small_batches
from .words import BYTE, Rolling, raw, slices

END_ID = 2
VOCABULARY = "byte_bpe_50k.json"
_VISIBLE, _LETTER, _MARK = np.zeros(256, dtype=bool), np.zeros(256, dtype=bool), np.zeros(256, dtype=bool)
_VISIBLE[33:127] = True
_LETTER[[*range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1)]] = True
_MARK[33:127] = True
_MARK[[*range(ord("0"), ord("9") + 1), *range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1), ord("'"), ord("|")]] = False


def pieces(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Where the UTF-8 texts data[at[i]:at[i+1]] can be cut so that the ids of the pieces are those of the whole.

    Byte-level BPE never merges over these cuts: before a blank or newline that stands between two visible Latin
    characters, and between a Latin letter and an ASCII mark (but for the apostrophe, which begins English endings, and the
    bar, which stands in the vocabulary's one special token).  All other stretches stay whole.
    """
    n = len(data)
    d = np.zeros(n + 3, dtype=np.uint8)
    d[2:-1] = data
    before, here, after = d[1:-2], d[2:-1], d[3:]
    wide = (d[:-3] == 0xC3) & ((before & 0xC0) == 0x80)  # the character before is one of U+00C0..U+00FF
    letter = _LETTER[before] | (wide & (before != 0x97) & (before != 0xB7))
    cut = ((here == 32) | (here == 10)) & (_VISIBLE[before] | wide) & (_VISIBLE[after] | (after == 0xC3))
    cut |= letter & _MARK[here]
    cut[at[:-1][at[:-1] < n]] = True
    return np.flatnonzero(cut)


class Table:
    """64-bit key -> number, open addressing, whole arrays at a time.  Keys are hashes: the user compares what they stand for."""

    def __init__(self, bits: int):
        self.keys, self.numbers, self.mask = np.zeros(1 << bits, dtype=np.uint64), np.zeros(1 << bits, dtype=np.int32), np.uint64((1 << bits) - 1)

    def find(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(len(keys), -1, dtype=np.int64)
        left, slot = np.arange(len(keys)), (keys & self.mask).astype(np.int64)
        while len(left):
            there = self.keys[slot]
            hit = there == keys[left]
            out[left[hit]] = self.numbers[slot[hit]]
            on = ~hit & (there != 0)
            left, slot = left[on], (slot[on] + 1) & int(self.mask)
        return out

    def add(self, keys: np.ndarray, numbers: np.ndarray) -> None:
        """Of distinct keys that are not there."""
        slot = (keys & self.mask).astype(np.int64)
        while len(keys):
            free = self.keys[slot] == 0
            self.keys[slot[free]] = keys[free]
            won = self.keys[slot] == keys
            self.numbers[slot[won]] = numbers[won]
            keys, numbers, slot = keys[~won], numbers[~won], (slot[~won] + 1) & int(self.mask)


class Encoder:
    """A tokenizer that remembers the ids of pieces by their hash; forgets everything when full, so memory is bounded.

    A piece that is met again is compared byte by byte with the one that is remembered, so equal hashes of unlike pieces
    change nothing.
    """

    def __init__(self, path: str, most: int = 700_000):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.most = Tokenizer.from_file(path), most
        self.forget()

    def forget(self) -> None:
        self.table, self.known, self.used = Table(self.most.bit_length() + 1), 0, 0
        self.flat, self.start, self.size = np.zeros(1 << 20, dtype=np.int32), np.zeros(1 << 18, dtype=np.int64), np.zeros(1 << 18, dtype=np.int32)
        self.bytes, self.byte_start, self.byte_size, self.byte_used = np.zeros(1 << 20, dtype=np.uint8), np.zeros(1 << 18, dtype=np.int64), np.zeros(1 << 18, dtype=np.int64), 0

    def learn(self, keys: np.ndarray | None, new: list[bytes]) -> None:
        """Remembers pieces under their keys; without keys, under their numbers alone."""
        for a in range(0, len(new), 20_000):
            some = new[a : a + 20_000]
            found = [x.ids for x in self.tokenizer.encode_batch_fast([p.decode("utf-8") for p in some], add_special_tokens=False)]
            sizes, lengths = (np.fromiter(map(len, x), dtype=np.int64, count=len(found)) for x in (found, some))
            total, more, n = int(sizes.sum()), int(lengths.sum()), self.known
            while n + len(found) > len(self.start):
                self.start, self.size, self.byte_start, self.byte_size = (np.append(x, x) for x in (self.start, self.size, self.byte_start, self.byte_size))
            while self.used + total > len(self.flat):
                self.flat = np.append(self.flat, self.flat)
            while self.byte_used + more > len(self.bytes):
                self.bytes = np.append(self.bytes, self.bytes)
            self.flat[self.used : self.used + total] = np.fromiter(chain.from_iterable(found), dtype=np.int32, count=total)
            self.bytes[self.byte_used : self.byte_used + more] = np.frombuffer(b"".join(some), dtype=np.uint8)
            self.start[n : n + len(found)], self.size[n : n + len(found)] = self.used + np.cumsum(sizes) - sizes, sizes
            self.byte_start[n : n + len(found)], self.byte_size[n : n + len(found)] = self.byte_used + np.cumsum(lengths) - lengths, lengths
            if keys is not None:
                self.table.add(keys[a : a + 20_000], np.arange(n, n + len(found)))
            self.known, self.used, self.byte_used = n + len(found), self.used + total, self.byte_used + more

    def unlike(self, data: np.ndarray, start: np.ndarray, which: np.ndarray) -> np.ndarray:
        """Pieces (which start at `start` and fill data) whose bytes are not those of the remembered piece `which`."""
        lengths = np.diff(np.append(start, len(data)))
        wrong = self.byte_size[which] != lengths
        own = ranges(np.minimum(self.byte_start[which], len(self.bytes) - lengths), lengths)
        bad = np.flatnonzero(self.bytes[own] != data)
        wrong[np.searchsorted(start, bad, side="right") - 1] = True
        return np.flatnonzero(wrong)

    def encode(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row, and how many each text has; null is an empty text."""
        data, at = raw(texts)
        start = pieces(data, at)
        stop = np.append(start[1:], len(data))[: len(start)]
        keys = Rolling(BYTE[data])(start, stop) | np.uint64(1)  # 0 marks a free slot
        if self.known + len(keys) > self.most:
            self.forget()
        which = self.table.find(keys)
        unknown = np.flatnonzero(which < 0)
        if len(unknown):
            new, index = np.unique(keys[unknown], return_index=True)
            text, index = data.tobytes(), unknown[index]
            if self.known + len(new) > self.table.mask // np.uint64(2):
                self.table = Table(int(2 * (self.known + len(new))).bit_length() + 1)  # one text of more pieces than are kept
                self.known = self.used = self.byte_used = 0
                new, index = np.unique(keys, return_index=True)
                unknown = np.arange(len(keys))
            self.learn(new, [text[a:b] for a, b in zip(start[index].tolist(), stop[index].tolist())])
            which[unknown] = self.table.find(keys[unknown])
        wrong = self.unlike(data, start, which) if len(start) else start
        if len(wrong):
            before = self.known
            self.learn(None, [data[a:b].tobytes() for a, b in zip(start[wrong].tolist(), stop[wrong].tolist())])
            which[wrong] = before + np.arange(len(wrong))
        lengths = self.size[which]
        ids = self.flat[ranges(self.start[which], lengths)]
        ends = np.concatenate([[0], np.cumsum(lengths, dtype=np.int64)])[np.searchsorted(start, at[1:])]
        return np.insert(ids, ends, end).astype(np.int32), np.diff(ends, prepend=0) + 1


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One per worker process, kept from task to task."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def tokenize(docs: DataFrame, vocabulary: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, order: list[Column] | None = None) -> DataFrame:
    """(part, first, doc_id, n_tokens, ids) in ascending doc_id order, or in that of the columns in `order`.

    Null and empty texts give the end id alone.  Rows that share a doc_id are all kept, next to each other, ordered by
    text (null first).  Null doc_ids come first.  An empty table gives an empty one.  Other columns are ignored.
    """
    keys = [f"_order{i}" for i in range(len(order or []))]
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *(c.alias(k) for c, k in zip(order or [], keys)))
    rows = rows.repartitionByRange(partitions(docs.sparkSession), *(keys or ["doc_id"])).sortWithinPartitions(*(keys or ["doc_id", "text"])).select("doc_id", "text")
    small_batches(docs.sparkSession)
    schema = T.StructType.fromDDL("part int, first long, doc_id long, n_tokens long, ids array<int>")

    def run(batches):
        part, before, own = TaskContext.get().partitionId(), 0, encoder(vocabulary)
        for whole in batches:
            for a, b in slices(whole.column(1), 256 << 10):
                batch = whole.slice(a, b - a)
                ids, sizes = own.encode(batch.column(1), end_id)
                first = before + np.cumsum(sizes) - sizes
                before += int(sizes.sum())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(sizes), part, dtype=np.int32)), pa.array(first), batch.column(0), pa.array(sizes), list_array(ids, sizes, pa.int32())], names=schema.names)

    return rows.mapInArrow(run, schema)


def write_tokens(tokens: DataFrame, path: str, *, row_group_bytes: int = 8 << 20, page_bytes: int = 256 << 10) -> None:
    """Writes the file format above by Spark's own writer, so a lost executor leaves no half-written file behind."""
    (
        tokens.write.option("parquet.writer.version", "PARQUET_2_0").option("parquet.block.size", row_group_bytes).option("parquet.page.size", page_bytes)
        .option("parquet.enable.dictionary", "false").option("parquet.page.write-checksum.enabled", "true").option("compression", "zstd").parquet(path)
    )


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids).  The offsets of parts come from the part and n_tokens columns alone."""
    stored = spark.read.schema("part int, first long, doc_id long, n_tokens long, ids array<int>").parquet(path)
    sums = stored.groupBy("part").agg(F.sum("n_tokens").alias("n"))  # one row a part: as many as the writer had tasks
    before = sums.select(F.col("part").alias("of_part"), (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("offset"))
    return stored.join(F.broadcast(before), F.col("part") == F.col("of_part")).select("doc_id", (F.col("offset") + F.col("first")).alias("start"), "n_tokens", "ids")


def checksums(tokens: DataFrame) -> DataFrame:
    """Adds ids_crc32, the unsigned CRC-32 of the ids as little-endian 32-bit integers, in place of ids."""

    def run(batch: pa.RecordBatch) -> dict:
        ids = batch.column(3)
        raw, at = ids.values.to_numpy(zero_copy_only=False).astype("<u4"), ids.offsets.to_numpy()
        crc = [zlib.crc32(raw[a:b]) for a, b in zip(at[:-1], at[1:])]
        return {"doc_id": batch.column(0), "start": batch.column(1), "n_tokens": batch.column(2), "ids_crc32": crc}

    return map_batches(tokens.select("doc_id", "start", "n_tokens", "ids"), run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def stored_order(docs: DataFrame) -> list[Column] | None:
    """The order in which a Parquet table's rows were written, as columns: part number of the file, row within it.

    None if docs is no plain scan of Parquet files that Spark wrote.
    """
    plan = docs._jdf.queryExecution().analyzed()
    while plan.getClass().getSimpleName() in ("Project", "SubqueryAlias", "View"):
        plan = plan.children().head()
    if plan.getClass().getSimpleName() != "LogicalRelation":
        return None
    return [F.regexp_extract("_metadata.file_name", r"part-(\d+)", 1).cast("int"), F.col("_metadata.file_name"), F.col("_metadata.row_index")]


def write_and_read(docs: DataFrame, vocabulary: str | None = None, *, order: list[Column] | None = None) -> DataFrame:
    from seqdist import _tokenizer_assets

    path = shared_dir(docs.sparkSession)
    write_tokens(tokenize(docs, vocabulary or _tokenizer_assets.path(VOCABULARY), order=order), path)
    return read_tokens(docs.sparkSession, path)


def op1_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document, out of the files: doc_id, start, n_tokens, ids_crc32."""
    return checksums(write_and_read(read(spark, sf_dir, "documents")))

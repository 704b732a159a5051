"""Repeated passages: windows of LENGTH words that also start earlier in the corpus, found by level-wise doubling.

Levels are runs of START, 2 * START, ... words up to LENGTH.  On a level each window that is still open is stood for by the
run of least hash inside it, so equal windows are stood for by equal runs, and only about two runs in LENGTH - run + 2 have
to be counted.  A window whose run occurs once cannot repeat and is closed; those that stay open alone are looked at on the
next level, with runs of twice the length, until none is open or the run is the window itself.  Of the windows open then,
the first place of each distinct one is found, and what covers a window that starts elsewhere first is removed.

What travels: counts go by the hash of a run, answers by document.  A run or window that occurs once (or first) is
answered to its one owner; "not answered" means repeated.  So a passage that a third of all documents share costs one
pre-aggregated row a task, and is never gathered.  Whole copies of a text are windows like all others.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import cut, drop, map_batches, read, rows_that_may_be_in
from .words import Words, slices, words

LENGTH = 20
START = 10


def leaders(w: Words, length: int, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First word of each window; of the run of `size` words that stands for it; all runs' first words and hashes."""
    runs, hashes = w.runs(size)
    place = np.zeros(len(w.start) + 1, dtype=np.int64)
    place[runs] = np.arange(len(runs))
    inside = np.maximum(w.counts - length + 1, 0)
    window = np.repeat(w.first[:-1] - (np.cumsum(inside) - inside), inside) + np.arange(inside.sum())
    reach = length - size + 1
    best = np.lib.stride_tricks.sliding_window_view(hashes, reach)[place[window]].argmin(axis=1) if len(window) else window
    return window, window + best, runs, hashes


def levels(length: int, start: int) -> list[int]:
    """Run lengths before the window's own: start, twice that, ...."""
    out = []
    while start < length:
        out.append(start)
        start *= 2
    return out


def text_hashes(w: Words) -> np.ndarray:
    return w.bytes(w.at[:-1], w.at[1:]).view(np.int64)


def _low(h: np.ndarray) -> np.ndarray:
    return (h & np.uint64(0x7FFFFFFF)).astype(np.int32)


def _sha(words_: list[bytes]) -> str:
    return hashlib.sha256(b" ".join(words_)).hexdigest()


def bases(docs: DataFrame, length: int, size: int) -> DataFrame:
    """(doc_id, text_hash, n_words, n_runs that stand for windows on the first level, sha256 of all words)."""

    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            part = batch.slice(a, b - a)
            w = words(part.column(1))
            led = np.unique(leaders(w, length, size)[1])
            yield {"doc_id": part.column(0), "text_hash": text_hashes(w), "n_words": w.counts, "n_runs": np.diff(np.searchsorted(led, w.first)), "sha": [_sha((t or "").encode().split()) for t in part.column(1).to_pylist()]}

    return map_batches(docs, run, "doc_id long, text_hash long, n_words long, n_runs long, sha string")


def standing(docs: DataFrame, length: int, sizes: list[int], size: int) -> DataFrame:
    """(hash, doc_id, at): the runs of `size` words that stand for open windows; docs: doc_id, text and the answers of the levels before."""

    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            w = words(batch.column(1).slice(a, b - a))
            window = open_windows(w, [c.slice(a, b - a) for c in batch.columns[2:]], length, sizes)
            every, led, runs, hashes = leaders(w, length, size)
            led = np.unique(led[np.searchsorted(every, window)])
            text = w.text[led]
            yield {"hash": hashes[np.searchsorted(runs, led)].view(np.int64), "doc_id": batch.column(0).slice(a, b - a).take(pa.array(text)), "at": (led - w.first[text]).astype(np.int32)}

    return map_batches(docs, run, "hash long, doc_id long, at int")


def owners(rows: DataFrame, only_once: bool) -> DataFrame:
    """(doc_id, answers): for each document the places, with 31 bits of hash, of runs that occur once or first."""
    one = rows.groupBy("hash").agg(F.min(F.struct("doc_id", "at")).alias("first"), F.count(F.lit(1)).alias("n"))
    one = one.where("n = 1") if only_once else one
    answer = F.struct(F.col("first.at").alias("at"), F.col("hash").bitwiseAND(F.lit(0x7FFFFFFF)).cast("int").alias("low"))
    return one.select("first.doc_id", answer.alias("answer")).groupBy("doc_id").agg(F.collect_list("answer").alias("answers"))


def _answered(column: pa.Array, w: Words, at: np.ndarray, low: np.ndarray) -> np.ndarray:
    """Whether (at, low) of each word index in `at` is among the answers of its text."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = np.asarray(pa.compute.fill_null(pa.compute.list_value_length(column), 0), dtype=np.int64)
    flat = column.flatten()
    there = flat.field("at").to_numpy(zero_copy_only=False).astype(np.int64) + np.repeat(w.first[:-1], sizes)
    keys = there << 31 | flat.field("low").to_numpy(zero_copy_only=False).astype(np.int64)
    return np.isin(at << 31 | low.astype(np.int64), keys)


def open_windows(w: Words, answers: list[pa.Array], length: int, sizes: list[int]) -> np.ndarray:
    """First word of the windows none of whose runs, one of each level, is answered as occurring once."""
    inside = np.maximum(w.counts - length + 1, 0)
    window = np.repeat(w.first[:-1] - (np.cumsum(inside) - inside), inside) + np.arange(inside.sum())
    for once, size in zip(answers, sizes):
        every, led, runs, hashes = leaders(w, length, size)
        led = led[np.searchsorted(every, window)]
        window = window[~_answered(once, w, led, _low(hashes[np.searchsorted(runs, led)]))]
    return window


def dedup_passages(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, start: int = START, with_text: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) of every row; with_text adds kept_text, null where nothing was removed.

    Null texts have no words.  Rows that share a doc_id are one document at that place: equal places do not remove each
    other, so repeated rows have equal results.  Null ids come before all others.
    """
    texts = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    sizes = levels(length, start)
    base, open_ = cut(bases(texts, length, sizes[0] if sizes else length)), texts
    for k, size in enumerate(sizes):
        once = owners(standing(open_, length, sizes[:k], size), only_once=True).withColumnRenamed("answers", f"once_{size}")
        if k == 0:  # a document all of whose runs are answered has nothing open
            mine = base.groupBy("doc_id").agg(F.sum("n_runs").alias("n_runs")).where("n_runs > 0")
            wanted = cut(mine.join(once, "doc_id", "left").where(f"n_runs > coalesce(size(once_{size}), 0)").select("doc_id", f"once_{size}"))
            still = cut(rows_that_may_be_in(texts, wanted.select("doc_id"), "doc_id").join(wanted, "doc_id").select("doc_id", "text", f"once_{size}"))
            drop(wanted)
        else:
            still = cut(open_.join(once, "doc_id", "left"))
            drop(open_)
        open_ = still
        if open_.isEmpty():
            break
    asked = [int(c[5:]) for c in open_.columns[2:]]

    def whole(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            w = words(batch.column(1).slice(a, b - a))
            window = open_windows(w, [c.slice(a, b - a) for c in batch.columns[2:]], length, asked)
            starts, full = w.runs(length)
            text = w.text[window]
            yield {"hash": full[np.searchsorted(starts, window)].view(np.int64), "doc_id": batch.column(0).slice(a, b - a).take(pa.array(text)), "at": (window - w.first[text]).astype(np.int32)}

    firsts = owners(map_batches(open_, whole, "hash long, doc_id long, at int"), only_once=False).withColumnRenamed("answers", "firsts")

    def settle(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            part = batch.slice(a, b - a)
            w = words(part.column(1))
            window = open_windows(w, part.columns[3:], length, asked)
            starts, full = w.runs(length)
            window = window[~_answered(part.column(2), w, window, _low(full[np.searchsorted(starts, window)]))]
            edge = np.zeros(len(w.start) + 1, dtype=np.int64)
            np.add.at(edge, window, 1)
            np.add.at(edge, window + length, -1)
            stays = np.cumsum(edge)[:-1] == 0
            data, kept = w.data.tobytes(), []
            for i in range(b - a):
                at = np.flatnonzero(stays[w.first[i] : w.first[i + 1]]) + w.first[i]
                kept.append([data[s:e] for s, e in zip(w.start[at].tolist(), w.end[at].tolist())])
            yield {"doc_id": part.column(0), "text_hash": text_hashes(w), "kept": np.array(list(map(len, kept))), "kept_sha": [_sha(k) for k in kept], "kept_text": [b" ".join(k).decode() if with_text else None for k in kept]}

    settled = map_batches(open_.join(firsts, "doc_id", "left").select("doc_id", "text", "firsts", *open_.columns[2:]), settle, "doc_id long, text_hash long, kept long, kept_sha string, kept_text string")
    settled = settled.groupBy("doc_id", "text_hash").agg(F.first("kept").alias("kept"), F.first("kept_sha").alias("kept_sha"), F.first("kept_text").alias("kept_text"))
    out = base.join(settled, ["doc_id", "text_hash"], "left").select(
        F.expr("nullif(doc_id, -9223372036854775807L - 1)").alias("doc_id"), "n_words", (F.col("n_words") - F.coalesce("kept", "n_words")).alias("n_removed"), F.coalesce("kept_sha", "sha").alias("kept_sha256"), "kept_text"
    )
    return out if with_text else out.drop("kept_text")


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_passages(read(spark, sf_dir, "documents"))


SQL = rf"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (SELECT doc_id, unnest(range(1, len(ws) - {LENGTH - 2})) AS s, unnest(list_transform(range(1, len(ws) - {LENGTH - 2}), lambda i: md5(array_to_string(ws[i : i + {LENGTH - 1}], ' ')))) AS g FROM w),
later AS (SELECT doc_id, s FROM (SELECT doc_id, s, row_number() OVER (PARTITION BY g ORDER BY doc_id, s) AS k FROM win) WHERE k > 1),
gone AS (SELECT doc_id, list(DISTINCT i) AS g FROM (SELECT doc_id, unnest(range(s, s + {LENGTH})) AS i FROM later) GROUP BY doc_id),
kept AS (SELECT w.doc_id, len(ws) AS n, [ws[i] FOR i IN range(1, len(ws) + 1) IF g IS NULL OR NOT list_contains(g, i)] AS k FROM w LEFT JOIN gone USING (doc_id))
SELECT doc_id, n::BIGINT AS n_words, n - len(k) AS n_removed, sha256(array_to_string(k, ' ')) AS kept_sha256 FROM kept
"""

"""Quality rules: measures of each text, and how many documents of a host share its lines.

Lines are normalised (A-Z lower-cased, blanks made one) and hashed.  A line that more than max(MIN_DOCS, SHARE of the
host's documents) distinct documents of a host hold is boilerplate there and is removed; a document that keeps less than
LEAST_LEFT of its words is rejected.  Copies of one text in one host count as one document, so being copied alone rejects
no text; that is the near-duplicate operator's business.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import counted, cut, map_batches, mix64, read
from .words import BLANKS, Rolling, slices, sums, words

MIN_DOCS = 20
SHARE = 0.02
LEAST_LEFT = 0.5
_SYMBOLS = np.zeros(256, dtype=bool)
_SYMBOLS[list(b"#*$%&|<>")] = True
_DOC = np.uint64(0x9E3779B97F4A7C15)


def _within(keys: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Keys that differ between texts."""
    return mix64(keys + (text.astype(np.uint64) + np.uint64(1)) * _DOC)


def _per_text(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    return sums(flags.astype(np.int64), at)


def measure(column: pa.Array) -> dict:
    """Base measures of the texts, and each text's distinct normalised lines (hash, words in all of its occurrences)."""
    w = words(column)
    n, counts, text = len(w.first) - 1, w.counts, w.text
    letters = ((w.data & 0xC0) != 0x80) & ~BLANKS[w.data]
    out = {"n_words": counts, "word_chars": _per_text(letters, w.at), "n_symbols": _per_text(_SYMBOLS[w.data], w.at)}

    from_, grams = w.runs(3)
    _, inverse, times = np.unique(_within(grams, text[from_]) if len(from_) else grams, return_inverse=True, return_counts=True)
    covered = np.zeros(len(w.start), dtype=bool)
    for k in range(3):
        covered[from_[times[inverse] >= 2] + k] = True
    out["n_repeat_words"] = sums(covered, w.first)

    breaks = np.flatnonzero(w.data == 10)  # a line ends at a newline or with its text
    ends = np.unique(np.concatenate([breaks, w.at[1:]]))
    starts = np.concatenate([[0], np.where(np.isin(ends[:-1], breaks), ends[:-1] + 1, ends[:-1])])[: len(ends)]
    line_first, line_last = np.searchsorted(w.start, starts), np.searchsorted(w.start, ends)
    full = line_last > line_first
    starts, ends, line_first, line_last = starts[full], ends[full], line_first[full], line_last[full]
    of = text[line_first]
    raw = np.unique(_within(w.bytes(starts, ends), of), return_index=True)[1]
    out["n_dup_lines"] = np.bincount(of, minlength=n) - np.bincount(of[raw], minlength=n)

    low = words(column, lower=True)
    hashes = Rolling(low.hash)(line_first, line_last)
    _, index, inverse = np.unique(_within(hashes, of), return_index=True, return_inverse=True)
    size = np.bincount(inverse, weights=line_last - line_first, minlength=len(index)).astype(np.int64)
    order = np.argsort(of[index], kind="stable")
    out["lines"], out["line_words"], out["n_lines"] = hashes[index][order].view(np.int64), size[order], np.bincount(of[index], minlength=n)
    out["text_hash"] = w.bytes(w.at[:-1], w.at[1:]).view(np.int64)
    return out


def measured(docs: DataFrame, id_col: str, text_col: str, host_col: str, with_text: bool = False) -> DataFrame:
    """(doc_id, host, text_hash, measures, lines [, text]) of every row."""

    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(2)):
            part = batch.slice(a, b - a)
            m = measure(part.column(2))
            offsets = pa.array(np.concatenate([[0], np.cumsum(m["n_lines"])]).astype(np.int32))
            lines = pa.StructArray.from_arrays([pa.array(m["lines"]), pa.array(m["line_words"].astype(np.int32))], fields=[pa.field("line", pa.int64()), pa.field("words", pa.int32())])
            yield {"doc_id": part.column(0), "host": part.column(1), "lines": pa.ListArray.from_arrays(offsets, lines)} | {k: m[k] for k in ("text_hash", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")} | ({"text": part.column(2)} if with_text else {})

    host = F.coalesce(F.concat(F.lit("="), F.col(host_col).cast("string")), F.lit("-"))  # null is a host of its own
    rows = docs.select(F.col(id_col).cast("long"), host, F.col(text_col).cast("string"))
    return map_batches(rows, run, "doc_id long, host string, text_hash long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, lines array<struct<line:long,words:int>>" + (", text string" if with_text else ""))


def without_lines(column: pa.Array, gone: pa.Array) -> list[str | None]:
    """The texts without the lines whose normalised hash is among those of their list; null texts stay null."""
    out: list[str | None] = []
    for text, lines in zip(column.to_pylist(), gone.to_pylist()):
        if text is None or not lines:
            out.append(text)
            continue
        parts, drop = text.split("\n"), set(lines)
        w = words(pa.array(parts, pa.string()), lower=True)
        full = np.flatnonzero(w.counts)
        hashes = dict(zip(full.tolist(), Rolling(w.hash)(w.first[full], w.first[full + 1]).view(np.int64).tolist()))
        out.append("\n".join(p for i, p in enumerate(parts) if hashes.get(i) not in drop))
    return out


def apply_rules(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", min_docs: int = MIN_DOCS, share: float = SHARE, least_left: float = LEAST_LEFT, with_text: bool = False) -> DataFrame:
    """Measures, base_failed, words_left and kept for every row; with_text adds clean_text, the text without the removed lines.

    Null and empty texts have no words and fail.  Rows with a null host form one host.  Repeated rows, and rows that share
    an id or have none, are answered each by their own text and host.  An empty table gives an empty one.
    """
    rows = cut(measured(docs, id_col, text_col, host_col, with_text))
    contents = rows.groupBy("host", "text_hash").agg(F.first("lines").alias("lines"))
    lines = contents.select("host", "text_hash", F.inline("lines"))
    hosts = contents.groupBy("host").agg(F.count(F.lit(1)).alias("host_docs"))
    over = lines.groupBy("host", "line").agg(F.count(F.lit(1)).alias("docs")).where(F.col("docs") > min_docs).join(hosts, "host").where(F.col("docs") > share * F.col("host_docs")).select("host", "line")
    over = cut(over)
    # lines above a share of their host's documents are few: at most (lines of a document) / share a host
    over = F.broadcast(over) if counted(over, 1_000_000) else over
    found = [F.sum("words").alias("words_gone")] + ([F.collect_list("line").alias("gone")] if with_text else [])
    gone = lines.join(over, ["host", "line"], "left_semi").groupBy("host", "text_hash").agg(*found)
    left = F.col("n_words") - F.coalesce("words_gone", F.lit(0))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    out = rows.drop("lines").join(gone, ["host", "text_hash"], "left").select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & (left >= least_left * F.col("n_words"))).alias("kept"), left.alias("words_left"), *(["text", "gone"] if with_text else [])
    )
    if not with_text:
        return out
    keep = [f for f in out.schema.fields if f.name not in ("text", "gone")]

    def clean(batch: pa.RecordBatch) -> dict:
        return {f.name: batch.column(i) for i, f in enumerate(keep)} | {"clean_text": without_lines(batch.column(len(keep)), batch.column(len(keep) + 1))}

    return map_batches(out, clean, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in keep) + ", clean_text string")


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return apply_rules(read(spark, sf_dir, "documents"))


SQL = rf"""
WITH d AS (SELECT doc_id, coalesce('=' || source, '-') AS host, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, host, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM d),
grams AS (SELECT doc_id, list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) AS gs FROM w),
gram AS (SELECT doc_id, unnest(gs) AS g, unnest(range(len(gs))) AS i FROM grams),
again AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM gram) WHERE c > 1),
rep AS (SELECT doc_id, count(DISTINCT k) AS n_repeat_words FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS k FROM again) GROUP BY doc_id),
line0 AS (SELECT doc_id, host, text, unnest(string_split(text, chr(10))) AS line FROM d),
line AS (SELECT *, regexp_extract_all(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS lw FROM line0),
dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines FROM line WHERE len(lw) > 0 GROUP BY doc_id),
norm AS (SELECT doc_id, host, text, array_to_string(lw, ' ') AS nl, sum(len(lw)) AS words FROM line WHERE len(lw) > 0 GROUP BY ALL),
hosts AS (SELECT host, count(DISTINCT text) AS host_docs FROM d GROUP BY host),
shared AS (SELECT host, nl FROM (SELECT host, nl, count(DISTINCT text) AS docs FROM norm GROUP BY host, nl) JOIN hosts USING (host) WHERE docs > {MIN_DOCS} AND docs > {SHARE} * host_docs),
gone AS (SELECT doc_id, sum(words) AS words_gone FROM norm SEMI JOIN shared USING (host, nl) GROUP BY doc_id),
m AS (SELECT doc_id, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, len(regexp_extract_all(text, '[#*$%&|<>]')) AS n_symbols,
  coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words, len(ws) - coalesce(words_gone, 0) AS words_left
  FROM w LEFT JOIN dup USING (doc_id) LEFT JOIN rep USING (doc_id) LEFT JOIN gone USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
  NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND words_left >= {LEAST_LEFT} * n_words AS kept, words_left::BIGINT AS words_left FROM m
"""

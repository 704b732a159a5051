"""Language by the nearest centroid: cosine of TF-IDF vectors of byte trigrams to several centroids of each language."""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import list_array, map_batches, read

BITS = 14
CENTROIDS = 4
#: Rows of each language that the classifier is fitted on, about.
MAX_TRAIN = 1000
#: A text is rejected if it is farther from its centroid than this share of the centroid's own training rows is, by MARGIN.
FARTHEST, MARGIN = 0.01, 0.7
_REST = re.compile(r"[\W\d_]+")


def grams(text: str) -> np.ndarray:
    """Buckets of the UTF-8 byte trigrams of the lower-cased letters, words parted by one blank."""
    b = np.frombuffer(f" {_REST.sub(' ', text.lower()).strip()} ".encode("utf-8", "ignore"), dtype=np.uint8).astype(np.uint32)
    if len(b) < 3:
        return np.zeros(0, dtype=np.uint32)
    return ((b[:-2] << np.uint32(16) | b[1:-1] << np.uint32(8) | b[2:]) * np.uint32(0x9E3779B1)) >> np.uint32(32 - BITS)


def has_letter(text: str | None) -> bool:
    return bool(text) and (text.isalpha() or any(map(str.isalpha, text)))


def counted(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct buckets of a text and how often each occurs."""
    counts = np.bincount(grams(text or ""), minlength=1 << BITS)
    buckets = np.flatnonzero(counts)
    return buckets, counts[buckets]


def vector(buckets: np.ndarray, counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    """Unit TF-IDF vector with damped counts; all zero if there is no trigram."""
    v = np.zeros(1 << BITS, dtype=np.float32)
    v[buckets] = np.log1p(counts).astype(np.float32) * idf[buckets]
    return v / (np.linalg.norm(v) or 1)


@dataclass
class CentroidModel:
    languages: list[str]  # of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    least: np.ndarray  # the cosine to each centroid below which a text is rejected

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, cosine and whether it is rejected for each text; `und`, 0 and rejected for null, and for texts without a letter."""
        if not self.languages:
            return ["und"] * len(texts), np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
        found, score, rejected = [], np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
        for at in range(0, len(texts), 64):
            some = texts[at : at + 64]
            cosine = np.stack([vector(*counted(t), self.idf) for t in some]) @ self.centroids.T
            best = cosine.argmax(axis=1)
            for i, t in enumerate(some):
                ok = has_letter(t)
                found.append(self.languages[best[i]] if ok else "und")
                score[at + i] = min(1.0, max(0.0, float(cosine[i, best[i]]))) if ok else 0
                rejected[at + i] = not ok or cosine[i, best[i]] < self.least[best[i]]
        return found, score, rejected


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Unit centroids of unit rows, by cosine; starts from rows far apart; deterministic."""
    start = [int((x @ x.mean(axis=0)).argmax())]
    while len(start) < min(k, len(x)):
        start.append(int((x @ x[start].T).max(axis=1).argmin()))
    c = x[start]
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        c = np.stack([m / (np.linalg.norm(m) or 1) for m in ((x[own == j].sum(axis=0) if (own == j).any() else c[j]) for j in range(len(c)))])
    return c


def fit_centroids(rows: list[tuple[np.ndarray, np.ndarray]], languages: list[str], k: int = CENTROIDS) -> CentroidModel:
    """k centroids of each language out of counted rows.  Without rows there is no language, and every text is `und`.

    A centroid's least cosine is MARGIN times the one that all but FARTHEST of the rows nearest to it reach.
    """
    if not rows:
        return CentroidModel([], np.zeros((0, 1 << BITS), dtype=np.float32), np.ones(1 << BITS, dtype=np.float32), np.zeros(0))
    df = np.zeros(1 << BITS)
    for buckets, _ in rows:
        df[buckets] += 1
    idf = (np.log((1 + len(rows)) / (1 + df)) + 1).astype(np.float32)
    of, centroids, least = [], [], []
    for language in sorted(set(languages)):
        x = np.stack([vector(*r, idf) for r, own in zip(rows, languages) if own == language])
        c = spherical_kmeans(x, k)
        cosine = x @ c.T
        near = cosine.argmax(axis=1)
        least += [MARGIN * float(np.quantile(cosine[near == j, j], FARTHEST)) if (near == j).any() else 0.0 for j in range(len(c))]
        of += [language] * len(c)
        centroids.append(c)
    return CentroidModel(of, np.concatenate(centroids).astype(np.float32), idf, np.array(least))


def fit(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_train: int = MAX_TRAIN) -> CentroidModel:
    """Fits on about max_train rows of each language; null ids, texts and languages are left out.  Repeated rows count each.

    A row is chosen if the hash of its id, as a fraction, is below max_train / (rows of its language), so the sample stays
    the same from run to run and does not grow with the table.  Counts of buckets come to the driver, never texts: at most
    2^BITS numbers a row.  An empty table gives a model without languages.
    """
    rows = docs.select(F.col(id_col).alias("_id"), F.col(lang_col).cast("string").alias("_lang"), F.col(text_col).cast("string").alias("_text")).where("_id is not null and _lang is not null and _text is not null")
    sizes = rows.groupBy("_lang").agg(F.count(F.lit(1)).alias("_n"))  # a row a language
    part = F.pmod(F.xxhash64("_id"), F.lit(1 << 30)) / float(1 << 30)
    chosen = rows.join(F.broadcast(sizes), "_lang").where(part * F.col("_n") < max_train).select("_lang", "_text")

    def run(batch: pa.RecordBatch) -> dict:
        found = [counted(t) for t in batch.column(1).to_pylist()]
        sizes_ = np.array([len(b) for b, _ in found], dtype=np.int64)
        flat = [np.concatenate([x[i] for x in found]) if found else np.zeros(0) for i in (0, 1)]
        return {"lang": batch.column(0), "buckets": list_array(flat[0].astype(np.int32), sizes_, pa.int32()), "counts": list_array(flat[1].astype(np.int32), sizes_, pa.int32())}

    found = map_batches(chosen, run, "lang string, buckets array<int>, counts array<int>").toArrow().combine_chunks()
    if not found.num_rows:
        return fit_centroids([], [])
    lists = [found.column(c).chunk(0) for c in ("buckets", "counts")]
    at, flat = lists[0].offsets.to_numpy(), [x.values.to_numpy() for x in lists]
    each = sorted(((language, flat[0][a:b].tobytes(), flat[1][a:b].tobytes(), a, b) for language, a, b in zip(found.column("lang").to_pylist(), at[:-1], at[1:])))
    return fit_centroids([(flat[0][a:b], flat[1][a:b]) for *_, a, b in each], [x[0] for x in each])


def identify(docs: DataFrame, model: CentroidModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score, rejected) for every row; score is the cosine, rejected marks those too far from their centroid.

    Null texts and texts without a letter are `und`.  Repeated rows are answered each, null ids stay null, other columns are
    ignored, and an empty table gives an empty one.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # languages x CENTROIDS x 2^BITS floats

    def run(batch: pa.RecordBatch) -> dict:
        languages, score, rejected = shared.value.predict(batch.column(1).to_pylist())
        return {"doc_id": batch.column(0), "lang_pred": languages, "score": np.round(score, 6), "rejected": rejected}

    return map_batches(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), run, "doc_id long, lang_pred string, score double, rejected boolean")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learns from documents whose crc32(doc_id as text) mod 3 is not 1, predicts all."""
    docs = read(spark, sf_dir, "documents")
    held_out = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    found = identify(docs, fit(docs.where(~held_out)))
    return found.select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "lang_pred", "score", "rejected")

"""Toxicity as an ordered grade: cumulative-link (proportional-odds) regression on the words of a text.

P(grade >= k) = sigmoid(w . x - theta_k) with one weight vector w for all thresholds theta_1 < theta_2 < ..., where x marks
the distinct words of a text (lower-cased, stripped of marks at their ends, hashed).  The result is the expected grade.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import give_back, list_array, map_batches, read, small_batches
from .words import slices, words

BITS = 20
#: Besides its words, a text is marked by the first so many bytes of its longer words: stems of families of words.
PREFIXES = (4, 6)
#: Labelled rows of each grade that the model is fitted on, about.
MAX_TRAIN = 3000
#: Words are runs of ASCII letters, lower-cased, and of all characters beyond ASCII.
_OTHERS = np.ones(256, dtype=bool)
_OTHERS[[*range(ord("a"), ord("z") + 1), *range(0x80, 0x100)]] = False


def features(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct buckets of the words and word beginnings of each text, one text after the other, and how many each text has."""
    w = words(column, _OTHERS, lower=True)
    text, hashes, long = w.text, [w.hash], w.end - w.start
    of = [text]
    for k in PREFIXES:
        some = np.flatnonzero(long > k)
        hashes.append(w.bytes(w.start[some], w.start[some] + k) ^ np.uint64(0x5851F42D4C957F2D * k % (1 << 64)))
        of.append(text[some])
    found = np.unique(np.concatenate(of) << BITS | (np.concatenate(hashes) >> np.uint64(64 - BITS)).astype(np.int64))
    return (found & ((1 << BITS) - 1)).astype(np.int32), np.bincount(found >> BITS, minlength=len(column))


@dataclass
class OrdinalModel:
    """Weights by bucket (0 for most) and ascending thresholds; grades are 0 .. len(thresholds)."""

    weights: np.ndarray
    thresholds: np.ndarray

    def at_least(self, scores: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1, 2, ...: one column each."""
        return 1 / (1 + np.exp(-np.clip(scores[:, None] - self.thresholds[None, :], -30, 30)))

    def scores(self, column: pa.Array) -> np.ndarray:
        out = [np.zeros(0)]
        for a, b in slices(column):
            buckets, sizes = features(column.slice(a, b - a))
            out.append(np.bincount(np.repeat(np.arange(b - a), sizes), weights=self.weights[buckets], minlength=b - a))
        return np.concatenate(out)

    def expected(self, texts: list[str | None]) -> np.ndarray:
        return self.at_least(self.scores(pa.array(texts, pa.string()))).sum(axis=1)


def likelihood(doc: np.ndarray, col: np.ndarray, grades: np.ndarray, n: int, w: np.ndarray, theta: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Mean negative log-likelihood of the grades of n texts with the entries (doc, col), and its gradient by w and by theta."""
    logistic, top = lambda x: 1 / (1 + np.exp(-np.clip(x, -40, 40))), len(theta)
    s = np.bincount(doc, weights=w[col], minlength=n)
    edges = np.concatenate([[-np.inf], theta, [np.inf]])  # P(grade) = F(edge above - s) - F(edge below - s)
    low, up = edges[grades] - s, edges[grades + 1] - s
    fl, fu = np.where(np.isinf(low), 0, logistic(low)), np.where(np.isinf(up), 1, logistic(up))
    p, dl, du = np.maximum(fu - fl, 1e-9), fl * (1 - fl), fu * (1 - fu)
    ds, dtheta = (du - dl) / p / n, np.zeros(top)
    np.add.at(dtheta, np.maximum(grades - 1, 0), np.where(grades > 0, dl / p, 0) / n)
    np.add.at(dtheta, np.minimum(grades, top - 1), np.where(grades < top, -du / p, 0) / n)
    return float(-np.log(p).mean()), np.bincount(col, weights=ds[doc], minlength=len(w)), dtheta


def fit_ordinal(rows: list[np.ndarray], grades: np.ndarray, *, min_docs: int = 4, z: float = 5.0, l1: float = 3e-4, steps: int = 2000) -> OrdinalModel:
    """Accelerated proximal gradient on the mean negative log-likelihood with an L1 penalty on the shared weights.

    Buckets get a weight if they are in min_docs rows and their share of rows above grade 0 is z standard errors from the
    share of all rows.  Without rows, or with one grade only, all weights are 0 and every text gets that grade (0 without).
    """
    weights, top = np.zeros(1 << BITS, dtype=np.float32), int(grades.max()) if len(grades) else 0
    if not len(rows) or top < 1 or grades.min() == grades.max():
        level = grades.min() if len(grades) else 0
        return OrdinalModel(weights, np.array([-5.0 if k <= level else 5.0 for k in range(1, max(top, 1) + 1)]))
    flat, sizes, n = np.concatenate(rows), np.array([len(r) for r in rows]), len(rows)
    df, share = np.bincount(flat, minlength=1 << BITS), (grades > 0).mean()
    high = np.bincount(flat[np.repeat(grades > 0, sizes)], minlength=1 << BITS)
    used = np.flatnonzero((df >= min_docs) & (np.abs(high - df * share) >= z * np.sqrt(np.maximum(df, 1) * share * (1 - share))))
    place = np.full(1 << BITS, -1, dtype=np.int32)
    place[used] = np.arange(len(used))
    doc, col = np.repeat(np.arange(n, dtype=np.int32), sizes), place[flat]
    del flat, df, high, place
    doc, col = doc[col >= 0], col[col >= 0]
    gradient = lambda w, theta: likelihood(doc, col, grades, n, w, theta)[1:]

    u = np.ones(len(used))  # power iteration: the largest curvature there can be
    for _ in range(30):
        u = np.bincount(col, weights=np.bincount(doc, weights=u[col], minlength=n)[doc], minlength=len(used)) + 1e-12
        u, norm = u / np.linalg.norm(u), np.linalg.norm(u)
    rate = 1 / (0.5 * (norm / n if len(used) else 0) + 1)
    above = np.clip([(grades >= k).mean() for k in range(1, top + 1)], 1e-3, 1 - 1e-3)
    theta = last = -np.log(above / (1 - above)) + np.arange(top) * 1e-3
    w = v = np.zeros(len(used))
    t = 1.0
    for _ in range(steps):
        gw, gt = gradient(v, theta)
        raw = v - rate * gw
        new, new_theta = np.sign(raw) * np.maximum(np.abs(raw) - rate * l1, 0), theta - rate * gt
        if (v - new) @ (new - w) + (theta - new_theta) @ (new_theta - last) > 0:
            t = 1.0  # the momentum points uphill
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, theta = new + (t - 1) / t_new * (new - w), new_theta + (t - 1) / t_new * (new_theta - last)
        theta = np.maximum.accumulate(theta)
        w, last, t = new, new_theta, t_new
    weights[used] = w
    return OrdinalModel(weights, np.maximum.accumulate(last))


def features_of(docs: DataFrame, id_col: str, text_col: str, extra: str) -> DataFrame:
    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            part = batch.slice(a, b - a)
            buckets, sizes = features(part.column(1))
            yield {"id": part.column(0), "grade": part.column(2), "buckets": list_array(buckets, sizes, pa.int32())}

    return map_batches(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string"), F.col(extra).cast("long")), run, "id long, grade long, buckets array<int>")


def grades(labels: DataFrame, *, id_col: str = "doc_id", label_col: str = "toxic", severe_col: str | None = None) -> DataFrame:
    """(_id, _label): the grade of each labelled id, out of the labels alone.

    The grade is label_col's value, so yes-no labels make two grades and one threshold, and finer labels make more.  With
    severe_col it is one more if it is above 0 and severe_col is 0.  Rows with a null id or label are not used; ids labelled
    twice count once, by their largest label and least severe_col.
    """
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("_id"))
    if severe_col is None or severe_col not in labels.columns:
        return known.agg(F.max(F.col(label_col).cast("long")).alias("_label"))
    both = known.agg(F.max(F.col(label_col).cast("long")).alias("_label"), F.min(F.col(severe_col).cast("long")).alias("_other"))
    return both.select("_id", (F.col("_label") + ((F.col("_label") > 0) & (F.coalesce("_other", F.lit(1)) == 0)).cast("long")).alias("_label"))


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", severe_col: str | None = None, max_train: int = MAX_TRAIN) -> OrdinalModel:
    """Fits on about max_train labelled rows of each grade: those whose id's hash, as a fraction, is below max_train / (rows of
    the grade).  So the sample stays the same from run to run, does not grow with the table, and no task sees a whole grade."""
    known = grades(labels, id_col=id_col, label_col=label_col, severe_col=severe_col)
    sizes = known.groupBy(F.col("_label").alias("_of")).agg(F.count(F.lit(1)).alias("_n"))  # a row a grade
    part = F.pmod(F.xxhash64("_id"), F.lit(1 << 30)) / float(1 << 30)
    chosen = known.join(F.broadcast(sizes), F.col("_label") == F.col("_of")).where(part * F.col("_n") < max_train).select("_id", "_label")
    # Bound of the broadcast: about max_train rows of two longs for each grade.
    texts = docs.select(F.col(id_col).cast("long").alias("_doc"), F.col(text_col).alias("_text"))
    sample = texts.join(F.broadcast(chosen), F.col("_doc") == F.col("_id"))
    found = features_of(sample, "_doc", "_text", "_label").toArrow().combine_chunks()  # as Arrow: a few bytes a bucket
    if not found.num_rows:
        return fit_ordinal([], np.zeros(0, dtype=np.int64))
    lists, ids, own = found.column("buckets").chunk(0), found.column("id").to_numpy(), found.column("grade").to_numpy()
    flat, at = lists.values.to_numpy(), lists.offsets.to_numpy()
    order = sorted(range(len(ids)), key=lambda i: (ids[i], flat[at[i] : at[i + 1]].tobytes()))
    model = fit_ordinal([flat[at[i] : at[i + 1]] for i in order], np.maximum(own[order], 0))
    del found, lists, flat
    give_back()
    return model


_model: tuple[str, OrdinalModel] | None = None


def _shared(docs: DataFrame, model: OrdinalModel):
    used = np.flatnonzero(model.weights)
    return docs.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, used.astype(np.int32), model.weights[used], model.thresholds))  # at most 2^20 weights


def _unpacked(packed: tuple) -> OrdinalModel:
    """The model, put together once a worker."""
    global _model
    key, at, values, thresholds = packed
    if _model is None or _model[0] != key:
        weights = np.zeros(1 << BITS, dtype=np.float32)
        weights[at] = values
        _model = (key, OrdinalModel(weights, thresholds))
    return _model[1]


def severity(docs: DataFrame, model: OrdinalModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, severity, p_toxic, toxic): expected grade, P(grade >= 1) and whether that is 0.5 or more, for every row.

    Null and empty texts have no words and get the grade of the thresholds alone.  Repeated rows are answered each.
    """
    shared = _shared(docs, model)

    def run(batch: pa.RecordBatch) -> dict:
        own = _unpacked(shared.value)
        p = own.at_least(own.scores(batch.column(1)))
        return {"doc_id": batch.column(0), "severity": np.round(p.sum(axis=1), 6), "p_toxic": np.round(p[:, 0], 6), "toxic": p[:, 0] >= 0.5}

    return map_batches(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), run, "doc_id long, severity double, p_toxic double, toxic boolean")


def keep_clean(docs: DataFrame, model: OrdinalModel, *, text_col: str = "text") -> DataFrame:
    """The rows of docs that are not toxic, all columns, without a shuffle: the verdict is a scalar function of the text."""
    shared = _shared(docs, model)

    @F.pandas_udf("boolean")
    def toxic(texts):
        import pandas as pd

        own = _unpacked(shared.value)
        return pd.Series(own.at_least(own.scores(pa.array([t if isinstance(t, str) else None for t in texts], pa.string())))[:, 0] >= 0.5)

    small_batches(docs.sparkSession)
    return docs.where(~toxic(F.col(text_col).cast("string")))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return severity(docs, fit(docs, read(spark, sf_dir, "labels")))

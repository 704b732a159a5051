"""Semi-Markov CRF over words: a segment's score is the sum of its characters' attribute weights for their place in it, a
weight of its length and, if it is in the vocabulary, of being known.  Segments are at most max_seg characters long.

Since place in the word determines the label, inner scores are prefix sums of the BMES state scores; the lattice has
n * max_seg edges and no state.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..featurize import Featurizer, Sequence, symbol_codes
from ..session import forget, generation
from ..tags import BMES
from . import crf


def segment_scores(u: np.ndarray, text: str, lengths: np.ndarray, known: float, vocabulary: frozenset[str]) -> np.ndarray:
    """(n, max_seg) score of the segment that ends at i and has m + 1 characters; very low where it would start before 0."""
    n, most = len(u), len(lengths)
    b, m, e, s = (u[:, j] for j in range(4))
    middle = np.concatenate([[0], np.cumsum(m)])
    out = np.full((n, most), crf._NO)
    for k in range(min(most, n)):
        ends = np.arange(k, n)
        out[ends, k] = lengths[k] + (s if k == 0 else b[ends - k] + middle[ends] - middle[ends - k + 1] + e[ends])
        if vocabulary:
            out[ends, k] += [known if text[i - k : i + 1] in vocabulary else 0.0 for i in ends.tolist()]
    return out


def forward(scores: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """alpha, beta (log sums of segmentations of prefixes and suffixes), log partition function."""
    n, most = scores.shape
    alpha, beta = np.full(n + 1, crf._NO), np.full(n + 1, crf._NO)
    alpha[0] = beta[n] = 0
    for i in range(n):
        k = min(most, i + 1)
        alpha[i + 1] = np.logaddexp.reduce(scores[i, :k] + alpha[i + 1 - np.arange(1, k + 1)])
    for a in range(n - 1, -1, -1):
        k = min(most, n - a)
        ends = a + np.arange(k)
        beta[a] = np.logaddexp.reduce(scores[ends, np.arange(k)] + beta[ends + 1])
    return alpha, beta, alpha[n]


def best_segments(scores: np.ndarray) -> list[int]:
    """Lengths of the segments of the best segmentation."""
    n, most = scores.shape
    best, back = np.full(n + 1, crf._NO), np.zeros(n + 1, dtype=int)
    best[0] = 0
    for i in range(n):
        k = min(most, i + 1)
        ways = scores[i, :k] + best[i + 1 - np.arange(1, k + 1)]
        back[i + 1] = int(ways.argmax()) + 1
        best[i + 1] = ways.max()
    out, at = [], n
    while at:
        out.append(back[at])
        at -= back[at]
    return out[::-1]


@dataclass
class SemiCrfModel:
    state: np.ndarray
    lengths: np.ndarray
    known: float
    featurizer: Featurizer
    vocabulary: frozenset[str]

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        shared = sents.sparkSession.sparkContext.broadcast(self)

        @F.pandas_udf("array<string>")
        def tag(chars: pd.Series) -> pd.Series:
            own = shared.value

            def one(c) -> list[str]:
                c = list(c)
                if not c:
                    return []
                u = crf._state_scores(own.featurizer.ids(Sequence(symbol_codes(c), np.array([len(c)]))), own.state)
                sizes = best_segments(segment_scores(u, "".join(c), own.lengths, own.known, own.vocabulary))
                return [t for k in sizes for t in (["S"] if k == 1 else ["B", *"M" * (k - 2), "E"])]

            return chars.map(one)

        return sents.drop("tags").withColumn("tags", tag("chars"))


def loss_and_gradient(scores: np.ndarray, gold: list[int]) -> tuple[float, np.ndarray]:
    """Loss of gold segment lengths and its gradient by segment score."""
    alpha, beta, z = forward(scores)
    n, most = scores.shape
    p = np.zeros_like(scores)
    for k in range(most):
        ends = np.arange(k, n)
        p[ends, k] = np.exp(np.minimum(alpha[ends - k] + scores[ends, k] + beta[ends + 1] - z, 0))
    loss, at = z, 0
    for size in gold:
        loss -= scores[at + size - 1, size - 1]
        p[at + size - 1, size - 1] -= 1
        at += size
    return float(loss), p


def pieces(labels: np.ndarray, max_seg: int) -> list[int]:
    """Segment lengths of B/M/E/S label ids; longer words than max_seg are split there."""
    starts = np.flatnonzero((labels == 0) | (labels == 3))
    sizes = np.diff(np.append(starts, len(labels)))
    return [x for n in sizes.tolist() for x in [max_seg] * ((n - 1) // max_seg) + [(n - 1) % max_seg + 1]]


def position_gradient(p: np.ndarray) -> np.ndarray:
    """Gradient by a position's label out of that by segment scores: a segment's weight goes to its B, Ms and E, or its S."""
    n, most = p.shape
    g, inner = np.zeros((n, 4)), np.zeros(n + 1)
    g[:, 3] = p[:, 0]
    for k in range(1, min(most, n)):
        ends = np.arange(k, n)
        v = p[ends, k]
        g[ends - k, 0] += v
        g[ends, 2] += v
        np.add.at(inner, ends - k + 1, v)  # the Ms of a segment: from the second to the last but one
        np.add.at(inner, ends, -v)
    g[:, 1] = np.cumsum(inner)[:-1]
    return g


def fit(labeled: DataFrame, featurizer: Featurizer, max_seg: int = 12, passes: int = 2, rate: float = 0.2, vocabulary: frozenset[str] = frozenset()) -> SemiCrfModel:
    """AdaGrad by parameter mixing, as in the CRF: each partition passes over its own sentences, parameters are averaged.

    The vocabulary travels to every task: a word list of the user's, not one that grows with the text.
    """
    rows = labeled.repartition(max(1, labeled.sparkSession.sparkContext.defaultParallelism), "doc_id", "sent_no").sortWithinPartitions("doc_id", "sent_no").where(F.size("chars") > 0)
    labels = F.transform("tags", lambda t: (F.array_position(F.array(*map(F.lit, BMES.labels)), t) - 1).cast("tinyint"))
    feats = generation(featurizer.with_ids(rows.select("chars", "tags")).select("ids", F.size("tags").alias("n"), labels.alias("labels"), F.array_join("chars", "").alias("text")))
    buckets, size = 1 << featurizer.bits, 4 * (1 << featurizer.bits) + max_seg + 1
    flat, squares = np.zeros(size), np.full(size, 1e-6)

    def run(batches, shared):
        words, start, before = shared
        now, sq, seen = start.astype(np.float64), before.astype(np.float64), np.zeros(size)
        state, by_state = now[: 4 * buckets].reshape(-1, 4), sq[: 4 * buckets].reshape(-1, 4)
        for batch in batches:
            ids, first, lengths, y = crf.arrays(batch)
            for i, text in enumerate(batch.column(3).to_pylist()):
                at = slice(first[i], first[i] + lengths[i])
                own = ids[at]
                scores = segment_scores(crf._state_scores(own, state), text, now[4 * buckets : -1], now[-1], words)
                _, p = loss_and_gradient(scores, pieces(y[at], max_seg))
                local, back = np.unique(own.ravel(), return_inverse=True)
                grad = np.repeat(position_gradient(p), own.shape[1], axis=0)
                total = np.stack([np.bincount(back, weights=grad[:, j]) for j in range(4)], axis=1)
                total[local == 0] = 0
                by_state[local] += total**2
                state[local] -= rate * total / np.sqrt(by_state[local])
                seen[: 4 * buckets].reshape(-1, 4)[local] += 1
                dk = sum(p[j, k] for j in range(len(own)) for k in range(min(max_seg, j + 1)) if text[j - k : j + 1] in words) if words else 0.0
                tail = np.append(p.sum(axis=0), dk)
                sq[4 * buckets :] += tail**2
                now[4 * buckets :] -= rate * tail / np.sqrt(sq[4 * buckets :])
                seen[4 * buckets :] += 1
        return np.concatenate([now * seen, seen, sq - before]), {}

    for _ in range(passes):
        shared = feats.sparkSession.sparkContext.broadcast((vocabulary, flat.astype(np.float32), squares.astype(np.float32)))
        total, _ = crf.summed(feats, shared, run, 3 * size)
        seen = total[size : 2 * size]
        flat, squares = np.where(seen > 0, total[:size] / np.maximum(seen, 1e-9), flat), squares + total[2 * size :]
    forget(feats)
    return SemiCrfModel(flat[: 4 * buckets].reshape(-1, 4), flat[4 * buckets : -1], float(flat[-1]), featurizer, vocabulary)

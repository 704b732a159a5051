"""Averaged structured perceptron: each partition makes its passes, parameters are averaged (iterative parameter mixing)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from ..featurize import Featurizer
from ..session import forget
from ..tags import BMES, TagSet
from .crf import CrfModel, Weights, _state_scores, arrays, features, summed, viterbi


def fit(labeled: DataFrame, featurizer: Featurizer, tagset: TagSet = BMES, epochs: int = 3) -> CrfModel:
    feats, k = features(labeled, featurizer, tagset), len(tagset.labels)
    w = Weights.zeros(featurizer.bits, k)

    def run(batches, flat):
        now, n = Weights.of(flat.astype(np.float64), k), 0
        total = np.zeros(len(flat))  # now * n - late is the sum of the parameters after each sentence
        late = Weights.of(np.zeros(len(flat)), k)
        for batch in batches:
            ids, first, lengths, labels = arrays(batch)
            for i in np.flatnonzero(lengths):
                at = slice(first[i], first[i] + lengths[i])
                y, p = labels[at], viterbi(_state_scores(ids[at], now.state)[None], lengths[i : i + 1], now)[0]
                wrong = np.flatnonzero(p != y)
                if len(wrong):
                    for to, by in ((now, 1.0), (late, float(n))):
                        for j in wrong:
                            np.add.at(to.state, (ids[at][j], y[j]), by)
                            np.add.at(to.state, (ids[at][j], p[j]), -by)
                        to.state[0] = 0
                        np.add.at(to.step, (y[:-1], y[1:]), by)
                        np.add.at(to.step, (p[:-1], p[1:]), -by)
                        to.start[y[0]] += by
                        to.start[p[0]] -= by
                        to.end[y[-1]] += by
                        to.end[p[-1]] -= by
                n += 1
        total += now.flat() * n - late.flat()
        return total, {"n": float(n)}

    for _ in range(epochs):
        flat = w.flat().astype(np.float32)
        total, named = summed(feats, feats.sparkSession.sparkContext.broadcast(flat), run, len(flat))
        if not named.get("n"):
            break
        w = Weights.of(total / named["n"], k)
    forget(feats)
    return CrfModel(w, featurizer, tagset)

"""Latent-variable CRF: each label stands for h hidden states; training sums over the hidden paths of the gold labels.

The kernels are the CRF's: the gradient is the difference of two forward-backward passes, one over all paths and one over
paths whose states belong to the gold labels; tags are the labels of the best hidden path.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import partial

import numpy as np
from pyspark.sql import DataFrame

from ..featurize import Featurizer
from ..session import forget
from ..tags import BMES, TagSet
from . import crf


def hidden_tagset(tagset: TagSet, h: int) -> TagSet:
    names = lambda xs: frozenset(f"{x}.{i}" for x in xs for i in range(h))
    return TagSet(f"{tagset.name}x{h}", tuple(f"{x}.{i}" for x in tagset.labels for i in range(h)), names(tagset.start_ok), names(tagset.end_ok), {f"{x}.{i}": names(tagset.follows[x]) for x in tagset.labels for i in range(h)})


def loss_and_gradient(ids, first, lengths, labels, w: crf.Weights, h: int) -> tuple[float, crf.Weights]:
    """Negative log of the summed probability of the gold labels' hidden paths, and its gradient."""
    scores, loss, k = crf._state_scores(ids, w.state), 0.0, len(w.start)
    g = crf.Weights(np.zeros_like(w.state), np.zeros((k, k)), np.zeros(k), np.zeros(k))
    gold = np.arange(k)[None, :] // h != labels[:, None]
    residual = np.zeros_like(scores)
    for sign, u_all in ((1, scores), (-1, np.where(gold, crf._NO, scores))):
        for group in crf.buckets(lengths):
            u, rows = crf.padded(u_all, first, lengths, group)
            n = lengths[group]
            z, p, steps = crf.forward_backward(u, n, w)
            live = rows >= 0
            residual[rows[live]] += sign * p[live]
            loss += sign * z.sum()
            g.start += sign * p[:, 0].sum(axis=0)
            g.end += sign * p[np.arange(len(group)), n - 1].sum(axis=0)
            g.step += sign * steps
    for s in range(k):
        g.state[:, s] = np.bincount(ids.ravel(), weights=np.repeat(residual[:, s], ids.shape[1]), minlength=len(w.state))
    g.state[0] = 0
    return float(loss), g


@dataclass
class LatentModel:
    inner: crf.CrfModel
    tagset: TagSet = BMES

    def transform(self, sents: DataFrame, constrained: bool = True) -> DataFrame:
        from pyspark.sql import functions as F

        return self.inner.transform(sents, constrained).withColumn("tags", F.transform("tags", lambda t: F.substring_index(t, ".", 1)))


def fit(labeled: DataFrame, featurizer: Featurizer, tagset: TagSet = BMES, h: int = 2, epochs: int = 3, l2: float = 1.0, max_iter: int = 15, seed: int = 0) -> LatentModel:
    """The CRF's passes and L-BFGS steps with this gradient; the start is random, as equal hidden states would stay equal."""
    hidden = hidden_tagset(tagset, h)
    k = len(hidden.labels)
    feats = crf.features(labeled, featurizer, tagset)
    w = crf.Weights.zeros(featurizer.bits, k)
    w.state += np.random.Generator(np.random.PCG64(seed)).normal(scale=0.01, size=w.state.shape)
    w.state[0] = 0
    gradient = partial(loss_and_gradient, h=h)
    w = crf.polish(feats, crf.passes(feats, w, epochs, l2=l2, gradient=gradient), max_iter, l2=l2, gradient=gradient)
    forget(feats)
    return LatentModel(crf.CrfModel(w, featurizer, hidden), tagset)

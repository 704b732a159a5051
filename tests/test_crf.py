from __future__ import annotations

import itertools

import numpy as np
import pytest

from seqdist import tags
from seqdist.featurize import Featurizer, Sequence, symbol_codes
from seqdist.taggers import crf


def problem(seed, lengths, k=4, bits=6, width=3):
    rng = np.random.default_rng(seed)
    lengths = np.array(lengths)
    ids = rng.integers(0, 1 << bits, (lengths.sum(), width)).astype(np.int32)
    w = crf.Weights(rng.normal(size=(1 << bits, k)), rng.normal(size=(k, k)), rng.normal(size=k), rng.normal(size=k))
    w.state[0] = 0
    return ids, np.cumsum(lengths) - lengths, lengths, rng.integers(0, k, lengths.sum()), w


def path_score(u, y, w):
    return sum(u[i, a] for i, a in enumerate(y)) + w.start[y[0]] + w.end[y[-1]] + sum(w.step[a, b] for a, b in zip(y, y[1:]))


@pytest.mark.parametrize("n", [1, 2, 5])
def test_forward_backward_and_viterbi_against_enumeration(n):
    ids, first, lengths, _, w = problem(n, [n])
    u = crf._state_scores(ids, w.state)
    paths = list(itertools.product(range(4), repeat=n))
    scores = np.array([path_score(u, y, w) for y in paths])
    z, p, steps = crf.forward_backward(u[None], lengths, w)
    assert np.isclose(z[0], np.log(np.exp(scores - scores.max()).sum()) + scores.max())
    prob = np.exp(scores - z[0])
    for i in range(n):
        for a in range(4):
            assert np.isclose(p[0, i, a], sum(q for q, y in zip(prob, paths) if y[i] == a))
    for a in range(4):
        for b in range(4):
            assert np.isclose(steps[a, b], sum(q * sum(x == (a, b) for x in zip(y, y[1:])) for q, y in zip(prob, paths)))
    assert tuple(crf.viterbi(u[None], lengths, w)[0]) == paths[int(scores.argmax())]
    t = tags.BMES
    legal = [i for i, y in enumerate(paths) if t.labels[y[0]] in t.start_ok and t.labels[y[-1]] in t.end_ok and all(t.labels[b] in t.follows[t.labels[a]] for a, b in zip(y, y[1:]))]
    assert tuple(crf.viterbi(u[None], lengths, w, t)[0]) == paths[max(legal, key=lambda i: scores[i])]


def test_gradient_against_finite_differences():
    ids, first, lengths, labels, w = problem(9, [3, 1, 6, 2])
    loss, g = crf.loss_and_gradient(ids, first, lengths, labels, w)
    flat, grad = w.flat(), g.flat()
    rng = np.random.default_rng(0)
    for i in [*rng.integers(4, len(flat), 40), *range(len(flat) - 24, len(flat))]:
        up, down = flat.copy(), flat.copy()
        up[i] += 1e-5
        down[i] -= 1e-5
        slope = (crf.loss_and_gradient(ids, first, lengths, labels, crf.Weights.of(up, 4))[0] - crf.loss_and_gradient(ids, first, lengths, labels, crf.Weights.of(down, 4))[0]) / 2e-5
        assert np.isclose(slope, grad[i], atol=1e-4), i


def test_training_learns_and_partitioning_does_not_matter(spark):
    words = ["ab", "c", "dea", "b", "ca"]
    rows = [(i, 0, [words[(i * j + j) % 5] for j in range(1, 9)]) for i in range(60)]
    sents = tags.encode_bmes(spark.createDataFrame(rows, "doc_id long, sent_no int, words array<string>"))
    own = Featurizer(bits=12)
    one = crf.fit(sents.coalesce(1), own, optimizer="lbfgs", max_iter=8)
    four = crf.fit(sents.repartition(4), own, optimizer="lbfgs", max_iter=8)
    assert np.abs(one.weights.flat() - four.weights.flat()).max() < 1e-2
    loose, tight = (crf.fit(sents, own, epochs=3, l2=x, optimizer="mix") for x in (0.01, 100.0))
    assert np.abs(tight.weights.state).sum() < np.abs(loose.weights.state).sum()  # the penalty counts in both trainers
    mixed = crf.fit(sents, own, epochs=3)
    for model in (one, mixed):
        got = {r.doc_id: r.tags for r in model.transform(sents.select("doc_id", "sent_no", "chars")).collect()}
        right = [got[r.doc_id] == r.tags for r in sents.collect()]
        assert np.mean(right) >= 0.7
    post = mixed.marginals(sents.select("doc_id", "sent_no", "chars")).first()
    assert all(abs(sum(p) - 1) < 1e-6 for p in post.posteriors) and 0 < post.confidence <= 1


def test_save_and_load(spark, tmp_path):
    from seqdist import dsf, featurize, ssf

    sents = tags.encode_bmes(spark.createDataFrame([(1, 0, ["ab", "c"]), (2, 0, ["c", "ab"])], "doc_id long, sent_no int, words array<string>"))
    mi, pr, av, table = ssf.mutual_information(sents), ssf.punctuation_rate(sents), ssf.accessor_variety(sents), dsf.build(dsf.context_counts(sents))
    for most in (1000, 3):
        (static, cold_ssf), (found, cold_dsf) = featurize.ssf_lookup(mi, pr, av, most), featurize.dsf_lookup(table, most=most)
        assert (cold_ssf is None) == (cold_dsf is None) == (most > 3)
        model = crf.fit(sents, Featurizer(bits=8, ssf=static, dsf=found, cold_ssf=cold_ssf, cold_dsf=cold_dsf), epochs=1, max_iter=2)
        model.save(spark, str(tmp_path / f"m{most}"))
        back = crf.CrfModel.load(spark, str(tmp_path / f"m{most}"))
        assert np.allclose(back.weights.flat(), model.weights.flat(), atol=1e-6) and back.tagset == model.tagset
        key = lambda df: sorted((r.doc_id, tuple(r.tags)) for r in df.collect())
        plain = sents.select("doc_id", "sent_no", "chars")
        assert key(back.transform(plain)) == key(model.transform(plain))


@pytest.mark.parametrize("options", [{}, {"edges": "sentinel"}])
def test_joined_attributes_are_the_broadcast_ones(spark, options):
    """Tables that are too large for a broadcast give every position the same attributes, by a join on their rare rows."""
    from seqdist import corpora, dsf, featurize, ssf

    gold = corpora.documents(spark, "/root/testdata/sf0.001", 0, 1).limit(60).cache()
    other = corpora.documents(spark, "/root/testdata/sf0.001", 8, 8)
    edges = options.get("edges", "skip")
    mi, pr, av, table = ssf.mutual_information(other), ssf.punctuation_rate(other), ssf.accessor_variety(other), dsf.build(dsf.context_counts(other, edges=edges))
    whole, parts = [], []
    for most, out in ((1_000_000, whole), (100, parts)):
        (static, cold_ssf), (found, cold_dsf) = featurize.ssf_lookup(mi, pr, av, most), featurize.dsf_lookup(table, most=most)
        assert sum(len(x.keys) for x in static.values()) <= most and sum(len(x.keys) for x in found.values()) <= most
        own = Featurizer(bits=20, ssf=static, dsf=found, cold_ssf=cold_ssf, cold_dsf=cold_dsf, **options)
        assert own.joined == (most == 100)
        out += sorted((r.doc_id, r.sent_no, tuple(r.ids)) for r in own.with_ids(gold.select("doc_id", "sent_no", "chars")).collect())
    assert whole == parts


def test_symbols_longer_than_a_character(spark):
    """Contexts are kept apart by symbols, and are found again at the positions they come from."""
    from seqdist import dsf, featurize, ssf

    rows = [(1, 0, ["ab", "c", "ab"], list("BES")), (2, 0, ["a", "bc", "a", "bc"], list("BEBE"))]
    sents = spark.createDataFrame(rows, "doc_id long, sent_no int, chars array<string>, tags array<string>")
    table = dsf.build(dsf.context_counts(sents))
    mark = "\u001f"
    got = {(r.template, r.ctx): r.total for r in table.collect()}
    assert got["bigram0", f"{mark}ab{mark}c"] == 1 and got["bigram0", f"a{mark}bc{mark}"] == 2
    lookups, _ = featurize.dsf_lookup(table)
    assert {r.template: r.n for r in featurize.found_by_template(sents, lookups).collect()} == {"basic": 7, "bigram0": 5, "bigram1": 5, "window": 3}
    strings = {(r.a, r.b): r.n for r in ssf.mutual_information(sents, ((1, 1), (1, 2))).collect()}
    assert strings["a", f"{mark}bc{mark}"] == 2 and strings[f"{mark}ab{mark}", f"c{mark}ab{mark}"] == 1


def test_kernel_attributes_are_those_of_the_templates(spark):
    """Two positions share an attribute of the kernel if and only if they share its string."""
    from seqdist import dsf, featurize, ssf, templates

    sents = tags.encode_bmes(spark.createDataFrame([(1, 0, ["ab", ",", "abc", "a"]), (2, 0, ["十全十美", "。", "ab"]), (3, 0, ["c"])], "doc_id long, sent_no int, words array<string>"))
    mi, pr, av, table = ssf.mutual_information(sents), ssf.punctuation_rate(sents), ssf.accessor_variety(sents), dsf.build(dsf.context_counts(sents))
    want: dict = {}
    for df in (templates.baseline(sents), ssf.attach(sents, mi, pr, av), dsf.lookup(sents, table)):
        for r in df.collect():
            want.setdefault((r.doc_id, r.pos), []).extend(r.attrs)
    own = Featurizer(bits=20, ssf=featurize.ssf_lookup(mi, pr, av)[0], dsf=featurize.dsf_lookup(table)[0])
    rows = sorted(sents.collect(), key=lambda r: r.doc_id)
    seq = Sequence(symbol_codes([c for r in rows for c in r.chars]), np.array([len(r.chars) for r in rows]))
    columns = own.columns(seq)
    keys = [(r.doc_id, i) for r in rows for i in range(len(r.chars))]
    strings: dict = {}
    for p, key in enumerate(keys):
        got = [int(c[p]) for c in columns if c[p]]
        assert len(got) == len(want[key]), key
    a, b = ({frozenset(i for i, k in enumerate(keys) if x in of(i, k)) for x in {x for i, k in enumerate(keys) for x in of(i, k)}} for of in (lambda i, k: want[k], lambda i, k: [int(c[i]) for c in columns if c[i]]))
    assert a == b and not strings


def test_latent_gradient_and_semi_markov_lattice():
    from seqdist.taggers import latent, semicrf

    ids, first, lengths, labels, w = problem(4, [3, 2, 4], k=8)
    labels = labels % 4
    loss, g = latent.loss_and_gradient(ids, first, lengths, labels, w, 2)
    flat, grad = w.flat(), g.flat()
    for i in [*range(8, 200, 17), *range(len(flat) - 80, len(flat), 3)]:
        up, down = flat.copy(), flat.copy()
        up[i] += 1e-5
        down[i] -= 1e-5
        slope = (latent.loss_and_gradient(ids, first, lengths, labels, crf.Weights.of(up, 8), 2)[0] - latent.loss_and_gradient(ids, first, lengths, labels, crf.Weights.of(down, 8), 2)[0]) / 2e-5
        assert np.isclose(slope, grad[i], atol=1e-4)

    rng = np.random.default_rng(1)
    u, text, by_len = rng.normal(size=(6, 4)), "abcabc", rng.normal(size=3)
    scores = semicrf.segment_scores(u, text, by_len, 0.7, frozenset({"ab", "c"}))
    parts = [p for k in range(1, 7) for p in itertools.product((1, 2, 3), repeat=k) if sum(p) == 6]

    def total(p):
        at, out = 0, 0.0
        for size in p:
            word, tag = text[at : at + size], "S" if size == 1 else "B" + "M" * (size - 2) + "E"
            out += sum(u[at + j, "BMES".index(t)] for j, t in enumerate(tag)) + by_len[size - 1] + (0.7 if word in {"ab", "c"} else 0)
            at += size
        return out

    every = np.array([total(p) for p in parts])
    assert np.isclose(semicrf.forward(scores)[2], np.log(np.exp(every).sum()))
    assert tuple(semicrf.best_segments(scores)) == parts[int(every.argmax())]
    loss, grad = semicrf.loss_and_gradient(scores, [2, 1, 3])
    for i, k in ((0, 0), (1, 1), (5, 2), (3, 0)):
        up, down = scores.copy(), scores.copy()
        up[i, k] += 1e-5
        down[i, k] -= 1e-5
        assert np.isclose((semicrf.loss_and_gradient(up, [2, 1, 3])[0] - semicrf.loss_and_gradient(down, [2, 1, 3])[0]) / 2e-5, grad[i, k], atol=1e-4)


def test_backward_steps_are_cheap():
    """A step of both recursions makes few calls; all else is done for all steps at once."""
    import sys

    rng, n = np.random.default_rng(1), np.array([300, 299, 150, 7, 3, 2, 1, 1])
    u, w = rng.normal(size=(8, 300, 4)), crf.Weights(np.zeros((2, 4)), rng.normal(size=(4, 4)), rng.normal(size=4), rng.normal(size=4))
    calls = [0]

    def count(frame, event, arg) -> None:
        calls[0] += event in ("call", "c_call")

    sys.setprofile(count)
    try:
        z, p, steps = crf.forward_backward(u, n, w)
    finally:
        sys.setprofile(None)
    assert np.isfinite(z).all() and np.allclose(p.sum(axis=(1, 2)), n) and np.isclose(steps.sum(), (n - 1).sum())
    assert calls[0] < 10 * 300

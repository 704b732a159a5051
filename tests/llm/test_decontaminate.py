from __future__ import annotations

import random

import numpy as np
import pyarrow as pa

from seqdist.llm import decontaminate


def test_longest_common_subsequence():
    rng = random.Random(5)
    for _ in range(300):
        a, b = ([rng.randrange(5) for _ in range(rng.randrange(0, 12))] for _ in range(2))
        table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i in range(len(a)):
            for j in range(len(b)):
                table[i + 1][j + 1] = table[i][j] + 1 if a[i] == b[j] else max(table[i][j + 1], table[i + 1][j])
        got = decontaminate.longest_common(a, b)
        assert len(got) == table[-1][-1] and got == sorted(set(got))
        rest = iter(b)
        assert all(a[i] in rest for i in got)


def corpus(seed=0):
    rng = random.Random(seed)
    common, rare = [f"c{i}" for i in range(30)], [f"rare{i}" for i in range(5000)]
    prose = lambda n: [rng.choice(common) if rng.random() < 0.5 else rng.choice(rare) for _ in range(n)]
    items = [(k, prose(rng.choice([15, 30, 60, 150]))) for k in range(25)]
    docs, want = [(1000, None, ""), (1001, "", ""), (1002, "c1 " * 500, "")], {}
    for d in range(200):
        ws = prose(rng.randrange(10, 500))
        if d % 4 == 0:
            k, item = rng.choice(items)
            item = list(item)
            if d % 8 == 0:  # a paraphrase: every eighth word replaced
                item[::8] = prose(len(item[::8]))
            at = rng.randrange(len(ws))
            ws = ws[:at] + item + ws[at:]
            want[d] = k
        docs.append((d, " ".join(ws).capitalize(), ""))
    return docs, [(k, " ".join(t)) for k, t in items], want


def test_finds_copies_and_paraphrases_only(spark):
    docs, items, want = corpus()
    frame = spark.createDataFrame(docs, "doc_id long, text string, items string")
    bench = spark.createDataFrame([*items, (None, "x"), (77, None)], "item_id long, text string")
    got = {r.doc_id: list(r["items"]) for r in decontaminate.scan(frame, bench).collect()}
    assert len(got) == len(docs)
    assert got == {i: [want[i]] if i in want else [] for i, _, _ in docs}
    clean = decontaminate.keep_clean(frame, bench)
    assert clean.columns == frame.columns and {r.doc_id for r in clean.collect()} == set(got) - set(want)
    assert decontaminate.scan(frame.limit(0), bench).count() == 0
    assert not any(r.contaminated for r in decontaminate.scan(frame, bench.limit(0)).collect())


def test_recall_of_candidate_search_against_brute_force(spark):
    """Of all (document, item) pairs whose full TF-IDF cosine over windows reaches the threshold, 0.9 must be candidates."""
    docs, items, _ = corpus(1)
    index = decontaminate.build(spark.createDataFrame(docs, "doc_id long, text string, x string"), items)
    w = decontaminate.tokens(pa.array([t for _, t, _ in docs], pa.string()))
    found = {(t, p) for t, p, _, _ in index.search(w)}
    weight = lambda h: index.idf[np.asarray(h, dtype=np.uint64) >> np.uint64(64 - decontaminate.BITS)].astype(float)
    hit = total = 0
    for p, own in enumerate(index.words):
        mine = {}
        for h, x in zip(own, weight(own)):
            mine[h] = mine.get(h, 0) + x
        length, stride = decontaminate.SCALES[index.scale[p]]
        for t in range(len(docs)):
            best = 0.0
            for a in range(w.first[t], max(w.first[t] + 1, w.first[t + 1] - length + 1), stride):
                h = w.hash[a : min(a + length, w.first[t + 1])]
                theirs = {}
                for k, x in zip(h.tolist(), weight(h)):
                    theirs[k] = theirs.get(k, 0) + x
                dot = sum(x * theirs.get(k, 0) for k, x in mine.items())
                best = max(best, dot / (np.linalg.norm(list(mine.values())) * (np.linalg.norm(list(theirs.values())) or 1)))
            if best >= 0.6:
                total += 1
                hit += (t, p) in found
    assert total > 20 and hit >= 0.9 * total


def test_singular_vectors_against_numpy(spark):
    rng = np.random.default_rng(0)
    rows = [rng.integers(0, 40, 12) * (1 << 40) for _ in range(60)]
    vocabulary = np.unique(np.concatenate(rows))
    frame = spark.createDataFrame([([int(x) for x in r], 1.0) for r in rows], "hashes array<long>, share double")
    idf = np.ones(1 << decontaminate.BITS, dtype=np.float32)
    got = decontaminate.singular_vectors(frame, vocabulary, idf, 10)
    a = np.stack([np.bincount(np.searchsorted(vocabulary, r), minlength=len(vocabulary)) for r in rows]).astype(float)
    a /= np.linalg.norm(a, axis=1)[:, None]
    best = (np.linalg.svd(a)[1][:10] ** 2).sum()
    assert np.allclose(got.T @ got, np.eye(10), atol=1e-4) and (np.linalg.norm(a @ got) ** 2) > 0.97 * best


def test_every_passage_of_every_document_is_fitted(spark, monkeypatch):
    rng = np.random.default_rng(2)
    rows = [(i, " ".join(f"c{x}" for x in rng.integers(0, 60, 20 + i % 90))) for i in range(1200)]
    items = [(0, " ".join(f"c{x}" for x in range(40)))]
    frame = lambda rows: spark.createDataFrame(rows, "doc_id long, text string")
    df, n = decontaminate.document_frequencies(frame(rows).select("text"))
    idf = decontaminate.idf_of(df, n)
    vocabulary = np.unique(decontaminate.tokens(pa.array([items[0][1]])).hash.view(np.int64))
    got, rank, passages = decontaminate.corpus_products(frame(rows).select("text"), vocabulary, idf)
    want, many = np.zeros((40, 40)), 0
    for _, t in rows:
        h = decontaminate.tokens(pa.array([t])).hash
        for a in range(0, len(h), 32):
            found, tf = np.unique(h[a : a + 32].view(np.int64), return_counts=True)
            x = tf * idf[(found.view(np.uint64) >> np.uint64(64 - decontaminate.BITS)).astype(np.int64)]
            x = dict(zip(found.tolist(), x / np.linalg.norm(x)))
            y = np.array([x.get(k, 0) for k in vocabulary.tolist()])
            want, many = want + np.outer(y, y), many + 1
    assert passages == many and np.allclose(got[np.ix_(rank, rank)], want, rtol=1e-4, atol=1e-4)

    # the same space by the products of each round
    monkeypatch.setattr(decontaminate, "DIMENSIONS", 8)
    small = decontaminate.build(frame(rows), items)
    monkeypatch.setattr(decontaminate, "GRAM_WORDS", 1)
    large = decontaminate.build(frame(rows), items)
    assert np.allclose(np.abs(small.vectors @ small.vectors.T), np.abs(large.vectors @ large.vectors.T), atol=0.05)

from __future__ import annotations

import hashlib
import random
import re

import pytest

from seqdist.llm import substrings


def plain(rows, length):
    """rows in order of doc_id, ids distinct."""
    seen, out = {}, {}
    split = {i: re.findall(r"[^\x20\x09-\x0D]+", t or "") for i, t in rows}
    for i in sorted(split):
        for s in range(len(split[i]) - length + 1):
            seen.setdefault(tuple(split[i][s : s + length]), (i, s))
    for i, ws in split.items():
        gone = {s + k for s in range(len(ws) - length + 1) if seen[tuple(ws[s : s + length])] != (i, s) for k in range(length)}
        kept = [w for k, w in enumerate(ws) if k not in gone]
        out[i] = (len(ws), len(ws) - len(kept), hashlib.sha256(" ".join(kept).encode()).hexdigest(), " ".join(kept))
    return out


@pytest.mark.parametrize("length, start", [(20, 10), (20, 5), (6, 3), (6, 10)])
def test_against_all_windows(spark, length, start):
    rng = random.Random(length)
    passages = [[rng.choice("abcdefghij") + rng.choice("klmnopé") for _ in range(rng.randrange(10, 70))] for _ in range(6)]
    rows = [(500, None), (501, ""), (502, " \n"), (503, "same " * 100), (504, "same " * 90)]
    for i in range(80):
        ws = []
        for _ in range(rng.randrange(0, 6)):
            ws += rng.choice(passages) if rng.random() < 0.5 else [f"u{rng.randrange(10**6)}" for _ in range(rng.randrange(30))]
        rows.append((i, " ".join(ws)))
    rows += [(i + 200, t) for i, t in rows[5:25]]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, at int")
    got = {r.doc_id: r for r in substrings.dedup_passages(docs, length=length, start=start, with_text=True).collect()}
    for i, (n, gone, sha, text) in plain(rows, length).items():
        r = got[i]
        assert (r.n_words, r.n_removed, r.kept_sha256) == (n, gone, sha), i
        assert (r.kept_text is None and gone == 0) or r.kept_text == text


def test_repeated_rows_and_no_rows(spark):
    text = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(1, text), (1, text), (2, "x " + text), (None, "short")], "doc_id long, text string")
    got = sorted(((r.doc_id or -1), r.n_words, r.n_removed) for r in substrings.dedup_passages(docs).collect())
    assert got == [(-1, 1, 0), (1, 30, 0), (1, 30, 0), (2, 31, 30)]
    assert substrings.dedup_passages(docs.limit(0)).count() == 0

"""Quality rules, licence scan, words: against plain Python on small fixtures."""

from __future__ import annotations

import random
import re

import pyarrow as pa

from seqdist.llm import licenses, quality
from seqdist.llm.words import BLANKS, MARKS, words

TEXTS = ["", None, "one", " a b  c\n\nd\ta b c ", "Ünï cödé ñ 日本 z\x0b\x0cq", "x\n", "\n\n", "a\na\nA\n", "w " * 5000, "no license here", "Released under the MIT License. Apache License, Version 2 and CC BY-NC"]


def test_words_and_runs():
    for parts, pattern, lower in ((BLANKS, r"[^\x20\x09-\x0D]+", False), (MARKS, r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", True)):
        w = words(pa.array(TEXTS), parts, lower)
        want = [re.findall(pattern, re.sub("[A-Z]", lambda m: m[0].lower(), t or "") if lower else t or "") for t in TEXTS]
        got = [[bytes(w.data[s:e]).decode() for s, e in zip(w.start[a:b], w.end[a:b])] for a, b in zip(w.first[:-1], w.first[1:])]
        assert got == want
        flat = [x for t in want for x in t]
        assert len(set(w.hash.tolist())) == len(set(flat)) and len({(h, x) for h, x in zip(w.hash.tolist(), flat)}) == len(set(flat))
        from_, grams = w.runs(3)
        runs = [tuple(t[i : i + 3]) for t in want for i in range(len(t) - 2)]
        assert len(grams) == len(runs) and len(set(zip(grams.tolist(), runs))) == len(set(runs)) == len(set(grams.tolist()))


def plain(text):
    ws = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
    covered = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(3)} if len(ws) < 300 else set(range(len(ws)))
    lines = [x for x in (text or "").split("\n") if x.strip(" \t\n\r\x0b\x0c")]
    return len(ws), sum(map(len, ws)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_quality_measures_and_boilerplate(spark):
    own = "\n".join(" ".join(f"w{i}x{j}" for j in range(10)) for i in range(8))
    many = [(100 + i, f"The same  line of a host\n{own} {i}", "h", 0) for i in range(40)] + [(200 + i, f"the same line of a host\n{i} short", "h", 0) for i in range(5)] + [(300 + i, own.replace("w", "v"), "h", 0) for i in range(60)]
    docs = spark.createDataFrame([(i, t, None, 0) for i, t in enumerate(TEXTS)] + many, "doc_id long, text string, source string, n_words int")
    got = {r.doc_id: r for r in quality.apply_rules(docs).collect()}
    for i, t in enumerate(TEXTS):
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == plain(t), t
    assert all(got[300 + i].kept for i in range(60))  # copies alone reject nothing
    assert got[100].words_left == 81 - 70 and not got[100].kept and got[200].words_left == 2
    assert quality.apply_rules(docs.limit(0)).count() == 0


def test_automaton_gives_all_matching_statistics():
    rng = random.Random(1)
    seqs = [[rng.randrange(3) for _ in range(rng.randrange(1, 12))] for _ in range(6)]
    inside = {tuple(s[i:j]) for s in seqs for i in range(len(s)) for j in range(i + 1, len(s) + 1)}
    automaton = licenses.SuffixAutomaton(seqs)
    for _ in range(200):
        text = [rng.randrange(4) for _ in range(15)]
        for i, (length, state) in enumerate(automaton.stream(text)):
            assert length == max([k for k in range(i + 2) if k and tuple(text[i + 1 - k : i + 1]) in inside], default=0)
            if length:
                want = {(n, e) for n, s in enumerate(seqs) for e in range(length - 1, len(s)) if s[e + 1 - length : e + 1] == text[i + 1 - length : i + 1]}
                assert set(automaton.ends[state]) == want


def test_license_scan(spark):
    rows = [*TEXTS, "under the mit license under the mit license", "This work is licensed under the GNU General Public License, version 3.", "gnu general public stuff", "permission is hereby granted free of charge to anyone person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"]
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(rows)], "doc_id long, text string, labels string")
    got = {r.doc_id: r for r in licenses.scan(docs).collect()}
    n = len(TEXTS)
    assert (got[n - 1].n_base, got[n - 1].first_word, got[n - 1].last_word, got[n - 1].base_labels) == (3, 1, 10, "apache-2,cc-by-nc,mit")
    assert (got[n].n_base, got[n].first_word, got[n].last_word) == (2, 0, 4)
    assert got[n + 1].labels == "gpl-3" and got[n + 1].base_labels == "" and got[n + 1].first_word is None
    assert got[n + 2].labels == "" and got[n + 2].score < 0.5
    assert got[n + 3].labels == "mit" and got[n + 3].score > 0.9


def test_every_notice_of_a_text_is_a_span(spark):
    notice = "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"
    filler = " ".join(f"filler{i}" for i in range(80))
    docs = spark.createDataFrame([(1, " ".join([notice, filler, notice, filler, notice])), (2, notice)], "doc_id long, text string")
    got = {r.doc_id: r for r in licenses.scan(docs).collect()}
    one = [s for s in got[2].spans if s.label == "mit"]
    n, step = one[0].end - one[0].first, len(notice.split()) + 80
    assert len(one) == 1 and [(s.first, s.end) for s in got[1].spans if s.label == "mit"] == [(one[0].first + k * step, one[0].first + k * step + n) for k in range(3)]
    assert got[1].labels == got[2].labels and got[1].score == got[2].score


def test_chains_against_every_subset(spark):
    """The best chain of matches, and the labels of whole licence files with changes, against brute force."""
    import itertools
    import random

    from seqdist.llm import licenses

    scanner = licenses.Scanner(licenses.TEMPLATES, licenses.PHRASES, 5, 3, 0.8)
    rng = random.Random(5)
    for _ in range(60):
        found = sorted((rng.randrange(30), rng.randrange(30), rng.randrange(1, 8)) for _ in range(rng.randrange(1, 7)))

        def chained(part):
            return all(0 <= b[0] - (a[0] + a[2]) <= 3 and 0 <= b[1] - (a[1] + a[2]) <= 3 for a, b in zip(part, part[1:]))

        best = max(sum(x[2] for x in part) for k in range(1, len(found) + 1) for part in itertools.combinations(found, k) if chained(part))
        assert scanner.best_chain(found, 60)[0] == best, found

    by_label = {label: text for label, text in licenses.TEMPLATES if len(text) > 250}
    texts = ["\n".join(t for label, t in licenses.TEMPLATES if label in labels and (len(t) > 250 or label in ('bsd-3', 'isc', 'mpl-2'))) for labels in (("mit", "as-is"), ("bsd",), ("bsd", "bsd-3"), ("apache-2",), ("isc",), ("mpl-2",))]
    cut = " ".join(w for i, w in enumerate(by_label["mit"].split()) if i % 40 != 39)  # a word in forty is missing
    half = " ".join(by_label["mit"].split()[:40])
    rows = [*enumerate(texts), (10, cut), (11, half), (12, None), (13, ""), (14, "the of and to in " * 50), (14, "the of and to in " * 50)]
    got = {}
    for r in licenses.scan(spark.createDataFrame([(i, t, 1, "x") for i, t in rows], "doc_id long, text string, n_words int, spans string")).collect():
        got.setdefault(r.doc_id, []).append((r.labels, len(r.spans), r.score))
    assert [got[i][0][0] for i in range(6)] == ["as-is,mit", "bsd", "bsd,bsd-3", "apache-2", "isc", "mpl-2"]
    assert got[10][0][0] == "mit" and got[11][0][0] == "" and got[12] == got[13] == [("", 0, 0.0)]
    assert len(got[14]) == 2 and got[14][0] == got[14][1] and got[14][0][0] == ""
    assert licenses.scan(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_lines_above_the_limit_are_removed(spark):
    """The texts without the lines that most documents of a host share, line by line."""
    from seqdist.llm import quality

    body = lambda i: "\n".join(" ".join(f"w{i}x{k}x{j}" for j in range(9)) for k in range(8))
    rows = [(i, f"Accept  All cookies\n{body(i)}\n\nfooter of the site", "h") for i in range(30)] + [(100, "accept all Cookies\n" * 60, "h"), (101, None, "h"), (None, body(7), None), (None, body(7), None)]
    got = {}
    for r in quality.apply_rules(spark.createDataFrame([(i, t, s, 0) for i, t, s in rows], "doc_id long, text string, source string, host int"), with_text=True).collect():
        got.setdefault(r.doc_id, []).append(r)
    assert all(got[i][0].clean_text == f"{body(i)}\n" and got[i][0].kept for i in range(30))
    assert not got[100][0].kept and got[100][0].clean_text == "" and got[101][0].clean_text is None
    assert len(got[None]) == 2 and got[None][0] == got[None][1] and got[None][0].clean_text == body(7)

from __future__ import annotations

import random
import re

import pytest

from seqdist.llm import graph, neardup


def plain_groups(rows):
    sets = {}
    for i, t in rows:
        ws = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(ws[k : k + 5]) for k in range(len(ws) - 4)} if len(ws) >= 5 else {tuple(ws)} if ws else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                lo, hi = sorted((find(a), find(b)))
                root[hi] = lo
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("seed", [1, 2])
def test_against_all_pairs(spark, seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(2000)]
    rows = [(1000, ""), (1001, None), (1002, "short text"), (1003, "Short  TEXT"), (1004, "one two three four five"), (1005, "\n \t")]
    for g in range(6):
        base = [rng.choice(vocabulary) for _ in range(rng.choice([30, 120, 400]))]
        for k in range(25):
            ws = list(base)
            for _ in range(rng.randrange(0, max(2, len(ws) // 25))):
                ws[rng.randrange(len(ws))] = rng.choice(vocabulary)
            rows.append((g * 100 + k, " ".join(ws)))
    rng.shuffle(rows)
    docs = spark.createDataFrame([(i, t, 1, 1) for i, t in rows], "doc_id long, text string, cls int, n int")
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in neardup.groups(docs).collect()}
    assert got == {i: (n, c, c == i) for i, (n, c) in plain_groups(rows).items()}


def test_repeated_rows_null_ids_and_no_rows(spark):
    text = "a b c d e f g h"
    docs = spark.createDataFrame([(7, text), (7, text), (9, text), (None, "x y z q r s"), (7, "other words stand in this row here")], "doc_id long, text string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.n_shingles, r.component_id, r.kept) for r in neardup.groups(docs).collect())
    assert [g for g in got if g[0] == 9] == [(9, 4, 7, False)] and len(got) == 5 and got[0][1] == 2
    assert neardup.groups(docs.limit(0)).count() == 0


def test_bounds():
    for n, m in neardup.least_agreements():
        assert 0 <= m < 0.75 * n


def test_components_of_long_path(spark):
    n = 200
    order = list(range(n))
    random.Random(3).shuffle(order)
    edges = spark.createDataFrame([(order[i], order[i + 1]) for i in range(n - 1)] + [(500, 501), (501, 500), (600, 600)], "a long, b long")
    got = {r.node: r.root for r in graph.components(edges).collect()}
    assert got == {**dict.fromkeys(range(n), 0), 500: 500, 501: 500, 600: 600}


def test_near_copies_without_ids(spark):
    words = [f"w{i}" for i in range(120)]
    near = lambda k: " ".join(words[:k] + ["other"] + words[k + 1 :])
    docs = spark.createDataFrame([(None, near(60)), (4, " ".join(words)), (None, "alone among all these rows of words"), (None, "")], "doc_id long, text string")
    rows = sorted(((r.doc_id is None, r.n_shingles, r.component_id, r.kept) for r in neardup.groups(docs).collect()), key=str)
    assert rows == sorted([(True, 116, 4, False), (False, 116, 4, True), (True, 3, None, True), (True, 0, None, True)], key=str)
    # both of its neighbours are linked through a document without id only
    far = spark.createDataFrame([(1, " ".join(words)), (None, " ".join(words[12:] + [f"x{i}" for i in range(12)])), (2, " ".join(words[24:] + [f"x{i}" for i in range(24)]))], "doc_id long, text string")
    assert {r.component_id for r in neardup.groups(far).collect()} == {1}


def test_blocks_of_a_leader_are_dealt_apart(spark):
    """The comparison of blocks is dealt by (leader, i, j), however its rows were joined before."""
    from unittest import mock

    seen = []
    words = [f"w{i}" for i in range(200)]
    docs = spark.createDataFrame([(i, " ".join(words[:100] + [f"x{i}"] * 3 + words[100 + i % 7 :])) for i in range(30)], "doc_id long, text string")
    plain = neardup.cut

    def spy(df, **options):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        if "FlatMapGroupsInArrow" in plan:
            seen.append(plan)
        return plain(df, **options)

    with mock.patch.object(neardup, "cut", spy):
        neardup.groups(docs).count()
    assert seen and all("RepartitionByExpression [leader" in p for p in seen)

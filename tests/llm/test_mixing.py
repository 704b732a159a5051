from __future__ import annotations

import math
import re

from seqdist.llm import mixing


def filled(sizes, weights=(5, 2, 1), limit=3):
    """Targets by sharing out the excess again and again."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    target, capped, total = {}, set(), sum(sizes.values())
    while True:
        free = [s for s in names if s not in capped]
        rest = total - sum(limit * sizes[s] for s in capped)
        target = {s: limit * sizes[s] if s in capped else rest * weight[s] / sum(weight[x] for x in free) for s in names}
        more = {s for s in free if target[s] > limit * sizes[s]}
        if not more:
            return target
        capped |= more


def test_targets_and_taken(spark):
    rows = []
    for i in range(900):
        source = [None, "a", "b", "é", "Z", "z", "tiny"][0 if i % 3 == 0 else i % 7 if i % 50 else 6]
        rows.append((i, " x\ty " * (i % 37) + ("w " * 4000 if i == 77 else ""), source if source != "tiny" or i % 100 == 0 else "a", "clash"))
    rows += [(2000, None, "a", ""), (2001, "", None, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, target string")
    size = {i: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t, _, _ in rows}
    of = {i: s for i, _, s, _ in rows}
    sizes = {}
    for i, s in of.items():
        sizes[s] = sizes.get(s, 0) + size[i]
    want = filled(sizes)
    got = {r.doc_id: r for r in mixing.assign(docs).collect()}
    assert set(got) == set(size)
    taken = dict.fromkeys(sizes, 0)
    for i, r in got.items():
        assert r.size == size[i] and r.source_size == sizes[of[i]] and math.isclose(r.target, want[of[i]], rel_tol=1e-9)
        assert len(r.positions) <= 3 and r.positions == sorted(r.positions) and all(0 <= p <= 1 for p in r.positions)
        taken[of[i]] += r.size * len(r.positions)
    for s in sizes:
        assert abs(taken[s] - want[s]) <= max(size[i] for i in of if of[i] == s)
    again = {r.doc_id: r.positions for r in mixing.assign(docs.repartition(7)).collect()}
    assert again == {i: r.positions for i, r in got.items()}
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(len(r.positions) for r in got.values())


def test_demand_is_inverted(spark):
    from pyspark.sql import functions as F

    for tilt in (-1.0, -0.5, 0.0, 0.5, 1.0):
        t = spark.range(11).select((F.col("id") / 10).alias("t")).withColumn("y", 40 * (F.col("t") + F.lit(tilt) * (F.col("t") * F.col("t") - F.col("t"))))
        for r in t.withColumn("back", mixing.demand_time(F.col("y"), F.lit(40.0), F.lit(tilt))).collect():
            assert abs(r.t - r.back) < 1e-6


def test_empty_and_one_source(spark):
    docs = spark.createDataFrame([(1, None, None), (2, "", None)], "doc_id long, text string, source string")
    assert mixing.assign(docs.limit(0)).count() == 0
    assert all(r.target == 0 and r.size == 0 for r in mixing.assign(docs).collect())


def test_null_and_shared_ids_get_their_own_copies(spark):
    rng_text = lambda i: " ".join(f"w{i}x{k}" for k in range(5 + i % 40))
    rows = [(None if i % 3 == 0 else i % 50, rng_text(i), ["a", "b", None][i % 7 % 3]) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    size, sizes = {t: len(t.split()) for _, t, _ in rows}, {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + size[t]
    want, copies, taken = filled(sizes), {}, dict.fromkeys(sizes, 0)
    for r in mixing.mix(docs).collect():
        copies[tuple(r)] = copies.get(tuple(r), 0) + 1
        taken[r.source] += size[r.text]
    assert set(copies) <= set(rows) and max(copies.values()) <= 3 and any(i is None for i, _, _ in copies)
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 44

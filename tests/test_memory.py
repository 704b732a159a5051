"""What a task holds at a time is bounded, however large Arrow's batches, Parquet's row groups and models are."""

from __future__ import annotations

from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from seqdist import featurize, session
from seqdist.tags import BMES
from seqdist.taggers import crf, packed

WORDS = [("abcab", "BESBE"), ("ab", "BE"), ("cab", "SBE"), ("c", "S"), ("", ""), ("cabca" * 9, "SBMME" * 9)]


@pytest.fixture(scope="module")
def labeled(spark):
    rows = [(i, 0, list(s), list(t)) for i, (s, t) in enumerate(WORDS * 40)]
    return session.generation(spark.createDataFrame(rows, "doc_id long, sent_no int, chars array<string>, tags array<string>"))


def test_blocks_are_bounded_and_read_a_few_at_a_time(labeled, monkeypatch):
    monkeypatch.setattr(packed, "POSITIONS", 60)  # a batch of Arrow holds much more
    feats = packed.blocks(labeled, featurize.Featurizer(bits=12), BMES)
    sizes = [(len(x["labels"]), len(x["lengths"]) // 4) for x in feats.collect()]
    assert all(n <= 60 for n, _ in sizes) and sum(n for n, _ in sizes) == 40 * sum(len(s) for s, _ in WORDS) and sum(m for _, m in sizes) == 200
    for file in Path(feats._generation.removeprefix("file:")).glob("*.parquet"):
        stored = pq.ParquetFile(file).metadata
        assert all(stored.row_group(i).num_rows <= 4 for i in range(stored.num_row_groups))


def test_small_batches_keep_smaller_settings(spark):
    keys = [f"spark.sql.execution.arrow.{k}" for k in ("maxRecordsPerBatch", "maxBytesPerBatch")]
    before = [spark.conf.get(k) for k in keys]
    try:
        for given, most in ((("10000", "64m"), ["2000", str(8 << 20)]), (("7", "1m"), ["7", "1m"]), (("0", "3m"), ["2000", "3m"])):
            for k, v in zip(keys, given):
                spark.conf.set(k, v)
            session.small_batches(spark)
            assert [spark.conf.get(k) for k in keys] == most
    finally:
        for k, v in zip(keys, before):
            spark.conf.set(k, v)


def test_symbols_longer_than_a_character_are_dealt_as_such(spark):
    rows = [(0, 0, ["a", "b"], ["B", "E"]), (1, 0, ["a", "long", "\U00020000"], ["S", "B", "E"]), (2, 0, [], []), (3, 0, ["long"], ["?"])]
    table = packed.coded(spark.createDataFrame(rows, "doc_id long, sent_no int, chars array<string>, tags array<string>").coalesce(1), ["doc_id", "sent_no"], BMES).toArrow().combine_chunks()
    narrow = packed.coded(spark.createDataFrame([(4, 0, ["z"], ["S"])], "doc_id long, sent_no int, chars array<string>, tags array<string>"), ["doc_id", "sent_no"], BMES).toArrow()
    both = pa.concat_tables([table, narrow]).combine_chunks()
    seq, labels = packed.decoded(*(both.column(c).combine_chunks() if isinstance(both.column(c), pa.ChunkedArray) else both.column(c) for c in ("codes", "labels")))
    assert seq.codes.tolist() == featurize.symbol_codes(["a", "b", "a", "long", "\U00020000", "long", "z"]).tolist()
    assert seq.lengths.tolist() == [2, 3, 1, 1] and labels.tolist() == [0, 2, 3, 0, 2, -1, 3]
    assert len(narrow.column("codes")[0].as_py()) == 4


def test_batches_are_tagged_a_part_at_a_time(labeled, monkeypatch):
    batch = pa.record_batch({"chars": pa.array([["a"] * n for n in (3, 0, 4, 9, 1, 1)])})
    assert [[len(x) for x in part.column(0).to_pylist()] for part in packed.sliced(batch, 0, 7)] == [[3, 0, 4], [9], [1, 1]]
    model = crf.fit(labeled, featurize.Featurizer(bits=12), optimizer="mix", epochs=2)
    key = lambda r: r.doc_id
    whole = sorted(model.transform(labeled.drop("tags")).collect(), key=key)
    monkeypatch.setattr(packed, "POSITIONS", 50)
    assert whole == sorted(model.transform(labeled.drop("tags")).collect(), key=key)
    assert any("E" in r.tags for r in whole)


def test_posteriors_are_made_a_part_at_a_time(labeled, monkeypatch):
    model = crf.fit(labeled, featurize.Featurizer(bits=12), optimizer="mix", epochs=2)
    whole, ids = sorted(model.marginals(labeled).collect()), featurize.batch_ids

    def bounded(batch, *rest):
        assert len(batch.column(2).flatten()) <= 50
        return ids(batch, *rest)

    monkeypatch.setattr(packed, "POSITIONS", 50)
    monkeypatch.setattr(crf, "batch_ids", bounded)
    parts = sorted(model.marginals(labeled).collect())
    assert [r[:4] for r in whole] == [r[:4] for r in parts]
    assert all(np.allclose(a.posteriors or [], b.posteriors or []) and np.isclose(a.confidence, b.confidence) for a, b in zip(whole, parts))


def test_what_a_pass_learned_is_made_by_stretches():
    rng = np.random.default_rng(0)
    new, squares, seen = rng.normal(size=(3, 10))
    before = rng.normal(size=10).astype(np.float32)
    whole, stretch = np.concatenate([new * seen, seen, squares - before]), crf.mixed(new, squares, seen, before)
    for step in (1, 4, 7, 30):
        assert (np.concatenate([stretch(i, min(i + step, 30)) for i in range(0, 30, step)]) == whole).all()


@pytest.mark.parametrize("driver_bytes", [0, 256 << 20])
def test_sums_of_stretches_are_those_of_vectors(spark, monkeypatch, driver_bytes):
    monkeypatch.setattr(crf, "DRIVER_BYTES", driver_bytes)
    numbers, shared = np.arange(10_000.0), spark.sparkContext.broadcast(2.0)
    for run in (lambda batches, x: (numbers * x, {"n": sum(b.num_rows for b in batches)}), lambda batches, x: (lambda i, j: numbers[i:j] * x, {"n": sum(b.num_rows for b in batches)})):
        out, named = crf.summed(spark.range(6, numPartitions=3), shared, run, len(numbers))
        assert (out == numbers * 6).all() and named == {"n": 6}


def test_parts_that_a_task_adds_up_are_bounded_for_any_number_of_tasks():
    assert all(4 * crf.chunk_of(tasks) * tasks <= 16 << 20 or crf.chunk_of(tasks) == 1 << 12 for tasks in (1, 16, 200, 5000))


def test_lookups_are_keyed_in_parts_of_the_table():
    found = pa.table({"table": ["a", "b", "a", "other"], "s": ["x", "xyz", "\u001flong\u001fz", "x"]})
    names, keys = featurize._keyed(pa.concat_tables([found] * 3), "table", "s", ["a", "b"])
    assert names.tolist() == [0, 1, 0, -1] * 3 and (keys == featurize._keys_of(found.column("s").to_pylist() * 3)).all()
    names, keys = featurize._keyed(found.slice(0, 0), "table", "s", ["a"])
    assert not len(names) and not len(keys) and keys.dtype == np.uint64

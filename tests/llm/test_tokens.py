from __future__ import annotations

import zlib

import numpy as np
from seqdist import _tokenizer_assets
from tokenizers import Tokenizer

from seqdist.llm import tokens
from seqdist.llm.shared import shared_dir

SCHEMA = "doc_id long, text string, part int, ids string"


def test_round_trip_against_the_plain_library(spark):
    texts = ["", None, "one", "a  b\n\nc \n d", "x<|endoftext|> y", "Ünï cödé ñ 日本  z", "it's don't\tI'll", "word " * 5000, "a b", "a b"]
    docs = spark.createDataFrame([(i * 7 % 11, t, 9, "clash") for i, t in enumerate(texts)], SCHEMA)
    got = [r.asDict() for r in tokens.checksums(tokens.write_and_read(docs)).collect()]
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    start, want = 0, []
    for doc_id, text in sorted((i * 7 % 11, t) for i, t in enumerate(texts)):
        ids = plain.encode(text or "", add_special_tokens=False).ids + [2]
        want.append({"doc_id": doc_id, "start": start, "n_tokens": len(ids), "ids_crc32": zlib.crc32(np.array(ids, dtype="<u4").tobytes())})
        start += len(ids)
    assert sorted(got, key=lambda r: r["doc_id"]) == want


def test_pieces_of_equal_hash_are_told_apart(monkeypatch):
    """With hashes cut to a few bits almost all pieces collide: the ids are still those of the library."""
    import pyarrow as pa

    class Coarse(tokens.Rolling):
        def __call__(self, start, end):
            return super().__call__(start, end) & np.uint64(7)

    monkeypatch.setattr(tokens, "Rolling", Coarse)
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = ["one two three four five six", "six five, four (three) two one", "", None, "seven eight nine ten"]
    plain, own = Tokenizer.from_file(path), tokens.Encoder(path)
    for _ in range(2):
        ids, sizes = own.encode(pa.array(texts, pa.string()), 2)
        want = [plain.encode(t or "", add_special_tokens=False).ids + [2] for t in texts]
        assert ids.tolist() == [x for w in want for x in w] and sizes.tolist() == list(map(len, want))


def test_counts_are_read_without_the_ids(spark):
    """Offsets and counts are read from their own columns and pages: the plan asks the files for nothing else."""
    path = shared_dir(spark)
    docs = spark.createDataFrame([(i, "some words " * 20, 0, "") for i in range(40)], SCHEMA)
    tokens.write_tokens(tokens.tokenize(docs, _tokenizer_assets.path("byte_bpe_50k.json")), path)
    read = tokens.read_tokens(spark, path)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "ids" not in plan(read.select("doc_id", "start", "n_tokens")) and "ids" in plan(read)
    assert "PushedFilters: [IsNotNull(doc_id), GreaterThanOrEqual(doc_id,30)" in plan(read.where("doc_id >= 30").select("ids"))


def test_empty_table_and_repeated_rows(spark):
    assert tokens.write_and_read(spark.createDataFrame([], SCHEMA)).count() == 0
    twice = spark.createDataFrame([(1, "same", 0, ""), (1, "same", 0, ""), (None, None, 0, "")], SCHEMA)
    rows = sorted((r.start, r.n_tokens) for r in tokens.write_and_read(twice).collect())
    assert rows == [(0, 1), (1, 2), (3, 2)]


def test_files_have_delta_pages_and_indexes(spark):
    import glob

    import pyarrow.parquet as pq

    path = shared_dir(spark)
    docs = spark.createDataFrame([(i, "some words " * 50, 0, "") for i in range(50)], SCHEMA)
    tokens.write_tokens(tokens.tokenize(docs, _tokenizer_assets.path("byte_bpe_50k.json")), path)
    column = pq.ParquetFile(glob.glob(f"{path.removeprefix('file:')}/*.parquet")[0]).metadata.row_group(0).column(4)
    assert "DELTA_BINARY_PACKED" in column.encodings and column.has_offset_index

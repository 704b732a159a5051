"""The stages on a small corpus, each against what brute force keeps; the learned stages by their operators' verdicts."""

from __future__ import annotations

import random

import corpus_pipeline
from seqdist.llm import mixing, tokens
from tests.llm.test_decontaminate import corpus
from tests.llm.test_neardup import plain_groups


def tables(spark, folder):
    rng = random.Random(4)
    docs, items, dirty = corpus(3)
    rows = [(i, t, "en", f"s{i % 4}", len(t or "")) for i, t, _ in docs]
    toxic = {}
    for i in range(300, 420):
        words = [f"p{rng.randrange(800)}" for _ in range(60)]
        toxic[i] = int(i % 3 == 0)
        if toxic[i]:
            words[5:5] = rng.sample(["vile", "nasty", "rotten", "foul"], 3)
        rows.append((i, " ".join(words), None, "s1", 1))
    rows += [(i + 500, t, "en", "s2", n) for i, t, _, _, n in rows[10:40]]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    spark.createDataFrame([(i, 1, t) for i, t in toxic.items()], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return rows, toxic, dirty


def test_stages(spark, tmp_path):
    folder = str(tmp_path)
    rows, toxic, dirty = tables(spark, folder)
    text = {r[0]: r[1] for r in rows}
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    ids = lambda df: sorted(r.doc_id for r in df.select("doc_id").collect())

    docs1 = corpus_pipeline.drop_toxic(spark, docs, folder)
    assert docs1.columns == columns and ids(docs1) == sorted(i for i in text if not toxic.get(i))
    docs2 = corpus_pipeline.drop_near_copies(spark, docs1, folder)
    left = ids(docs1)
    assert docs2.columns == columns and ids(docs2) == sorted(i for i, (_, c) in plain_groups([(i, text[i]) for i in left]).items() if i == c)
    docs3 = corpus_pipeline.drop_contaminated(spark, docs2, folder)
    assert docs3.columns == columns and ids(docs3) == [i for i in ids(docs2) if i not in dirty]
    docs4 = corpus_pipeline.mix_sources(spark, docs3, folder)
    plan = {r.doc_id: len(r.positions) for r in mixing.assign(docs3).collect()}
    assert docs4.columns == columns and ids(docs4) == sorted(i for i, k in plan.items() for _ in range(k))
    docs4.write.parquet(f"{folder}/mixed")
    out = corpus_pipeline.write_tokens(spark, spark.read.parquet(f"{folder}/mixed"), folder)
    assert [r.doc_id for r in out.orderBy("start").collect()] == [r.doc_id for r in docs4.collect()]  # the files keep the training order
    assert tokens.stored_order(docs4) is None
    assert ids(out) == ids(docs4) and sorted(out.columns) == ["doc_id", "ids_crc32", "n_tokens", "start"]

    whole = corpus_pipeline.run(spark, folder)
    key = lambda df: sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in df.collect())
    assert key(whole) == key(out)
    assert [name for name, _ in corpus_pipeline.STAGES] == ["toxicity", "near_duplicates", "decontamination", "mixing", "token_output"]
    assert tokens.END_ID == 2


def test_near_copies_go_by_row(spark):
    words = [f"w{i}" for i in range(60)]
    text, near = " ".join(words), " ".join([*words[:30], "other", *words[31:]])
    rows = [(1, text), (2, near), (2, "a clean text that stands under the same id"), (None, "one text that has no id"), (None, "another text without an id here"), (None, near), (3, "x y z"), (3, "x y z"), (None, "no id but twice"), (None, "no id but twice"), (4, None), (None, None), (None, "")]
    docs = spark.createDataFrame([(t, i, k) for k, (i, t) in enumerate(rows)], "text string, doc_id long, n int")
    out = corpus_pipeline.drop_near_copies(spark, docs, "")
    assert out.columns == docs.columns
    left = sorted(((r.doc_id, r.text) for r in out.collect()), key=str)
    assert left == sorted(set(rows) - {(2, near), (None, near)}, key=str)


def test_stages_on_empty_and_odd_rows(spark, tmp_path):
    """Empty tables, nulls in every column, repeated rows and columns that are called like the stages' own."""
    folder = str(tmp_path)
    tables(spark, folder)
    schema = "doc_id long, text string, lang string, source string, n_chars long, _row string, _mix_row int, cls string, positions int"
    odd = [(None, None, None, None, None, "a", 1, "b", 2), (None, None, None, None, None, "a", 1, "b", 2), (1, "x y", None, None, 3, None, None, None, None), (1, "x y", None, None, 3, None, None, None, None), (2, "", "en", "s", 0, "q", 5, "r", 7)]
    for rows in ([], odd):
        docs = spark.createDataFrame(rows, schema)
        for name, stage in corpus_pipeline.STAGES[:-1]:
            docs.write.mode("overwrite").parquet(f"{folder}/{name}")
            docs = stage(spark, spark.read.parquet(f"{folder}/{name}"), folder)
            assert docs.columns == spark.createDataFrame([], schema).columns, name
            left = {tuple(r) for r in docs.collect()}
            assert left <= set(odd) and (not rows or set(odd) - left <= {odd[0], odd[2], odd[4]} or name == "mixing"), name
        docs.write.mode("overwrite").parquet(f"{folder}/last")
        assert corpus_pipeline.write_tokens(spark, spark.read.parquet(f"{folder}/last"), folder).count() == docs.count()

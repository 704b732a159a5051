"""Functions for ad-hoc use: a segmenting function of a model, n-grams as a table function, label counts, column files as a source."""

from __future__ import annotations

from collections.abc import Callable
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .featurize import Sequence, symbol_codes
from .taggers import crf


def segmenter(spark: SparkSession, model: crf.CrfModel, name: str | None = None) -> Callable[[Column], Column]:
    """text -> words, by the model; registered for SQL under name."""
    shared = model._shared(spark.range(0))

    @F.pandas_udf("array<string>")
    def segment(texts: pd.Series) -> pd.Series:
        w, featurizer, tagset = shared.value

        def one(t: str | None) -> list[str] | None:
            if t is None:
                return None
            c = [x for x in t if not x.isspace()]
            if not c:
                return []
            u = crf._state_scores(featurizer.ids(Sequence(symbol_codes(c), np.array([len(c)]))), w.state)
            out: list[str] = []
            for x, y in zip(c, crf.viterbi(u[None], np.array([len(c)]), w, tagset)[0]):
                if tagset.labels[y] in "BS" or not out:
                    out.append(x)
                else:
                    out[-1] += x
            return out

        return texts.map(one)

    if name:
        spark.udf.register(name, segment)
    return segment


def dsf_agg(label: Column, labels: tuple[str, ...]) -> Column:
    """Distribution of a label column as an aggregate, of built-in parts."""
    return F.array(*[F.count_if(label == x) / F.count(label) for x in labels])


def dsf_agg_open() -> Callable[[Column], Column]:
    """The same as a grouped-aggregate UDF over the labels that occur, in their order."""

    @F.pandas_udf("array<double>")
    def distribution(labels: pd.Series) -> list[float]:
        return [float(x) for x in labels.value_counts(normalize=True).sort_index()]

    return distribution


def register_ngrams(spark: SparkSession) -> None:
    """SELECT * FROM ngrams('text', 4): all strings of 1..n characters."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="len int, s string")
    class Ngrams:
        def eval(self, text: str, most: int):
            for i in range(len(text or "")):
                for k in range(1, min(most, len(text) - i) + 1):
                    yield k, text[i : i + k]

    spark.udtf.register("ngrams", Ngrams)


class ColumnFormat(DataSource):
    """spark.read.format('columns').load(path): symbol TAB label lines, a blank line ends a sequence; a task a file.

    Paths are those that Arrow's file systems open: local ones, and URIs of stores that all executors reach.
    """

    @classmethod
    def name(cls) -> str:
        return "columns"

    def schema(self) -> str:
        return "doc_id long, sent_no int, chars array<string>, tags array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _ColumnReader(self.options["path"])


class _ColumnReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path if "://" in path or path.startswith("file:") else f"file://{path}"

    def partitions(self):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(self.path)
        info = store.get_file_info(root)
        files = [info] if info.is_file else store.get_file_info(fs.FileSelector(root))
        names = sorted(f.path for f in files if f.is_file and not f.base_name.startswith(("_", ".")))
        return [InputPartition((i, name)) for i, name in enumerate(names)]

    def read(self, partition):
        import io

        from pyarrow import fs

        number, file = partition.value
        store, _ = fs.FileSystem.from_uri(self.path)
        rows: list[list[str]] = []
        n = 0
        with io.TextIOWrapper(store.open_input_stream(file), encoding="utf-8") as lines:
            for line in chain(lines, ["\n"]):
                if line.strip():
                    rows.append(line.rstrip("\n").split("\t"))
                elif rows:
                    yield (number << 32) + n, 0, [r[0] for r in rows], [r[1] for r in rows]
                    rows, n = [], n + 1

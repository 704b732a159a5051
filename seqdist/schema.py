"""Declared schemas; modules check what they are given with require()."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

SENT = "doc_id long, sent_no int, chars array<string>"
LABELED = "doc_id long, sent_no int, chars array<string>, tags array<string>"
SPANS = "doc_id long, sent_no int, start int, end int, word string"
NGRAM = "len int, s string, n long"
PAIR_MI = "len_a int, len_b int, a string, b string, n long, mi double, mi_int int"
PR = "len int, s string, n long, n_after long, n_before long, lpr double, rpr double, lpr_int int, rpr_int int"
AV = "len int, s string, n long, lav long, rav long, lav_int int, rav_int int"
CTXCOUNT = "template string, ctx string, label string, n long"
DSF = "template string, ctx string, total long, counts array<long>"
METRIC = "n_gold long, n_pred long, n_hit long, p double, r double, f double"


def require(df: DataFrame, schema: str) -> DataFrame:
    """df, if it has the schema's columns with their types (int may stand for long); else ValueError."""
    wanted = T.StructType.fromDDL(schema)
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f.name for f in wanted if f.name not in have or have[f.name].simpleString().replace("int", "bigint").replace("bigbig", "big") != f.dataType.simpleString().replace("int", "bigint").replace("bigbig", "big")]
    if wrong:
        raise ValueError(f"columns {wrong} are missing or of another type in {df.schema.simpleString()}")
    return df

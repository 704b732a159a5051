"""The queries of this package and their SQL, for __spark_entry__.py."""

from __future__ import annotations

from . import decontaminate, langid, licenses, mixing, neardup, quality, substrings, tokens, toxicity, warc

QUERIES = {
    "op1_token_output": tokens.op1_token_output,
    "op2_decontamination": decontaminate.op2_decontamination,
    "op3_near_duplicates": neardup.op3_near_duplicates,
    "op4_mixing": mixing.op4_mixing,
    "op5_substring_dedup": substrings.op5_substring_dedup,
    "op6_quality_rules": quality.op6_quality_rules,
    "op7_warc": warc.op7_warc,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_license_scan": licenses.op9_license_scan,
    "op10_language_id": langid.op10_language_id,
}
SQL: dict[str, str] = {"op3_near_duplicates": neardup.SQL, "op5_substring_dedup": substrings.SQL, "op6_quality_rules": quality.SQL, "op7_warc": warc.SQL}

"""Article text of web pages."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

ARTICLE = r"(?s)<article>(.*?)</article>"
ENTITIES = {"&lt;": "<", "&gt;": ">", "&quot;": '"', "&copy;": "©", "&middot;": "·", "&amp;": "&"}


def article_text(html: Column) -> Column:
    """What stands in <article>, tags made blanks, entities resolved; empty if there is no article."""
    out = F.regexp_replace(F.regexp_extract(html, ARTICLE, 1), "<[^>]*>", " ")
    for entity, character in ENTITIES.items():
        out = F.replace(out, F.lit(entity), F.lit(character))
    return out

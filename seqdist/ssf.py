"""Static statistics of unlabeled text: mutual information, punctuation rates, accessor variety."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import discretize, ngrams, text
from .session import generation
from .text import MARK, PUNCT

PAIRS = ((1, 1), (2, 2), (1, 2), (2, 1))


def mutual_information(sents: DataFrame, pairs: tuple[tuple[int, int], ...] = PAIRS, log_base: float = math.e, min_count: int = 1, every: DataFrame | None = None) -> DataFrame:
    """ln p(ab) / (p(a) p(b)) of adjacent strings, p per length; balanced and imbalanced pairs.

    every: what strings() gave for the same text, if it is there already.
    """
    longest = max(a + b for a, b in pairs)
    grams = generation(ngrams.counts(sents, longest)) if every is None else _plain(every, longest)  # read six times
    totals = ngrams.totals(grams)
    split = F.array(*[F.struct(F.lit(a).alias("len_a"), F.lit(b).alias("len_b")) for a, b in pairs])
    both = grams.where(F.col("n") >= min_count).select(F.col("s").alias("ab"), F.col("n"), F.col("len").alias("len_ab"), F.explode(split).alias("p"))
    both = both.where("p.len_a + p.len_b = len_ab")
    parts = F.regexp_extract_all("ab", F.lit(f"{MARK}[^{MARK}]*{MARK}|[^{MARK}]"), F.lit(0))  # only for symbols longer than a character
    long = F.col("ab").contains(MARK)
    first = F.when(long, F.array_join(F.slice(parts, F.lit(1), F.col("p.len_a")), "")).otherwise(F.substring("ab", F.lit(1), F.col("p.len_a")))
    second = F.when(long, F.array_join(F.slice(parts, F.col("p.len_a") + 1, F.col("p.len_b")), "")).otherwise(F.expr("substring(ab, p.len_a + 1, p.len_b)"))
    both = both.select("p.*", "n", first.alias("a"), second.alias("b"))
    one = lambda c: grams.select(F.col("s").alias(c), F.col("n").alias(f"n_{c}"))  # noqa: E731  the string tells its symbols
    total = lambda name: F.broadcast(totals.select(F.col("len").alias(f"of_{name}"), F.col("total").alias(f"t_{name}")))  # noqa: E731  a row a length
    rows = both.join(one("a"), "a").join(one("b"), "b")
    rows = rows.join(total("a"), F.col("len_a") == F.col("of_a")).join(total("b"), F.col("len_b") == F.col("of_b")).join(total("ab"), F.col("len_a") + F.col("len_b") == F.col("of_ab"))
    ratio = F.col("n").cast("double") * F.col("t_a") * F.col("t_b") / (F.col("t_ab").cast("double") * F.col("n_a") * F.col("n_b"))
    mi = F.ln(ratio) / F.lit(math.log(log_base)) if log_base != math.e else F.ln(ratio)
    return rows.select("len_a", "len_b", "a", "b", "n", mi.alias("mi"), discretize.nearest(F.round(mi, 9)).alias("mi_int"))


def strings(sents: DataFrame, max_len: int = 4) -> DataFrame:
    """(len, s, n) of all strings of up to max_len + 1 symbols, punctuation too: what all static statistics are made of.

    What stands before and after a string of k symbols are the first and last symbols of strings of k + 1.
    """
    return ngrams.counts(sents, max_len + 1, drop_punct=False)


def _plain(every: DataFrame, max_len: int) -> DataFrame:
    return every.where((F.col("len") <= max_len) & ~F.col("s").rlike(PUNCT))


def _neighbours(every: DataFrame, max_len: int, of_side) -> DataFrame:
    """One row for each string without punctuation: len, s, n, and for each side (0: before, 1: after) the sums that of_side(c)
    names, over the different symbols c on that side, `n` the times it stands there."""
    symbol_ = f"{MARK}[^{MARK}]*{MARK}|(?s:.)"
    first, last = F.regexp_extract("s", f"^({symbol_})", 1), F.regexp_extract("s", f"({symbol_})\\z", 1)
    own = F.struct((F.col("len")).alias("len"), F.col("s").alias("s"), F.lit(-1).alias("side"), F.lit("").alias("c"))
    before = F.struct((F.col("len") - 1).alias("len"), F.expr("substring(s, length(first) + 1)").alias("s"), F.lit(0).alias("side"), F.col("first").alias("c"))
    after = F.struct((F.col("len") - 1).alias("len"), F.expr("substring(s, 1, length(s) - length(last))").alias("s"), F.lit(1).alias("side"), F.col("last").alias("c"))
    rows = every.withColumns({"first": first, "last": last}).select("n", F.explode(F.array(own, before, after)).alias("x")).select("n", "x.*")
    rows = rows.where((F.col("len") >= 1) & (F.col("len") <= max_len) & ~F.col("s").rlike(PUNCT))
    sums = {"n": F.sum(F.when(F.col("side") < 0, F.col("n")))}
    for side in (0, 1):
        on = F.col("side") == side
        sums[f"beside{side}"] = F.sum(F.when(on, F.col("n")).otherwise(0))
        sums |= {f"{name}{side}": F.sum(F.when(on, x).otherwise(0)).cast("long") for name, x in of_side(F.col("c")).items()}
    return rows.groupBy("len", "s").agg(*[x.alias(name) for name, x in sums.items()])


def punctuation_rate(sents: DataFrame, max_len: int = 4, punct: str = PUNCT, edge_as_punct: bool = False, every: DataFrame | None = None) -> DataFrame:
    """How often a string stands right after and right before punctuation, over its probability among those of its length."""
    rows = _neighbours(generation(strings(sents, max_len)) if every is None else every, max_len, lambda c: {"mark": F.when(c.rlike(f"^{punct}$"), F.col("n")).otherwise(0)})
    count = lambda side: F.col(f"mark{side}") + (F.col("n") - F.col(f"beside{side}") if edge_as_punct else F.lit(0))
    rows = rows.select("len", "s", "n", count(0).alias("n_after"), count(1).alias("n_before"))
    totals = F.broadcast(ngrams.totals(rows))  # a row a length
    rate = lambda c: F.col(c).cast("double") * F.col("total") / F.col("n")
    return rows.join(totals, "len").select("len", "s", "n", "n_after", "n_before", rate("n_after").alias("lpr"), rate("n_before").alias("rpr"), discretize.log_nearest(rate("n_after")).alias("lpr_int"), discretize.log_nearest(rate("n_before")).alias("rpr_int"))


def accessor_variety(sents: DataFrame, max_len: int = 4, edges: str = "ignore", approx: bool = False, every: DataFrame | None = None) -> DataFrame:
    """Distinct characters before (lav) and after (rav) each string.

    edges: ignore them, count all as one more symbol, or each as a symbol of its own.  The exact form counts strings that are
    a symbol longer, so it is mergeable and no task gathers a string's neighbours; approx uses HyperLogLog.
    """
    if approx:
        out = ngrams.occurrences(sents, max_len).groupBy("len", "s").agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("prev", 0.02).alias("lav"), F.approx_count_distinct("next", 0.02).alias("rav"))
    else:
        rows = _neighbours(strings(sents, max_len) if every is None else every, max_len, lambda c: {"kinds": F.lit(1)})
        bare = lambda side: F.col("n") - F.col(f"beside{side}")  # noqa: E731  times that it stands at that edge
        more = {"ignore": lambda side: F.lit(0), "one": lambda side: (bare(side) > 0).cast("int"), "each": bare}[edges]
        out = rows.select("len", "s", "n", *[(F.col(f"kinds{side}") + more(side)).cast("long").alias(name) for side, name in ((0, "lav"), (1, "rav"))])
    return out.select("len", "s", "n", "lav", "rav", discretize.log_nearest(F.col("lav")).alias("lav_int"), discretize.log_nearest(F.col("rav")).alias("rav_int"))


def attach(sents: DataFrame, mi: DataFrame, pr: DataFrame, av: DataFrame, max_len: int = 4, pairs: tuple[tuple[int, int], ...] = PAIRS) -> DataFrame:
    """(doc_id, sent_no, pos, attrs): the discrete attributes at each position, by joins on the strings themselves.

    At position i: mutual information over the boundaries before and after i; left rates and varieties of strings that
    start at i, right ones of strings that end at i.  This form needs no table in memory and works at any size.
    """
    keys, tables = asked(sents, max_len, pairs), values(mi, pr, av)
    found = keys.join(tables, ["table", "s"]).groupBy("doc_id", "sent_no", "pos")
    return found.agg(F.sort_array(F.collect_list(F.concat_ws("=", "name", F.col("v").cast("string")))).alias("attrs"))


def attribute_counts(sents: DataFrame, mi: DataFrame, pr: DataFrame, av: DataFrame, max_len: int = 4, pairs: tuple[tuple[int, int], ...] = PAIRS, every: DataFrame | None = None) -> DataFrame:
    """(attr, n) over all positions, as attach finds them: each place of a string asks once for each of the string's values.

    A string of a + b symbols lies once around the boundary before some position and once around that after some position;
    a string of k starts at one position and ends at one.  every: strings() of sents, if it is there already.
    """
    longest = max(max_len, *(a + b for a, b in pairs))
    grams = (ngrams.counts(sents, longest) if every is None else _plain(every, longest)).select("len", "s", F.col("n").alias("asked"))
    names = F.when(F.col("table").startswith("mi"), F.array(*[F.concat(F.lit(f"MI{x}"), F.substring("table", 3, 9)) for x in "LR"])).otherwise(F.array(F.concat("table", F.col("len").cast("string"))))
    some = F.col("table").isin(*[f"mi{a}{b}" for a, b in pairs]) | (~F.col("table").startswith("mi") & (F.col("len") <= max_len))
    found = grams.join(values(mi, pr, av).select("table", "s", "v"), "s").where(some).select(F.explode(names).alias("name"), "v", "asked")
    return found.groupBy(F.concat_ws("=", "name", F.col("v").cast("string")).alias("attr")).agg(F.sum("asked").alias("n"))


def asked(sents: DataFrame, max_len: int, pairs: tuple[tuple[int, int], ...]) -> DataFrame:
    """(doc_id, sent_no, pos, table, name, s): what each position looks up."""
    at = sents.select("doc_id", "sent_no", F.transform("chars", text.symbol).alias("chars")).select("doc_id", "sent_no", F.posexplode("chars").alias("pos", "c"), "chars")
    piece = lambda start, k: F.when((start >= 0) & (start + k <= F.size("chars")), F.array_join(F.slice("chars", start + 1, F.lit(k)), ""))
    each = []
    for a, b in pairs:
        for name, boundary in (("L", F.col("pos")), ("R", F.col("pos") + 1)):
            each.append(F.struct(F.lit(f"mi{a}{b}").alias("table"), F.lit(f"MI{name}{a}{b}").alias("name"), piece(boundary - a, a + b).alias("s")))
    for k in range(1, max_len + 1):
        for name, start in (("l", F.col("pos")), ("r", F.col("pos") - k + 1)):
            each += [F.struct(F.lit(f"{name}{what}").alias("table"), F.lit(f"{name}{what}{k}").alias("name"), piece(start, k).alias("s")) for what in ("pr", "av")]
    return at.select("doc_id", "sent_no", "pos", F.explode(F.array(*each)).alias("q")).where("q.s is not null").select("doc_id", "sent_no", "pos", "q.*")


def values(mi: DataFrame, pr: DataFrame, av: DataFrame) -> DataFrame:
    """(table, s, v, n): the discrete values of all tables, and how often the string occurs."""
    tables = mi.select(F.concat(F.lit("mi"), F.col("len_a"), F.col("len_b")).alias("table"), F.concat("a", "b").alias("s"), F.col("mi_int").alias("v"), "n")
    for side in "lr":
        tables = tables.unionByName(pr.select(F.lit(f"{side}pr").alias("table"), "s", F.col(f"{side}pr_int").alias("v"), "n"))
        tables = tables.unionByName(av.select(F.lit(f"{side}av").alias("table"), "s", F.col(f"{side}av_int").alias("v"), "n"))
    return tables.where("v is not null")

"""Dynamic statistics: the label distribution of a text context under pseudo-labels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import counting, discretize, text
from .tags import BMES, TagSet

TEMPLATES = ("basic", "bigram0", "bigram1", "window")


def contexts(symbols: str, pos: Column, edges: str = "skip") -> dict[str, Column]:
    """The context strings of each template; null where they reach over the edge (or sentinels stand for it)."""
    return _contexts(lambda o: text.symbol(F.get(symbols, pos + o)), edges)


def _contexts(own, edges: str) -> dict[str, Column]:
    at = lambda o: own(o) if edges == "skip" else F.coalesce(own(o), F.lit("\u0002" if o < 0 else "\u0003"))
    return {"basic": at(0), "bigram0": F.concat(at(0), at(1)), "bigram1": F.concat(at(-1), at(0)), "window": F.concat(at(-1), at(1))}


def positions(tagged: DataFrame, templates: tuple[str, ...] = TEMPLATES, edges: str = "skip", keep: tuple[str, ...] = (), symbols: str = "chars", tags: str = "tags") -> DataFrame:
    """A row for each position and template that has a context: keep, pos, template, ctx, label.  All templates in one scan."""
    # neighbours travel with each position, not the whole sequence
    own, none = F.col(symbols), F.array(F.lit(None).cast("string"))
    zipped = F.arrays_zip(F.col(tags).alias("label"), F.concat(none, F.slice(own, F.lit(1), F.greatest(F.size(own) - 1, F.lit(0)))).alias("before"), own.alias("c"), F.concat(F.slice(own, F.lit(2), F.size(own)), none).alias("after"))
    at = tagged.select(*keep, F.posexplode_outer(zipped).alias("pos", "x")).where("x.label is not null")
    at = at.select(*keep, "pos", "x.label", *[text.symbol(F.col(f"x.{c}")).alias(c) for c in ("before", "c", "after")])
    each = _contexts(lambda o: F.col(("before", "c", "after")[o + 1]), edges)
    rows = at.select(*keep, "pos", "label", F.explode(F.array(*[F.struct(F.lit(t).alias("template"), each[t].alias("ctx")) for t in templates])).alias("k"))
    return rows.where("k.ctx is not null").select(*keep, "pos", "k.template", "k.ctx", "label")


def context_counts(tagged: DataFrame, templates: tuple[str, ...] = TEMPLATES, tagset: TagSet = BMES, edges: str = "skip", weight: str | None = None, **names: str) -> DataFrame:
    """(template, ctx, total, counts by label id): one exchange, fixed-width buffers; additive, so batches and days merge.

    weight names an array column of label posteriors (one array of len(labels) at each position): soft counts.
    """
    if weight:
        at = tagged.select(F.posexplode(weight).alias("pos", "p"), "chars")
        each = contexts("chars", F.col("pos"), edges)
        rows = at.select("p", F.explode(F.array(*[F.struct(F.lit(t).alias("template"), each[t].alias("ctx")) for t in templates])).alias("k")).where("k.ctx is not null")
        sums = [F.sum(F.get("p", F.lit(i))) for i in range(len(tagset.labels))]
        return rows.groupBy("k.template", "k.ctx").agg(F.count(F.lit(1)).alias("total"), F.array(*sums).alias("counts"))
    rows = counting.contexts(tagged, templates, tagset.labels, edges, **names)
    return rows.groupBy("template", "ctx").agg(F.sum("total").alias("total"), F.array(*[F.sum(f"n{i}") for i in range(len(tagset.labels))]).alias("counts"))


def counted(rows: DataFrame, templates: tuple[str, ...], tagset: TagSet = BMES) -> DataFrame:
    """context_counts with edges as sentinels, of text that is counted already: (before, c, after, label, n)."""
    each = _contexts(lambda o: F.col(("before", "c", "after")[o + 1]), "sentinel")
    out = rows.select(F.explode(F.array(*[F.struct(F.lit(t).alias("template"), each[t].alias("ctx")) for t in templates])).alias("k"), "label", "n")
    sums = [F.sum(F.when(F.col("label") == label, F.col("n")).otherwise(0)) for label in tagset.labels]
    return out.groupBy("k.template", "k.ctx").agg(F.sum("n").alias("total"), F.array(*sums).alias("counts"))


def context_of(template: str) -> Column:
    """The context of a row (before, c, after) of counted text."""
    return _contexts(lambda o: F.col(("before", "c", "after")[o + 1]), "sentinel")[template]


def merge(*counts: DataFrame, labels: int = len(BMES.labels)) -> DataFrame:
    """Sum of count tables."""
    every = counts[0]
    for c in counts[1:]:
        every = every.unionByName(c)
    return every.groupBy("template", "ctx").agg(F.sum("total").alias("total"), F.array(*[F.sum(F.get("counts", F.lit(i))) for i in range(labels)]).alias("counts"))


def build(counts: DataFrame, template: str | None = None, scale: int = 10, min_count: int = 1) -> DataFrame:
    """Adds dist (probabilities by label id) and disc (integer part of scale * p)."""
    rows = counts if template is None else counts.where(F.col("template") == template)
    rows = rows.where(F.col("total") >= min_count)
    dist = F.transform("counts", lambda n: n / F.col("total"))
    disc = F.transform("counts", lambda n: discretize.scale_floor(n, F.col("total"), scale))
    return rows.select("template", "ctx", "total", "counts", dist.alias("dist"), disc.alias("disc"))


def mode_label(counts: DataFrame, tagset: TagSet = BMES) -> DataFrame:
    """The rival: the majority label of each context, ties to the smallest label id."""
    labels = F.array(*map(F.lit, tagset.labels))
    return counts.select("template", "ctx", F.get(labels, F.array_position("counts", F.array_max("counts")).cast("int") - 1).alias("label"))


def as_labels(table: DataFrame) -> DataFrame:
    """A table whose disc says the majority label alone (ties to the smallest label id): one in its place, zero elsewhere."""
    best = F.array_position("counts", F.array_max("counts")) - 1
    return table.withColumn("disc", F.transform("counts", lambda n, i: (i == best).cast("int")))


def _attributes(template: str, disc: str, tagset: TagSet) -> Column:
    labels = F.array(*map(F.lit, tagset.labels))
    return F.zip_with(labels, disc, lambda label, v: F.concat(F.col(template), F.lit("#"), label, F.lit("="), v.cast("string")))


def lookup(sents: DataFrame, table: DataFrame, templates: tuple[str, ...] = TEMPLATES, tagset: TagSet = BMES, unseen: str = "none", edges: str = "skip") -> DataFrame:
    """(doc_id, sent_no, pos, attrs): attributes template#label=value at each position, by a join on the contexts.

    unseen='backoff' gives a position whose bigram or window context is unknown the values of its own character's.  For
    training and tagging featurize.Featurizer does the same with the frequent contexts broadcast.
    """
    stub = sents.withColumn("tags", F.transform("chars", lambda c: F.lit("")))
    keys = positions(stub, templates, edges, keep=("doc_id", "sent_no")).drop("label")
    found = keys.join(table.select("template", "ctx", "disc"), ["template", "ctx"], "left" if unseen == "backoff" else "inner")
    if unseen == "backoff":
        own = table.where("template = 'basic'").select(F.col("ctx").alias("c"), F.col("disc").alias("own"))
        first = sents.select("doc_id", "sent_no", F.posexplode(F.transform("chars", text.symbol)).alias("pos", "c"))
        found = found.join(first, ["doc_id", "sent_no", "pos"]).join(own, "c", "left").withColumn("disc", F.coalesce("disc", "own")).where("disc is not null")
    attrs = _attributes("template", "disc", tagset)
    return found.groupBy("doc_id", "sent_no", "pos").agg(F.sort_array(F.flatten(F.collect_list(attrs))).alias("attrs"))


def attribute_counts(sents: DataFrame, table: DataFrame, templates: tuple[str, ...] = TEMPLATES, tagset: TagSet = BMES) -> DataFrame:
    """(attr, n) over all positions: equal contexts are counted before they are looked up, so no join key is hot."""
    stub = sents.select("chars", F.transform("chars", lambda c: F.lit("")).alias("tags"))
    keys = positions(stub, templates).groupBy("template", "ctx").agg(F.count(F.lit(1)).alias("n"))
    found = keys.join(table.select("template", "ctx", "disc"), ["template", "ctx"])
    return found.select(F.explode(_attributes("template", "disc", tagset)).alias("attr"), "n").groupBy("attr").agg(F.sum("n").alias("n"))


def save(table: DataFrame, path: str) -> None:
    table.write.mode("overwrite").partitionBy("template").parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    """What save wrote; a template's rows are one folder, which alone is read when it alone is asked for."""
    return spark.read.parquet(path).select("template", "ctx", "total", "counts", "dist", "disc")

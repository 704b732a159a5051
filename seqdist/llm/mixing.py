"""Mixing sources to target weights along a time-varying curriculum, in DataFrame operations alone.

1. Targets: sources, in code-point order with null last, have weights that repeat; all words are shared out by weight, no
   source above LIMIT times its own words, the excess reshared by weight: target = min(LIMIT * words, level * weight), with
   the level found from the sources in the order in which they reach their limit.
2. Demand: source s wants words at rate target_s * (1 + tilt_s * (2t - 1)) at training time t in [0, 1].  Its integral,
   target_s * (t + tilt_s * (t^2 - t)), is the cumulative demand; it ends at the target whatever the tilt (|tilt| <= 1).
3. Supply: the documents of a source in a fixed pseudo-random order, repeated; a copy is taken if its middle word lies
   within the target.  The position of a copy is the time at which cumulative demand reaches its first word.
4. Copies are range-sorted by position.

Words before a document within its source come from sums over slots, ranges of the pseudo-random order, and over areas of
AREA_SLOTS slots; a window sees the rows of a slot, the slots of an area, or the areas of a source (a row for SLOT_ROWS *
AREA_SLOTS documents), so no source is ever gathered in one task, however large.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import cut, partitions, read, unused

WEIGHTS = (5, 2, 1)
TILTS = (0.5, 0.0, -0.5)
LIMIT = 3
SLOT_ROWS = 500
AREA_SLOTS = 1000


def source_targets(sizes: DataFrame, weights: tuple[float, ...], tilts: tuple[float, ...], limit: float) -> DataFrame:
    """(source, source_size, weight, tilt, target) out of (source, source_size); one row a source, all in one task."""
    n, order = len(weights), Window.orderBy(F.col("source").asc_nulls_last())
    pick = lambda values: F.element_at(F.array(*map(F.lit, map(float, values))), (F.pmod(F.row_number().over(order) - 1, F.lit(n)) + 1).cast("int"))
    rows = sizes.withColumns({"weight": pick(weights), "tilt": pick([tilts[i % len(tilts)] for i in range(n)]), "cap": F.col("source_size") * float(limit)})
    by_fill = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    rows = rows.withColumns({
        "caps_before": F.coalesce(F.sum("cap").over(by_fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)),
        "weights_left": F.sum("weight").over(by_fill.rowsBetween(0, Window.unboundedFollowing)),
        "total": F.sum("source_size").over(Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)),
    })
    # the level if this source and all later ones stay below their limits; the first source for which that holds decides
    level = (F.col("total") - F.col("caps_before")) / F.col("weights_left")
    rows = rows.withColumn("level", F.when(level <= F.col("cap") / F.col("weight"), level))
    rows = rows.withColumn("level", F.max("level").over(Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    target = F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("weight"), F.col("cap")))
    return rows.select("source", "source_size", "weight", "tilt", target.alias("target"))


def demand_time(words: Column, target: Column, tilt: Column) -> Column:
    """The time in [0, 1] at which cumulative demand is `words`: the root of tilt * t^2 + (1 - tilt) * t = words / target."""
    y = F.least(F.lit(1.0), F.greatest(F.lit(0.0), words / target))
    b = 1 - tilt
    root = F.sqrt(F.greatest(F.lit(0.0), b * b + 4 * tilt * y))
    return F.when(target > 0, F.when(b + root > 0, 2 * y / (b + root)).otherwise(F.lit(0.0)))


def assign(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[float, ...] = WEIGHTS, tilts: tuple[float, ...] = TILTS, limit: int = LIMIT, seed: int = 0, row_col: str | None = None) -> DataFrame:
    """Per row: doc_id, size, source, source_size, target, positions (ascending times of the copies taken, 0 to limit of them).

    Null texts have size 0 and are taken without words: an empty copy costs nothing, so rows of size 0 get the copies their
    place in the order gives them.  Null sources form one source.  Rows that are alike are told apart by nothing but are
    all counted; equal ids follow each other.  An empty table gives an empty one.  row_col, a unique key of the rows, comes
    last in the result; with it, null ids are placed by their text, and rows of one id are ordered by text, then by key.
    """
    blank = r"[\x20\x09-\x0D]+"
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    inner = F.regexp_replace(text, f"^{blank}|{blank}$", "")
    size = F.when(inner == "", F.lit(0)).otherwise(F.size(F.split(inner, blank))).cast("long")
    keys = [F.xxhash64(text).alias("mark"), F.col(row_col).alias("row")] if row_col else []
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), size.alias("size"), *keys)
    rows = cut(rows)  # the texts are read and counted once
    rows = rows.withColumn("place", F.xxhash64(F.coalesce("doc_id", "mark") if row_col else "doc_id", F.lit(seed)))
    totals = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("rows"))
    targets = source_targets(totals.select("source", "source_size"), weights, tilts, limit)
    slots = totals.select("source", F.greatest(F.lit(1), F.ceil(F.col("rows") / SLOT_ROWS)).alias("slots"))
    known = targets.withColumnRenamed("source", "of").join(slots, F.col("of").eqNullSafe(F.col("source"))).drop("source")
    rows = rows.join(known, F.col("source").eqNullSafe(F.col("of"))).drop("of")
    rows = rows.withColumn("slot", F.floor((F.col("place").cast("double") / 2.0**64 + 0.5) * F.col("slots")))

    upto = lambda *by, order: F.sum("n").over(Window.partitionBy(*by).orderBy(order)) - F.col("n")
    sums = rows.groupBy("source", "slot").agg(F.sum("size").alias("n")).withColumn("area", F.floor(F.col("slot") / AREA_SLOTS))
    areas = sums.groupBy("source", "area").agg(F.sum("n").alias("n"))
    areas = areas.select(F.col("source").alias("in"), F.col("area").alias("in_area"), upto("source", order="area").alias("area_start"))
    sums = sums.withColumn("within", upto("source", "area", order="slot")).join(areas, F.col("source").eqNullSafe(F.col("in")) & (F.col("area") == F.col("in_area")))
    before = sums.select(F.col("source").alias("of"), F.col("slot").alias("of_slot"), (F.col("area_start") + F.col("within")).alias("slot_start"))
    rows = rows.join(before, F.col("source").eqNullSafe(F.col("of")) & (F.col("slot") == F.col("of_slot"))).drop("of", "of_slot")
    inside = Window.partitionBy("source", "slot").orderBy("place", "doc_id", "size", *(["mark", "row"] if row_col else [])).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = rows.withColumn("start", F.col("slot_start") + F.sum("size").over(inside) - F.col("size"))

    first = lambda k: F.col("start") + k * F.col("source_size")
    times = F.transform(F.sequence(F.lit(0), F.lit(limit - 1)), lambda k: F.when(first(k) + F.col("size") / 2 <= F.col("target"), demand_time(first(k).cast("double"), F.col("target"), F.col("tilt"))))
    return rows.select("doc_id", "size", "source", "source_size", "target", F.filter(times, lambda t: t.isNotNull()).alias("positions"), *([F.col("row").alias(row_col)] if row_col else []))


def mix(docs: DataFrame, *, id_col: str = "doc_id", **options) -> DataFrame:
    """docs with a row for each copy taken, all columns, range-sorted by training position.

    Rows are keyed before they are planned, so each gets its own copies, whether its id is null, repeated or neither.
    """
    row, own, at = (unused(docs, c) for c in ("_mix_row", "_mix_id", "_mix_at"))
    keyed = cut(docs.withColumn(row, F.monotonically_increasing_id()))
    plan = assign(keyed, id_col=id_col, row_col=row, **options).select(row, F.col("doc_id").alias(own), F.explode("positions").alias(at))
    return keyed.join(plan, row).repartitionByRange(partitions(docs.sparkSession), at, own, row).sortWithinPartitions(at, own, row).select(docs.columns)


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plan, range-sorted by the position of the first copy."""
    plan = assign(read(spark, sf_dir, "documents"))
    out = plan.select("doc_id", "size", "source_size", "target", (F.col("size") * F.size("positions")).alias("taken"), F.size("positions").alias("copies"), F.get("positions", F.lit(0)).alias("position"))
    return out.orderBy("position", "doc_id")

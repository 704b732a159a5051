"""Near-duplicate documents: banded MinHash candidates, sequential Bayesian pruning of their signatures, exact check.

1. A text becomes its set of 5-word shingles; texts with equal sets form one class, which is represented once.
2. BANDS x ROWS MinHashes; classes that agree on a whole band are candidates.  A pair at the threshold is missed by all
   bands with probability (1 - 0.75^5)^45 = 5e-6.
3. In each bucket all members are first paired with its most central member only (the one that shares buckets with most
   others: of a group of edited copies, the one edited least); what these links connect needs no further pairs.  Then the
   members of buckets that still hold several components are gathered by leader, and blocks of at most BLOCK of them are
   compared with each other, inside a component never; only links leave the comparison.
4. A pair's signatures are compared BATCH positions at a time; it is dropped as soon as the posterior probability (uniform
   prior) that its similarity reaches the threshold is below MISS.
5. Survivors are decided on the full shingle sets: 100 * intersection >= 75 * union.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import components
from .shared import cut, drop, give_back, list_array, map_batches, mix64, ranges, read
from .words import Rolling, slices, words

SHINGLE = 5
BANDS, ROWS = 45, 5
BATCH, MISS = 25, 1e-5
BLOCK = 400
PERCENT = 75
_random = np.random.Generator(np.random.PCG64(7))
_MULTIPLY = _random.integers(1, 2**32, (2, BANDS * ROWS), dtype=np.uint32) | np.uint32(1)
_SALT = _random.integers(1, 2**63, BANDS, dtype=np.uint64)


def shingle_sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of the texts in a row, and how many each text has.

    A text of fewer than 5 words, but some, has one shingle: the whole sequence.
    """
    w = words(column, lower=True)
    from_, grams = w.runs(SHINGLE)
    short = np.flatnonzero((w.counts > 0) & (w.counts < SHINGLE))
    text = np.concatenate([w.text[from_], short])
    grams = np.concatenate([grams, Rolling(w.hash)(w.first[short], w.first[short + 1])])
    order = np.lexsort((grams, text))
    text, grams = text[order], grams[order]
    new = np.ones(len(text), dtype=bool)
    new[1:] = (text[1:] != text[:-1]) | (grams[1:] != grams[:-1])
    return grams[new], np.bincount(text[new], minlength=len(w.first) - 1)


def class_ids(sets: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A 64-bit id of each set; equal for equal sets."""
    ends = np.cumsum(sizes)
    return Rolling(sets)(ends - sizes, ends).view(np.int64)


def signatures(sets: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """BANDS x ROWS MinHashes of each non-empty set, 16 bits of each."""
    at = (np.cumsum(sizes) - sizes)[sizes > 0]
    out = np.zeros((len(at), BANDS * ROWS), dtype=np.uint16)
    if len(at):
        x = (sets >> np.uint64(32)).astype(np.uint32)
        for i in range(BANDS * ROWS):
            y = x * _MULTIPLY[0, i]
            y ^= y >> np.uint32(15)
            y *= _MULTIPLY[1, i]
            out[:, i] = np.minimum.reduceat(y, at) % np.uint32(65521)
    return out


def band_keys(signature: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band."""
    s = signature.reshape(len(signature), BANDS, ROWS).astype(np.uint64)
    key = np.tile(_SALT, (len(signature), 1))
    for r in range(ROWS):
        key = mix64(key + s[:, :, r] * np.uint64(0x9E3779B97F4A7C15))
    return key.view(np.int64)


def least_agreements(threshold: float = PERCENT / 100, miss: float = MISS) -> list[tuple[int, int]]:
    """(positions compared, agreements needed to go on): fewer make P(similarity >= threshold) < miss.

    With a uniform prior and m of n agreements, similarity is Beta(m + 1, n - m + 1), and P(it >= t) equals
    P(Binomial(n + 1, t) <= m).
    """
    out = []
    for n in range(BATCH, BANDS * ROWS + 1, BATCH):
        below, m = 0.0, 0
        while True:
            below += math.exp(math.lgamma(n + 2) - math.lgamma(m + 1) - math.lgamma(n + 2 - m) + m * math.log(threshold) + (n + 1 - m) * math.log1p(-threshold))
            if below >= miss:
                break
            m += 1
        out.append((n, m))
    return out


def plausible(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs (a, b) that sequential comparison of their signatures doesn't rule out."""
    needed = least_agreements()
    one = pairs.join(classes.select(F.col("cls").alias("a"), F.col("sig").alias("sig_a")), "a")
    two = one.join(classes.select(F.col("cls").alias("b"), F.col("sig").alias("sig_b")), "b").select("a", "b", "sig_a", "sig_b")

    def run(batch: pa.RecordBatch) -> dict:
        x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), dtype=np.uint16).reshape(-1, BANDS * ROWS) for k in (2, 3))
        alive, agreed, before = np.arange(len(x)), np.zeros(len(x), dtype=np.int64), 0
        for n, m in needed:
            agreed = agreed + (x[alive, before:n] == y[alive, before:n]).sum(axis=1)
            on = agreed >= m
            alive, agreed, before = alive[on], agreed[on], n
        return {"a": batch.column(0).take(pa.array(alive)), "b": batch.column(1).take(pa.array(alive))}

    return map_batches(two, run, "a long, b long")


def sets_of(wanted: DataFrame, classes: DataFrame, docs: DataFrame) -> DataFrame:
    """(cls, shingles) of the classes in wanted (cls), out of docs (doc_id, text)."""
    ids = classes.select("cls", "rep").join(wanted, "cls", "left_semi").select(F.col("rep").alias("doc_id")).distinct()

    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(0)):
            found, sizes = shingle_sets(batch.column(0).slice(a, b - a))
            yield {"cls": class_ids(found, sizes), "shingles": list_array(found.view(np.int64), sizes, pa.int64())}

    # rows that share the id but not the set are in other classes and join nothing; equal rows are one
    sets = map_batches(docs.join(ids, "doc_id", "left_semi").select("text"), run, "cls long, shingles array<long>")
    # classes without any id: their rows are found by class alone, among the rows without id
    nameless = classes.where(F.col("rep").isNull()).join(wanted, "cls", "left_semi").select("cls")
    sets = sets.unionByName(map_batches(docs.where(F.col("doc_id").isNull()).select("text"), run, "cls long, shingles array<long>").join(nameless, "cls", "left_semi"))
    return cut(sets.groupBy("cls").agg(F.first("shingles").alias("shingles")))


def linked(pairs: DataFrame, classes: DataFrame, docs: DataFrame) -> DataFrame:
    """The pairs (a, b) of classes whose full sets are similar enough.  docs: (doc_id, text)."""
    left = cut(plausible(pairs, classes))
    sets = sets_of(left.select(F.col("a").alias("cls")).unionByName(left.select(F.col("b").alias("cls"))).distinct(), classes, docs)
    one = left.join(sets.select(F.col("cls").alias("b"), F.col("shingles").alias("y")), "b")
    two = one.join(sets.select(F.col("cls").alias("a"), F.col("shingles").alias("x")), "a")
    both = F.size(F.array_intersect("x", "y"))
    out = cut(two.where(100 * both >= PERCENT * (F.size("x") + F.size("y") - both)).select("a", "b"))
    drop(left, sets)
    return out


def links_between(table: pa.Table) -> list[tuple[int, int]]:
    """Links between the rows of side 0 and of side 1 (or among those of side 0, if there are no others) of other roots.

    Links that join two roots joined before are left out.
    """
    side, cls, root = (table.column(c).to_numpy() for c in ("side", "cls", "root"))
    sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), dtype=np.uint16).reshape(-1, BANDS * ROWS)
    lists = table.column("shingles").combine_chunks()
    flat, at = lists.values.to_numpy(), lists.offsets.to_numpy().astype(np.int64)
    n = np.diff(at)
    x, y = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    alone = not len(y)
    y = x if alone else y
    alive = (root[x][:, None] != root[y][None, :]) & (100 * np.minimum(n[x][:, None], n[y][None, :]) >= PERCENT * np.maximum(n[x][:, None], n[y][None, :]))
    if alone:
        alive &= np.arange(len(x))[:, None] < np.arange(len(y))[None, :]
    agreed, before = np.zeros(alive.shape, dtype=np.int16), 0
    for upto, least in least_agreements():
        if not alive.any():
            return []
        for k in range(before, upto):
            agreed += sig[x, k][:, None] == sig[y, k][None, :]
        alive &= agreed >= least
        before = upto
    out, joined = [], set()
    for i in np.flatnonzero(alive.any(axis=1)):
        others = y[alive[i]]
        own = flat[at[x[i]] : at[x[i]] + n[x[i]]]
        each = ranges(at[others], n[others])
        inside = np.isin(flat[each], own)
        both = np.add.reduceat(inside.astype(np.int64), np.cumsum(n[others]) - n[others])
        for o in others[100 * both >= PERCENT * (n[x[i]] + n[others] - both)]:
            roots = (min(root[x[i]], root[o]), max(root[x[i]], root[o]))
            if roots not in joined:
                joined.add(roots)
                out.append((int(cls[x[i]]), int(cls[o])))
    return out


def linked_in_blocks(members: DataFrame, classes: DataFrame, docs: DataFrame) -> DataFrame:
    """Links (a, b) between members (leader, cls, root) of one leader and of other roots."""
    sizes = members.groupBy("leader").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    sets = sets_of(members.select("cls").distinct(), classes, docs)
    full = members.join(classes.select("cls", "sig"), "cls").join(sets, "cls")
    placed = full.join(sizes, "leader").withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
    left = F.transform(F.sequence("block", F.col("blocks") - 1), lambda j: F.struct(F.col("block").alias("i"), j.alias("j"), F.lit(0).alias("side")))
    right = F.transform(F.sequence(F.lit(0), F.col("block")), lambda i: F.struct(i.alias("i"), F.col("block").alias("j"), F.lit(1).alias("side")))
    right = F.filter(right, lambda t: t["i"] < t["j"])
    spread = placed.select("leader", "cls", "root", "sig", "shingles", F.inline(F.concat(left, right)))

    def run(table: pa.Table) -> pa.Table:
        found = links_between(table)
        give_back()
        return pa.table({"a": pa.array([min(p) for p in found], pa.int64()), "b": pa.array([max(p) for p in found], pa.int64())})

    # dealt by block: without this, rows that were joined by leader stay together, and one leader's blocks run one after the other
    out = cut(spread.repartition("leader", "i", "j").groupBy("leader", "i", "j").applyInArrow(run, "a long, b long").distinct())
    drop(sets)
    return out


def groups(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row; with row_col, a unique key of the rows, also (cls, key).

    Texts that are null or have no word have the empty set and are linked with nothing.  Repeated rows have equal results;
    rows that share a doc_id but not the text are each looked at by their own text.  Null ids stay null and never name a
    component that has another id.  Of a component the rows of its smallest id are kept, and of several classes under that
    id (or under none, where no row has one) the smallest.
    """
    keys = [row_col] if row_col else []
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *keys)

    def run(batch: pa.RecordBatch):
        for a, b in slices(batch.column(1)):
            found, sizes = shingle_sets(batch.column(1).slice(a, b - a))
            sig = iter(signatures(found, sizes))
            yield {"doc_id": batch.column(0).slice(a, b - a), "n_shingles": sizes, "cls": class_ids(found, sizes), "sig": [next(sig).tobytes() if n else None for n in sizes.tolist()]} | {k: batch.column(2).slice(a, b - a) for k in keys}

    signed = cut(map_batches(texts, run, "doc_id long, n_shingles long, cls long, sig binary" + "".join(f", {k} long" for k in keys)))
    texts = texts.select("doc_id", "text")
    rows = cut(signed.drop("sig"))
    classes = cut(signed.where("n_shingles > 0").groupBy("cls").agg(F.min("doc_id").alias("rep"), F.first("sig").alias("sig")))
    drop(signed)

    def banded(batch: pa.RecordBatch) -> dict:
        sig = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype=np.uint16).reshape(-1, BANDS * ROWS)
        return {"cls": batch.column(0), "keys": list_array(band_keys(sig).ravel(), np.full(len(sig), BANDS), pa.int64())}

    bands = map_batches(classes.select("cls", "sig"), banded, "cls long, keys array<long>").select("cls", F.explode("keys").alias("key"))
    buckets = bands.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = cut(bands.join(buckets, "key"))
    degrees = cut(shared.groupBy("cls").agg(F.sum("size").alias("degree")))
    leaders = shared.join(degrees, "cls").groupBy("key").agg(F.max(F.struct("degree", "cls"))["cls"].alias("leader"))
    members = cut(shared.join(leaders, "key").select("key", "leader", "cls"))
    drop(shared, degrees)
    stars = cut(members.where("cls <> leader").select(F.least("cls", "leader").alias("a"), F.greatest("cls", "leader").alias("b")).distinct())
    links = linked(stars, classes, texts)
    roots = components(links)

    placed = cut(members.join(roots.withColumnRenamed("node", "cls"), "cls", "left").select("key", "leader", "cls", F.coalesce("root", "cls").alias("root")))
    several = placed.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("key")
    mixed = cut(placed.join(several, "key", "left_semi").select("leader", "cls", "root").distinct())
    drop(members, stars, placed)
    more = linked_in_blocks(mixed, classes, texts)
    if not more.isEmpty():
        drop(roots)
        roots = components(links.unionByName(more))

    # a class stands under each id that its rows have; its place in a component is that of its smallest
    known = cut(classes.select("cls", "rep").join(roots.withColumnRenamed("node", "cls"), "cls", "left").select("cls", "rep", F.coalesce("root", "cls").alias("root")))
    drop(classes, links, mixed, more, roots)
    first = F.min(F.struct(F.col("rep").isNull().alias("nameless"), "rep", "cls"))
    named = known.join(known.groupBy("root").agg(first.alias("first")), "root").select("cls", F.col("first.rep").alias("component_id"), F.col("first.cls").alias("component_cls"))
    component = F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    kept = (F.col("n_shingles") == 0) | (component.eqNullSafe(F.col("doc_id")) & (F.col("cls") == F.col("component_cls")))
    extra = ["cls", *keys] if keys else []
    return rows.join(named, "cls", "left").select("doc_id", "n_shingles", component.alias("component_id"), kept.alias("kept"), *extra)


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return groups(read(spark, sf_dir, "documents"))


SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= {SHINGLE} THEN list_transform(range(1, len(ws) - {SHINGLE - 2}), lambda i: array_to_string(ws[i : i + {SHINGLE - 1}], ' '))
  WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS g FROM w),
n AS (SELECT doc_id, count(g) AS n FROM documents LEFT JOIN s USING (doc_id) GROUP BY doc_id),
both_ AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM s x JOIN s y USING (g) WHERE x.doc_id <> y.doc_id GROUP BY ALL),
link AS (SELECT a, b FROM both_ JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * i >= {PERCENT} * (na.n + nb.n - i)),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT reach.a, link.b FROM reach JOIN link ON reach.b = link.a)
SELECT n.doc_id, n.n AS n_shingles, min(b) AS component_id, n.doc_id = min(b) AS kept FROM n JOIN reach ON reach.a = n.doc_id GROUP BY n.doc_id, n.n
"""

"""Attributes of positions as hashed integers, made by array operations on whole Arrow batches.

The same attributes as templates.baseline, ssf.attach and dsf.lookup.  A statistics table of at most MOST_ROWS rows is
broadcast as sorted keys.  Of a larger one the most frequent rows are, so that no hot string is ever a join key; the rest
is joined to the positions by Spark, and both ways give the same attributes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import dsf as _dsf
from . import ssf as _ssf
from . import text
from .dsf import TEMPLATES
from .session import generation
from .ssf import PAIRS

#: Rows of a statistics table that may be collected and broadcast.
MOST_ROWS = 5_000_000
#: What a context is made of.
OFFSETS = {"basic": [0], "bigram0": [0, 1], "bigram1": [-1, 0], "window": [-1, 1]}
_EDGE_BEFORE, _EDGE_AFTER = 2, 3
_PRIME = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    x = np.asarray(x).astype(np.uint64)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def string_key(parts: list[np.ndarray]) -> np.ndarray:
    """A 64-bit key of strings given as one array of codes for each character."""
    h = np.full(len(parts[0]), len(parts), dtype=np.uint64)
    for p in parts:
        h = mix(h * _PRIME + p.astype(np.uint64))
    return h


def symbol_codes(symbols: list[str]) -> np.ndarray:
    """Code of each symbol: its code point, or a hash if it is longer than a character."""
    out = np.fromiter((ord(s) if len(s) == 1 else -1 for s in symbols), dtype=np.int64, count=len(symbols))
    for i in np.flatnonzero(out < 0).tolist():
        h = 1469598103934665603
        for b in symbols[i].encode():
            h = (h ^ b) * 1099511628211 % (1 << 62)
        out[i] = h | 1 << 32
    return out


def codes_of(lists: pa.ListArray) -> np.ndarray:
    """symbol_codes of all elements; each different one is looked at once."""
    coded = pa.compute.dictionary_encode(lists.flatten())
    return symbol_codes(coded.dictionary.to_pylist())[coded.indices.to_numpy(zero_copy_only=False)] if len(coded) else np.zeros(0, dtype=np.int64)


def lengths_of(lists: pa.ListArray) -> np.ndarray:
    return np.asarray(pa.compute.fill_null(pa.compute.list_value_length(lists), 0), dtype=np.int64)


class Sequence:
    """Codes of the symbols of many sequences in a row, with shifted views that know the edges."""

    def __init__(self, codes: np.ndarray, lengths: np.ndarray):
        self.codes, self.lengths, self.n = codes, lengths, len(codes)
        ends = np.cumsum(lengths)
        self.left = np.arange(self.n) - np.repeat(ends - lengths, lengths)  # symbols before in the sequence
        self.right = np.repeat(lengths, lengths) - 1 - self.left

    def windows(self, lo: int, hi: int) -> tuple[View, np.ndarray]:
        """One position for each different sight of offsets lo..hi (their symbols, and where the sequence ends), and which of
        these stands for each position.  Hashes of 64 bits tell sights apart."""
        near = np.minimum(self.left, max(0, -lo)) * (max(0, hi) + 1) + np.minimum(self.right, max(0, hi))
        rows, which = first_of(string_key([near, *[self.at(o) for o in range(lo, hi + 1)]]))
        return View(self, rows), which

    def at(self, o: int) -> np.ndarray:
        out = np.full(self.n, _EDGE_BEFORE if o < 0 else _EDGE_AFTER, dtype=np.int64)
        ok = self.inside(o, o)
        out[ok] = self.codes[np.flatnonzero(ok) + o]
        return out

    def inside(self, lo: int, hi: int) -> np.ndarray:
        """Whether offsets lo..hi lie in the sequence."""
        return (self.left >= -lo) & (self.right >= hi)


class View:
    """Some positions of a Sequence, with what these see around them."""

    def __init__(self, seq: Sequence, rows: np.ndarray):
        self.seq, self.rows, self.n, self.left, self.right = seq, rows, len(rows), seq.left[rows], seq.right[rows]

    def at(self, o: int) -> np.ndarray:
        out = np.full(self.n, _EDGE_BEFORE if o < 0 else _EDGE_AFTER, dtype=np.int64)
        ok = self.inside(o, o)
        out[ok] = self.seq.codes[self.rows[ok] + o]
        return out

    def inside(self, lo: int, hi: int) -> np.ndarray:
        return (self.left >= -lo) & (self.right >= hi)


def side_of(first: int, last: int) -> int:
    """0 for offsets up to the position itself, 1 for those from it on, 2 for those that reach over it."""
    return 0 if last <= 0 else 1 if first >= 0 else 2


def first_of(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first row of each different key, in order of appearance, and the number of each row's key."""
    which = pd.factorize(keys)[0]
    rows = np.zeros(int(which.max()) + 1 if len(which) else 0, dtype=np.int64)
    rows[which[::-1]] = np.arange(len(which) - 1, -1, -1)
    return rows, which.astype(np.int32)


@dataclass
class Lookup:
    """Sorted keys and small integers of each."""

    keys: np.ndarray
    values: np.ndarray

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(found, row)"""
        if not len(self.keys):
            return np.zeros(len(keys), dtype=bool), np.zeros(len(keys), dtype=np.int64)
        row = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return self.keys[row] == keys, row


def _keys_of(strings: list[str]) -> np.ndarray:
    """Keys of context strings, symbol by symbol (symbols longer than a character stand between marks)."""
    out = np.zeros(len(strings), dtype=np.uint64)
    by_length: dict[int, list[int]] = {}
    for i, s in enumerate(strings):
        by_length.setdefault(-len(text.symbols_of(s)) if text.MARK in s else len(s), []).append(i)
    for k, rows in by_length.items():
        if k > 0:
            codes = np.array([strings[i] for i in rows], dtype=f"U{k}").view(np.uint32).reshape(-1, k).astype(np.int64)
        else:
            codes = symbol_codes([c for i in rows for c in text.symbols_of(strings[i])]).reshape(len(rows), -k)
        out[rows] = string_key([codes[:, j] for j in range(codes.shape[1])])
    return out


def _sorted(keys: np.ndarray, values: np.ndarray) -> Lookup:
    order = np.argsort(keys, kind="stable")
    return Lookup(keys[order], values[order])


def _keyed(found: pa.Table, name: str, string: str, wanted: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Of each row, the place of its name among the wanted ones (-1 for others) and the key of its string; Python's own strings are made for a few rows at a time."""
    each = [(pa.compute.index_in(b.column(name), value_set=pa.array(wanted, pa.string())).fill_null(-1).to_numpy(zero_copy_only=False), _keys_of(b.column(string).to_pylist())) for b in found.select([name, string]).to_batches(max_chunksize=1 << 16)]
    return np.concatenate([np.zeros(0, dtype=np.int32), *[x for x, _ in each]]), np.concatenate([np.zeros(0, dtype=np.uint64), *[x for _, x in each]])


def hot_and_cold(table: DataFrame, count: str, most: int | None = None) -> tuple[pa.Table, DataFrame | None]:
    """The most frequent rows as Arrow, at most `most` of them, and the others (None if there are none).

    The cut is a power of two of the count, so that a row a power is all that has to be looked at; rows of one count are
    never parted.
    """
    most = MOST_ROWS if most is None else most
    if not hasattr(table, "_generation"):
        table = generation(table)  # read several times
    if len(table.select(F.lit(1)).limit(most + 1).take(most + 1)) <= most:
        return table.toArrow(), None
    power = F.floor(F.log2(F.greatest(F.col(count), F.lit(1)).cast("double")) + 1e-9).cast("int")
    left, least = most, 64
    for p, n in sorted(((r[0], r[1]) for r in table.groupBy(power.alias("p")).count().collect()), reverse=True):
        if n > left:
            break
        left, least = left - n, p
    return table.where(power >= least).toArrow(), generation(table.where(power < least))


def dsf_lookup(table: DataFrame, templates: tuple[str, ...] = TEMPLATES, most: int | None = None) -> tuple[dict[str, Lookup], DataFrame | None]:
    """template -> discretized distributions by context; and the rows that are too many to broadcast, or None."""
    found, cold = hot_and_cold(table.where(F.col("template").isin(*templates)).select("template", "ctx", F.col("disc").cast("array<int>").alias("disc"), F.col("total").cast("long").alias("total")), "total", most)
    out, (names, keys) = {}, _keyed(found, "template", "ctx", list(templates))
    disc = found.column("disc").combine_chunks()
    flat = disc.flatten().to_numpy(zero_copy_only=False).reshape(len(names), -1) if len(names) else np.zeros((0, 1), dtype=np.int64)
    for i, t in enumerate(templates):
        mine = np.flatnonzero(names == i)
        out[t] = _sorted(keys[mine], flat[mine].astype(np.int64))
    return out, cold


def ssf_lookup(mi: DataFrame, pr: DataFrame, av: DataFrame, most: int | None = None) -> tuple[dict[str, Lookup], DataFrame | None]:
    """Table name (mi11, lpr, rav, ...) -> integers by string; and the rows (table, s, v, n) that are too many, or None."""
    found, cold = hot_and_cold(_ssf.values(mi, pr, av), "n", most)
    tables = [f"mi{a}{b}" for a, b in PAIRS] + ["lpr", "rpr", "lav", "rav"]
    (names, keys), values, out = _keyed(found, "table", "s", tables), found.column("v").to_numpy(), {}
    for i, name in enumerate(tables):
        mine = np.flatnonzero(names == i)
        out[name] = _sorted(keys[mine], values[mine].astype(np.int64))
    return out, cold


@dataclass
class Featurizer:
    """Which attributes a tagger sees.  The cold tables are Spark's; all else travels to the tasks."""

    bits: int = 18
    base: bool = True
    ssf: dict[str, Lookup] = field(default_factory=dict)
    dsf: dict[str, Lookup] = field(default_factory=dict)
    thresholds: tuple[float, ...] = ()  # of scale-free shares, instead of integers (the rival discretization)
    scale: int = 10
    families: tuple[str, ...] = ("unigram", "bigram", "redup1", "redup2")
    max_len: int = 4
    reach: tuple[int, int] = (-3, 3)  # offsets a view may see, for two-view co-training
    edges: str = "skip"  # or 'sentinel': contexts that reach over the edge are looked up with marks for it
    unseen: str = "none"  # or 'backoff': an unknown bigram or window has the values of the character itself
    cold_ssf: DataFrame | None = None
    cold_dsf: DataFrame | None = None

    def __getstate__(self):
        return self.__dict__ | {"cold_ssf": None, "cold_dsf": None}

    @property
    def joined(self) -> bool:
        return self.cold_ssf is not None or self.cold_dsf is not None

    def columns(self, seq: Sequence | View, joined: dict[str, tuple[np.ndarray, np.ndarray]] | None = None, side: int | None = None, spans: list[tuple[int, int]] | None = None, place=side_of) -> list[np.ndarray]:
        """One array of attribute hashes for each attribute; 0 where a position doesn't have it.

        joined: name of a static attribute or template -> (positions, values), found by Spark in the cold tables.
        side: the attributes of this side alone (side_of, or another place of theirs); spans: gets the offsets that each attribute of any side looks at.
        """
        out: list[np.ndarray] = []
        joined = joined or {}
        lo, hi = self.reach

        def wanted(first: int, last: int, n: int = 1) -> bool:
            if spans is not None:
                spans.extend([(min(first, 0), max(last, 0))] * n)
            return side is None or side == place(first, last)

        def put(name: str, parts: list[np.ndarray], ok: np.ndarray | None = None) -> None:
            salt = int.from_bytes(name.encode()[-8:].rjust(8, b"\0"), "big")
            h = string_key([np.full(seq.n, salt % (1 << 62)), *parts]) | np.uint64(1)
            out.append(h if ok is None else np.where(ok, h, np.uint64(0)))

        if self.base:
            at = {o: seq.at(o) for o in range(-3, 4)}
            if "unigram" in self.families:
                for o in range(max(-2, lo), min(2, hi) + 1):
                    if wanted(o, o):
                        put(f"U{o}", [at[o]])
            if "bigram" in self.families:
                for o in range(max(-2, lo), min(1, hi - 1) + 1):
                    if wanted(o, o + 1):
                        put(f"Bi{o}", [at[o], at[o + 1]])
            if "redup1" in self.families:
                for o in range(max(-1, lo), min(1, hi - 1) + 1):
                    if wanted(o, o + 1):
                        put(f"R1{o}", [((at[o] == at[o + 1]) & seq.inside(o, o + 1)).astype(np.int64)])
            if "redup2" in self.families:
                for o in range(max(-3, lo), min(1, hi - 2) + 1):
                    if wanted(o, o + 2):
                        put(f"R2{o}", [((at[o] == at[o + 2]) & seq.inside(o, o + 2)).astype(np.int64)])
        strings: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}

        def string(start: int, k: int) -> tuple[np.ndarray, np.ndarray]:
            if (start, k) not in strings:
                strings[start, k] = seq.inside(min(start, 0), max(start + k - 1, 0)), string_key([seq.at(start + j) for j in range(k)])
            return strings[start, k]

        def look(table: str, name: str, start: int, k: int) -> None:
            if table in self.ssf and wanted(start, start + k - 1):
                ok, key = string(start, k)
                found, row = self.ssf[table].find(key)
                value, ok = (self.ssf[table].values[row] if len(self.ssf[table].values) else row).copy(), ok & found
                if name in joined:
                    where, v = joined[name]
                    ok[where], value[where] = True, v[:, 0]
                put(name, [value + 1000], ok)

        for a, b in PAIRS:
            look(f"mi{a}{b}", f"MIL{a}{b}", -a, a + b)
            look(f"mi{a}{b}", f"MIR{a}{b}", 1 - a, a + b)
        for k in range(1, self.max_len + 1):
            for what in ("pr", "av"):
                look(f"l{what}", f"l{what}{k}", 0, k)
                look(f"r{what}", f"r{what}{k}", 1 - k, k)
        where = OFFSETS
        own: tuple[np.ndarray, np.ndarray] | None = None
        for t, table in sorted(self.dsf.items(), key=lambda x: x[0] != "basic"):
            if not len(table.keys) and t not in joined:
                continue
            labels = table.values.shape[1] if len(table.keys) else joined[t][1].shape[1]
            cuts = self.thresholds or (None,)
            mine = wanted(where[t][0], where[t][-1], labels * len(cuts))
            if not mine and (t != "basic" or self.unseen != "backoff"):
                continue
            found, row = table.find(string_key([seq.at(o) for o in where[t]]))
            ok = found if self.edges == "sentinel" else found & seq.inside(min(where[t] + [0]), max(where[t] + [0]))
            values = table.values[row].copy() if len(table.keys) else np.zeros((seq.n, labels), dtype=np.int64)
            if t in joined:
                ok[joined[t][0]], values[joined[t][0]] = True, joined[t][1]
            if self.unseen == "backoff":
                if own is not None:
                    values, ok = np.where(ok[:, None], values, own[1]), ok | own[0]
                elif t == "basic":
                    own = ok, values
            for label in range(labels if mine else 0):
                for j, cut in enumerate(cuts):
                    if cut is None:
                        put(f"{t[-4:]}{t[0]}{label}", [values[:, label]], ok)
                    else:
                        put(f"{t[-4:]}{t[0]}{label}t{j}", [(values[:, label] >= cut * self.scale).astype(np.int64)], ok)
        return out

    def _buckets(self, columns: list[np.ndarray], n: int) -> np.ndarray:
        out = np.zeros((n, max(1, len(columns))), dtype=np.int32)
        for j, h in enumerate(columns):  # one at a time: 64-bit copies of all would be many times the result
            out[:, j] = np.where(h > 0, np.maximum(1, (mix(h) >> np.uint64(64 - self.bits)).astype(np.int64)), 0)
        return out

    def parts(self, seq: Sequence, joined: dict[str, tuple[np.ndarray, np.ndarray]] | None = None) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """The attributes in parts (which row each position has, rows of bucket numbers, columns of ids): what lies before a
        position, what lies after it, what reaches over it.  A part has one row for each different sight of its offsets, so
        tables are looked up, and weights added up, once for each; what was joined to positions is one part without sharing.
        """
        if joined:
            h = self._buckets(self.columns(seq, joined), seq.n)
            return [(np.arange(seq.n, dtype=np.int32), h, np.arange(h.shape[1]))]
        spans: list[tuple[int, int]] = []
        self.columns(Sequence(np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)), spans=spans)
        sides, out = np.array([side_of(*x) for x in spans], dtype=np.int64), []
        for side in range(3):
            own = np.flatnonzero(sides == side)
            if len(own):
                view, which = seq.windows(min(spans[i][0] for i in own), max(spans[i][1] for i in own))
                out.append((which, self._buckets(self.columns(view, side=side), view.n), own))
        return out or [(np.zeros(seq.n, dtype=np.int32), np.zeros((1, 1), dtype=np.int32), np.zeros(1, dtype=np.int64))]

    def ids(self, seq: Sequence, joined: dict[str, tuple[np.ndarray, np.ndarray]] | None = None) -> np.ndarray:
        """(positions, attributes) of bucket numbers; bucket 0 stands for 'none' and has no weight."""
        parts = self.parts(seq, joined)
        out = np.empty((seq.n, sum(len(own) for _, _, own in parts)), dtype=np.int32)
        for which, rows, own in parts:
            out[:, own] = rows[which]
        return out

    def attach(self, sents: DataFrame) -> DataFrame:
        """sents with found, what Spark finds in the cold tables for its positions: array of (pos, name, values); null without any.

        Sentences are told apart by (doc_id, sent_no).  Keys are counted as rare by hot_and_cold, so no join key is hot.
        """
        rows = []
        if self.cold_ssf is not None:
            asked = _ssf.asked(sents, self.max_len, PAIRS)
            rows.append(asked.join(self.cold_ssf.select("table", "s", "v"), ["table", "s"]).select("doc_id", "sent_no", "pos", "name", F.array(F.col("v").cast("int")).alias("v")))
        if self.cold_dsf is not None:
            stub = sents.select("doc_id", "sent_no", "chars", F.transform("chars", lambda c: F.lit("")).alias("tags"))
            keys = _dsf.positions(stub, tuple(self.dsf), self.edges, keep=("doc_id", "sent_no"))
            rows.append(keys.join(self.cold_dsf.select("template", "ctx", "disc"), ["template", "ctx"]).select("doc_id", "sent_no", "pos", F.col("template").alias("name"), F.col("disc").alias("v")))
        every = rows[0] if len(rows) == 1 else rows[0].unionByName(rows[1])
        found = every.groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("pos", "name", "v")).alias("found"))
        return sents.join(found, ["doc_id", "sent_no"], "left")

    def with_ids(self, sents: DataFrame) -> DataFrame:
        """sents with ids, the attributes of all positions one after the other (an array of size(chars) * width)."""
        keep = sents.columns
        source = self.attach(sents) if self.joined else sents
        context, own, place = sents.sparkSession.sparkContext, self, keep.index("chars")
        shared = context.broadcast(self)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids, _, lengths = batch_ids(batch, shared.value, place, len(keep))
                offsets = pa.array(np.concatenate([[0], np.cumsum(lengths * ids.shape[1])]).astype(np.int32))
                yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.ListArray.from_arrays(offsets, pa.array(ids.ravel()))], names=[*keep, "ids"])

        columns = [*keep, "found"] if own.joined else keep
        schema = T.StructType([*sents.schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType()))])
        return source.select(columns).mapInArrow(run, schema)


def batch_sequence(batch: pa.RecordBatch, column: int = 0, extra: int | None = None) -> tuple[Sequence, dict[str, tuple[np.ndarray, np.ndarray]]]:
    """The sequences of a batch, and what was joined to their positions; column holds the symbols, extra what attach found."""
    lists = batch.column(column)
    lengths = np.asarray(pa.compute.fill_null(pa.compute.list_value_length(lists), 0), dtype=np.int64)
    first, joined = np.cumsum(lengths) - lengths, {}
    if extra is not None and extra < batch.num_columns:
        found = batch.column(extra)
        sizes = np.asarray(pa.compute.fill_null(pa.compute.list_value_length(found), 0), dtype=np.int64)
        rows = found.flatten()
        at = rows.field("pos").to_numpy(zero_copy_only=False).astype(np.int64) + np.repeat(first, sizes)
        names, values = np.array(rows.field("name").to_pylist(), dtype=object), rows.field("v")
        flat, starts = values.flatten().to_numpy(zero_copy_only=False), np.cumsum(pa.compute.list_value_length(values).to_numpy(zero_copy_only=False).astype(np.int64))
        for name in set(names):
            mine = np.flatnonzero(names == name)
            width = int(starts[mine[0]] - (starts[mine[0] - 1] if mine[0] else 0))
            joined[name] = at[mine], flat[(starts[mine] - width)[:, None] + np.arange(width)].astype(np.int64)
    return Sequence(codes_of(lists), lengths), joined


def batch_ids(batch: pa.RecordBatch, featurizer: Featurizer, column: int = 0, extra: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Attribute buckets of all positions, first position and length of each sequence."""
    seq, joined = batch_sequence(batch, column, extra)
    return featurizer.ids(seq, joined), np.cumsum(seq.lengths) - seq.lengths, seq.lengths


def found_by_template(sents: DataFrame, lookups: dict[str, Lookup]) -> DataFrame:
    """(template, n): positions whose context is in the lookups."""
    shared = sents.sparkSession.sparkContext.broadcast(Featurizer(base=False, dsf=lookups))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        totals = dict.fromkeys(own.dsf, 0)
        for batch in batches:
            lists = batch.column(0)
            seq = Sequence(codes_of(lists), np.asarray(pa.compute.fill_null(pa.compute.list_value_length(lists), 0), dtype=np.int64))
            for t in totals:
                one = replace(own, dsf={t: own.dsf[t]}).columns(seq)
                totals[t] += int((one[0] > 0).sum()) if one else 0
        yield pa.RecordBatch.from_arrays([pa.array(list(totals)), pa.array(list(totals.values()), pa.int64())], names=["template", "n"])

    return sents.select("chars").mapInArrow(run, "template string, n long").groupBy("template").agg(F.sum("n").alias("n"))

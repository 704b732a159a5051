"""Counts of symbols, contexts and n-grams by array operations on Arrow batches.

A task turns its symbols into small integers, counts some million positions at a time, and gives a row for each different
thing, which Spark then adds up.  No position becomes a row, and none carries its sequence along: a sequence of n symbols
costs n, where exploding it beside its own array costs n * n.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame

from .text import MARK

#: Positions that are counted at a time.
POSITIONS = 1 << 20


def parts(batches: Iterator[pa.RecordBatch], most: int = POSITIONS) -> Iterator[list[pa.ListArray]]:
    """The columns, all of them lists, of as many rows as have about `most` elements in the first."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        held.append(batch)
        size += len(batch.column(0).flatten())
        if size >= most:
            yield [pa.concat_arrays([b.column(i) for b in held]) for i in range(held[0].num_columns)]
            held, size = [], 0
    if held:
        yield [pa.concat_arrays([b.column(i) for b in held]) for i in range(held[0].num_columns)]


def sizes(lists: pa.ListArray) -> np.ndarray:
    return np.asarray(pa.compute.fill_null(pa.compute.list_value_length(lists), 0), dtype=np.int64)


def numbered(lists: pa.ListArray) -> tuple[np.ndarray, list[str]]:
    """The number of each element, and the string of each number."""
    coded = pa.compute.dictionary_encode(lists.flatten(), null_encoding="encode")
    return coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary.to_pylist()


def marked(symbols: list[str]) -> np.ndarray:
    """Symbols as they stand in strings of several (text.symbol)."""
    return np.array([None if s is None else f"{MARK}{s}{MARK}" if len(s) > 1 else s for s in symbols], dtype=object)


def places(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols before and after each position in its sequence."""
    left = np.arange(lengths.sum()) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    return left, np.repeat(lengths, lengths) - 1 - left


def ngrams(sents: DataFrame, max_len: int) -> DataFrame:
    """(len, s, n), not added up: strings of 1..max_len symbols within a sentence."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (lists,) in parts(batches):
            codes, symbols = numbered(lists)
            names, (_, right) = marked(symbols), places(sizes(lists))
            same, wide = np.zeros(len(codes), dtype=np.int64), max(1, len(symbols))  # the number of the string of k symbols that starts at each position
            at = np.arange(len(codes))
            for k in range(1, max_len + 1):
                at = at[right[at] >= k - 1]
                ids, keys = pd.factorize(same[at] * wide + codes[at + k - 1])
                same[at] = ids
                first = np.empty(len(keys), dtype=np.int64)
                first[ids[::-1]] = at[::-1]
                strings = names[codes[first]]
                for j in range(1, k):
                    strings = strings + names[codes[first + j]]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), k, dtype=np.int32)), pa.array(strings, pa.string()), pa.array(np.bincount(ids, minlength=len(keys)), pa.int64())], names=["len", "s", "n"])

    return sents.select("chars").mapInArrow(run, "len int, s string, n long")


def contexts(tagged: DataFrame, templates: tuple[str, ...], labels: tuple[str, ...], edges: str, symbols: str = "chars", tags: str = "tags") -> DataFrame:
    """(template, ctx, total, n0, n1, ...), not added up: how often each context of dsf.contexts stands at each label."""
    where = {"basic": (0,), "bigram0": (0, 1), "bigram1": (-1, 0), "window": (-1, 1)}
    names = [f"n{i}" for i in range(len(labels))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lists, tag_lists in parts(batches):
            (codes, own), (tag, tag_names), lengths = numbered(lists), numbered(tag_lists), sizes(lists)
            strings = np.concatenate([marked(own), np.array(["\u0002", "\u0003"], dtype=object)])
            left, right = places(lengths)
            label = np.array([labels.index(t) if t in labels else len(labels) for t in tag_names] or [0])[tag]
            wide, k = len(strings), len(labels) + 1

            def at(o: int) -> np.ndarray:
                if not o:
                    return codes
                out = np.full(len(codes), wide - 2 if o < 0 else wide - 1, dtype=np.int64)
                ok = np.flatnonzero((left >= -o) if o < 0 else (right >= o))
                out[ok] = codes[ok + o]
                return out

            for t in templates:
                columns = [at(o) for o in where[t]]
                key = columns[0] if len(columns) == 1 else columns[0] * wide + columns[1]
                if edges == "skip":
                    inside = np.flatnonzero(np.logical_and.reduce([c < wide - 2 for c in columns]))
                    key, y = key[inside], label[inside]
                else:
                    y = label
                ids, keys = pd.factorize(key)
                n = np.bincount(ids * k + y, minlength=len(keys) * k).reshape(-1, k)
                text = strings[keys] if len(columns) == 1 else strings[keys // wide] + strings[keys % wide]
                yield pa.RecordBatch.from_arrays([pa.array([t] * len(keys), pa.string()), pa.array(text, pa.string()), pa.array(n.sum(axis=1), pa.int64()), *[pa.array(n[:, i], pa.int64()) for i in range(len(labels))]], names=["template", "ctx", "total", *names])

    return tagged.select(symbols, tags).mapInArrow(run, "template string, ctx string, total long, " + ", ".join(f"{n} long" for n in names))


def pairs(tagged: DataFrame) -> DataFrame:
    """(kind, label, what, n), not added up: 'emission' of label and symbol, 'step' of label and next label; '^' stands before
    the first label of a sequence and '$' after the last."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for tag_lists, lists in parts(batches):
            (tag, labels), (codes, symbols), lengths = numbered(tag_lists), numbered(lists), sizes(tag_lists)
            wide, k = max(1, len(symbols)), len(labels)
            ids, keys = pd.factorize(tag * wide + codes)
            rows = [("emission", labels[x // wide], symbols[x % wide], int(n)) for x, n in zip(keys.tolist(), np.bincount(ids, minlength=len(keys)))]
            left, right = places(lengths)
            after = np.full(len(tag), k)
            ok = np.flatnonzero(right > 0)
            after[ok] = tag[ok + 1]
            before = np.bincount(tag[left == 0], minlength=k)
            steps = np.bincount(tag * (k + 1) + after, minlength=k * (k + 1)).reshape(k, k + 1)
            rows += [("step", labels[i], [*labels, "$"][j], int(steps[i, j])) for i, j in np.argwhere(steps > 0)]
            rows += [("step", "^", labels[j], int(before[j])) for j in np.flatnonzero(before)]
            empty = int((np.asarray(pa.compute.list_value_length(tag_lists).fill_null(-1)) == 0).sum())
            rows += [("step", "^", "$", empty)] if empty else []
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.string(), pa.string(), pa.int64()))], names=["kind", "label", "what", "n"])

    return tagged.select("tags", "chars").mapInArrow(run, "kind string, label string, what string, n long")


def surroundings(sents: DataFrame) -> DataFrame:
    """(before, c, after, n): how often each symbol stands between which others; edges are \\u0002 and \\u0003 as in dsf.contexts."""
    from pyspark.sql import functions as F

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (lists,) in parts(batches):
            (codes, own), (left, right) = numbered(lists), places(sizes(lists))
            strings = np.concatenate([marked(own), np.array(["\u0002", "\u0003"], dtype=object)])
            wide = len(strings)
            before, after = np.full(len(codes), wide - 2), np.full(len(codes), wide - 1)
            at = np.flatnonzero(left > 0)
            before[at] = codes[at - 1]
            at = np.flatnonzero(right > 0)
            after[at] = codes[at + 1]
            two, pair = pd.factorize(before * wide + codes)
            ids, keys = pd.factorize(two * wide + after)
            pair = pair[keys // wide]
            yield pa.RecordBatch.from_arrays([*(pa.array(strings[x], pa.string()) for x in (pair // wide, pair % wide, keys % wide)), pa.array(np.bincount(ids, minlength=len(keys)), pa.int64())], names=["before", "c", "after", "n"])

    return sents.select("chars").mapInArrow(run, "before string, c string, after string, n long").groupBy("before", "c", "after").agg(F.sum("n").alias("n"))


def _starts(tags: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Where words start (tags.starts_of), and for each position the start of the next word if one starts there."""
    codes, names = numbered(tags)
    opens, closes = (np.array([n in of for n in names] or [False])[codes] for of in (("B", "S"), ("E", "S")))
    starts = places(sizes(tags))[0] == 0
    starts |= opens
    starts[1:] |= closes[:-1]
    at = np.flatnonzero(starts)
    ends = np.zeros(len(codes), dtype=np.int64)
    ends[at] = np.append(at[1:], len(codes)) if len(at) else at
    return starts, ends


def word_hits(tagged: DataFrame, gold: str, pred: str) -> DataFrame:
    """(n_gold, n_pred, n_hit), not added up: words of two taggings of the same sequences, and those of both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for one, two in parts(batches):
            (g, g_end), (p, p_end) = _starts(one), _starts(two)
            yield pa.RecordBatch.from_arrays([pa.array([int(x.sum())], pa.int64()) for x in (g, p, g & p & (g_end == p_end))], names=["n_gold", "n_pred", "n_hit"])

    return tagged.select(gold, pred).mapInArrow(run, "n_gold long, n_pred long, n_hit long")


def words_hit(tagged: DataFrame, gold: str, pred: str) -> DataFrame:
    """(word, n, n_hit), not added up: each word of the reference, and how often the other tagging has it too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lists, one, two in parts(batches):
            (g, g_end), (p, p_end) = _starts(one), _starts(two)
            symbols, at = lists.flatten().to_pylist(), np.flatnonzero(g)
            ids, words = pd.factorize(np.array(["".join(symbols[i:j]) for i, j in zip(at.tolist(), g_end[at].tolist())], dtype=object))
            hit = (p & (g_end == p_end))[at]
            yield pa.RecordBatch.from_arrays([pa.array(words, pa.string()), *(pa.array(np.bincount(x, minlength=len(words)), pa.int64()) for x in (ids, ids[hit]))], names=["word", "n", "n_hit"])

    return tagged.select("chars", gold, pred).mapInArrow(run, "word string, n long, n_hit long")

"""Benchmark decontamination by latent semantic retrieval.

1. Document frequencies of hashed words over the whole corpus give TF-IDF weights.
2. Passages (all of the benchmark, and all of every document, which together weigh as much as FIT_PASSAGES) form a sparse
   matrix A over the benchmark's words; a randomised SVD by subspace iteration gives DIMENSIONS right singular vectors: a
   latent vector for each word.  Up to GRAM_WORDS words, tasks sum A^T A in one pass over the documents; beyond, the
   products with A and its transpose are summed over partitions in each round.
3. Every document is cut into overlapping windows of three lengths; a window's latent vector is the sum of its words'.  Its
   cosine to each benchmark piece of about that length (norms are those of the full TF-IDF vectors), as a share of what a
   copy of the piece would reach, picks candidates.
4. A candidate is checked on the words around it: longest common subsequence with the piece, and how much of the item's
   answer, its last words, that subsequence has.  Copies pass by the first alone, paraphrases by both.

The benchmark is the query set; it is broadcast in blocks of at most BLOCK pieces, each compared with all documents.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import cut, drop, give_back, list_array, map_batches, ranges, read, small_batches
from .words import Words, slices, words

BITS = 18
DIMENSIONS, OVERSAMPLE, ROUNDS = 256, 16, 3
#: What all passages of the documents weigh together in the SVD, as so many passages of SAMPLE_WEIGHT.
FIT_PASSAGES = 500
GRAM_WORDS = 4096
#: Window lengths and the step between windows, in words.
SCALES = ((16, 8), (32, 16), (64, 32))
MIN_COSINE = 0.5
SAMPLE_WEIGHT = 0.25
#: Shares of a piece's words, in order, that make a copy; or a paraphrase, if the answer is there by half.
COPY, PARAPHRASE, ANSWER = 0.75, 0.55, 0.5
ANSWER_WORDS = 8
BLOCK = 4096
_OTHERS = np.ones(256, dtype=bool)
_OTHERS[[*range(ord("0"), ord("9") + 1), *range(ord("a"), ord("z") + 1), *range(0x80, 0x100)]] = False


def tokens(column: pa.Array) -> Words:
    """Words are runs of letters and digits, A-Z lower-cased."""
    return words(column, _OTHERS, lower=True)


def document_frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """Documents that hold each of 2^BITS buckets of words, and all documents; tasks add up before they send.  docs: (text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, n = np.zeros(1 << BITS, dtype=np.int64), 0
        for batch in batches:
            n += batch.num_rows
            for a, b in slices(batch.column(0)):
                w = tokens(batch.column(0).slice(a, b - a))
                found = np.unique(w.text << BITS | (w.hash >> np.uint64(64 - BITS)).astype(np.int64))
                df += np.bincount(found & ((1 << BITS) - 1), minlength=1 << BITS)
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(df[at], n))], names=["bucket", "n"])

    rows = docs.mapInArrow(run, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()  # at most 2^BITS + 1
    df = np.zeros((1 << BITS) + 1, dtype=np.int64)
    df[rows.column(0).to_numpy()] = rows.column(1).to_numpy()
    return df[:-1], int(df[-1])


def idf_of(df: np.ndarray, n: int) -> np.ndarray:
    return np.log((n + 1) / (df + 0.5)).clip(0.1).astype(np.float32)


def _pieces(n: int, most: int) -> list[tuple[int, int]]:
    """n words in pieces of nearly equal length, at most `most` words each."""
    k = -(-n // most)
    return [(n * i // k, n * (i + 1) // k) for i in range(k)] if n else []


def singular_vectors(passages: DataFrame, vocabulary: np.ndarray, idf: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """Right singular vectors (words x dimensions) of the passages' unit TF-IDF rows.  passages: (hashes array<long>, share double); words
    outside the vocabulary count for the norms alone."""
    k = min(dimensions + OVERSAMPLE, max(1, len(vocabulary)))
    basis = np.linalg.qr(np.random.Generator(np.random.PCG64(1)).standard_normal((len(vocabulary), k)))[0].astype(np.float32)
    context = passages.sparkSession.sparkContext

    def product(q: np.ndarray, back: bool) -> np.ndarray:
        """A^T (A q), or (A q)^T (A q) if not back: partial sums of each partition, added up in blocks of rows."""
        shared = context.broadcast((vocabulary, idf, q))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known, idf, own = shared.value
            out = np.zeros((len(known) if back else own.shape[1], own.shape[1]), dtype=np.float64)
            for batch in batches:
                for h, share in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    found, tf = np.unique(np.array(h, dtype=np.int64), return_counts=True)
                    x = tf * idf[(found.view(np.uint64) >> np.uint64(64 - BITS)).astype(np.int64)]
                    x = share * x / (np.linalg.norm(x) or 1)
                    at = np.minimum(np.searchsorted(known, found), len(known) - 1)
                    x, at = x[known[at] == found], at[known[at] == found]
                    y = x @ own[at]
                    if back:
                        out[at] += x[:, None] * y[None, :]
                    else:
                        out += np.outer(y, y)
            step = 2048
            for i in range(0, len(out), step):
                yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([out[i : i + step].astype(np.float32).tobytes()])], names=["block", "part"])

        def add(rows: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame({"block": rows["block"][:1], "part": [sum(np.frombuffer(p, dtype=np.float32).astype(np.float64) for p in rows["part"]).astype(np.float32).tobytes()]})

        found = passages.mapInArrow(run, "block long, part binary").groupBy("block").applyInPandas(add, "block long, part binary").collect()
        blocks = [np.frombuffer(r.part, dtype=np.float32).reshape(-1, q.shape[1]) for r in sorted(found, key=lambda r: r.block)]
        return np.concatenate(blocks) if blocks else np.zeros((0, q.shape[1]), dtype=np.float32)

    for _ in range(ROUNDS):
        basis = np.linalg.qr(product(basis, back=True).astype(np.float64))[0].astype(np.float32)
    values, turn = np.linalg.eigh(product(basis, back=False).astype(np.float64))
    return (basis @ turn[:, np.argsort(-values)[:dimensions]]).astype(np.float32)


def unit_rows(hashes: np.ndarray, passage: np.ndarray, n: int, vocabulary: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place, value, passage) of the words in the vocabulary, one entry an occurrence; the entries of a word in one of the n passages add up to
    its value in the passage's unit TF-IDF row.  Norms are over all words; words of one bucket count as one."""
    bucket = (hashes >> np.uint64(64 - BITS)).astype(np.int64)
    key = np.sort(passage << BITS | bucket)
    edge = np.flatnonzero(np.concatenate([np.ones(min(1, len(key)), dtype=bool), key[1:] != key[:-1]]))
    distinct = key[edge]
    x = np.diff(np.append(edge, len(key))) * idf[distinct & ((1 << BITS) - 1)]
    norm = np.sqrt(np.bincount(distinct >> BITS, weights=x.astype(np.float64) ** 2, minlength=n))
    may = np.zeros(1 << BITS, dtype=bool)
    may[(vocabulary.view(np.uint64) >> np.uint64(64 - BITS)).astype(np.int64)] = True
    some = np.flatnonzero(may[bucket])
    own = hashes[some].view(np.int64)
    place = np.minimum(np.searchsorted(vocabulary, own), len(vocabulary) - 1)
    hit = vocabulary[place] == own
    some, place = some[hit], place[hit]
    return place, idf[bucket[some]] / np.maximum(norm[passage[some]], 1e-30), passage[some]


def add_products(out: np.ndarray, width: int, place: np.ndarray, value: np.ndarray, passage: np.ndarray, both: bool = False) -> None:
    """Adds the products of all pairs of entries of a passage to out (flat, width x width): half of A^T A, whose transpose is the
    other half; or all of it."""
    np.add.at(out, place * (width + 1), (value * value * (1 if both else 0.5)).astype(out.dtype))
    for lag in range(1, len(place)):
        i = np.flatnonzero(passage[lag:] == passage[:-lag])
        if not len(i):
            break
        product = (value[i] * value[i + lag]).astype(out.dtype)
        np.add.at(out, place[i] * width + place[i + lag], product)
        if both:
            np.add.at(out, place[i + lag] * width + place[i], product)


def windows_of(w: Words, length: int) -> tuple[np.ndarray, int]:
    """The passage each word is in, passages being `length` words one after the other in each text; and how many there are."""
    per = -(-w.counts // length)
    inside = np.arange(len(w.hash)) - np.repeat(w.first[:-1], w.counts)
    return np.repeat(np.cumsum(per) - per, w.counts) + inside // length, int(per.sum())


def corpus_products(texts: DataFrame, vocabulary: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    """A^T A of all passages of the texts (text), its rows in the order of how common words are (so that what is added to most
    lies together); the row of each word of the vocabulary; and how many passages there are.  A task adds up what it reads, so there are as many
    tasks as cores and not more; a vocabulary's square is what each of them sends."""
    width, length, context = len(vocabulary), SCALES[1][0], texts.sparkSession.sparkContext
    rank = np.empty(width, dtype=np.int64)
    rank[np.argsort(idf[(vocabulary.view(np.uint64) >> np.uint64(64 - BITS)).astype(np.int64)], kind="stable")] = np.arange(width)
    shared = context.broadcast((vocabulary, idf, rank))
    step = max(1, (1 << 21) // width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, weight, row = shared.value
        out, n = np.zeros(width * width, dtype=np.float64), 0
        for batch in batches:
            for a, b in slices(batch.column(0)):
                w = tokens(batch.column(0).slice(a, b - a))
                passage, more = windows_of(w, length)
                place, value, passage = unit_rows(w.hash, passage, more, known, weight)
                add_products(out, width, row[place], value, passage)
                n += more
        out = out.reshape(width, width)
        for i in range(0, width if n else 0, step):
            part = (out[i : i + step, i:] + out[i:, i : i + step].T).astype(np.float32)
            yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([n]), pa.array([part.tobytes()])], names=["block", "n", "part"])
        del out
        give_back()

    def add(rows: pd.DataFrame) -> pd.DataFrame:
        total = np.frombuffer(rows["part"].iloc[0], dtype=np.float32).astype(np.float64)
        for p in rows["part"].iloc[1:]:
            total += np.frombuffer(p, dtype=np.float32)
        return pd.DataFrame({"block": rows["block"][:1], "n": [rows["n"].sum()], "part": [total.astype(np.float32).tobytes()]})

    schema = "block long, n long, part binary"
    sums = texts.coalesce(max(1, context.defaultParallelism)).mapInArrow(run, schema).groupBy("block").applyInPandas(add, schema)
    out, n = np.zeros((width, width), dtype=np.float32), 0
    for r in sums.toLocalIterator():
        part = np.frombuffer(r.part, dtype=np.float32).reshape(-1, width - r.block)
        out[r.block : r.block + len(part), r.block :] = part
        out[r.block :, r.block : r.block + len(part)] = part.T
        n = r.n
    return out, rank, n


def leading_vectors(products: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """The leading eigenvectors of A^T A, by subspace iteration."""
    k = min(dimensions + OVERSAMPLE, max(1, len(products)))
    basis = np.linalg.qr(np.random.Generator(np.random.PCG64(1)).standard_normal((len(products), k)))[0].astype(np.float32)
    for _ in range(ROUNDS):
        basis = np.linalg.qr(products @ basis)[0]
    values, turn = np.linalg.eigh((basis.T @ (products @ basis)).astype(np.float64))
    return (basis @ turn[:, np.argsort(-values)[:dimensions]]).astype(np.float32)


@dataclass
class Index:
    """Latent vectors of words, and the benchmark's pieces."""

    vocabulary: np.ndarray  # sorted word hashes
    vectors: np.ndarray  # idf x singular vector of each, and a row of zeros
    idf: np.ndarray
    item: np.ndarray  # of each piece
    scale: np.ndarray
    latent: np.ndarray  # latent vector over full norm, and over the cosine a copy would have
    words: list[list[int]]  # hashes
    answer: list[int]  # how many of its last words are the answer

    def block(self, some: np.ndarray) -> Index:
        """Some pieces; without the words, which all blocks have in common."""
        none = np.zeros(0, dtype=np.int64)
        return Index(none, none, none, self.item[some], self.scale[some], self.latent[some], [self.words[i] for i in some], [self.answer[i] for i in some])

    def words_only(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return self.vocabulary, self.vectors, self.idf

    def with_words(self, common: tuple[np.ndarray, np.ndarray, np.ndarray]) -> Index:
        return replace(self, vocabulary=common[0], vectors=common[1], idf=common[2])

    def place(self, hashes: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.vocabulary, hashes)
        at[at == len(self.vocabulary)] = 0
        return np.where(self.vocabulary[at] == hashes, at, len(self.vocabulary)) if len(self.vocabulary) else np.zeros(len(hashes), dtype=np.int64)

    def search(self, w: Words) -> Iterator[tuple[int, int, int, float]]:
        """(text, piece, first word in the slice of words, cosine) of windows near a piece."""
        step = min(s for _, s in SCALES)
        # sums over blocks of `step` words within each text; windows are whole blocks
        per = -(-w.counts // step)
        first_block = np.concatenate([[0], np.cumsum(per)])
        starts = np.repeat(w.first[:-1] - step * first_block[:-1], per) + step * np.arange(per.sum())
        if not len(starts):
            return
        place = self.place(w.hash.view(np.int64))
        square = self.idf[(w.hash >> np.uint64(64 - BITS)).astype(np.int64)].astype(np.float64) ** 2
        squares = np.concatenate([[0], np.cumsum(square)])
        known = np.concatenate([[0], np.cumsum(np.where(place < len(self.vocabulary), square, 0))])
        text_of = np.repeat(np.arange(len(per)), per)
        for which, (length, stride) in enumerate(SCALES):
            mine = np.flatnonzero(self.scale == which)
            if not len(mine):
                continue
            inside = np.arange(len(starts)) - first_block[text_of]
            left = w.first[text_of + 1] - starts
            at = np.flatnonzero((inside % (stride // step) == 0) & ((inside == 0) | (left > length - stride)))
            a = starts[at]
            b = np.minimum(a + length, w.first[text_of[at] + 1])
            full = squares[b] - squares[a]
            # a projection is no longer than what it projects: windows of too few known words cannot reach the cosine
            least = (MIN_COSINE / np.linalg.norm(self.latent[mine], axis=1).max()) ** 2
            some = np.flatnonzero((known[b] - known[a] >= least * full) & (full > 0))
            for i0 in range(0, len(some), 2048):
                part = some[i0 : i0 + 2048]
                words_ = ranges(a[part], b[part] - a[part])
                z = np.add.reduceat(self.vectors[place[words_]], np.cumsum(b[part] - a[part]) - (b[part] - a[part]), axis=0)
                cosine = (z / np.sqrt(full[part]).astype(np.float32)[:, None]) @ self.latent[mine].T
                for i, j in zip(*np.nonzero(cosine >= MIN_COSINE)):
                    yield int(text_of[at[part[i]]]), int(mine[j]), int(a[part[i]]), float(cosine[i, j])

    def check(self, w: Words, text: int, piece: int, around: list[int]) -> tuple[float, float, int]:
        """Best (share of the piece's words, share of its answer, first word) over the stretches of text around windows."""
        own, best = self.words[piece], (0.0, 0.0, 0)
        reach = max(len(own), SCALES[self.scale[piece]][0])
        lo, hi, end = int(w.first[text]), int(w.first[text + 1]), -1
        for start in sorted(around):
            if start < end - reach:
                continue
            a, end = max(lo, start - len(own)), min(hi, start + reach + len(own))
            there = w.hash[a:end].tolist()
            common = longest_common(own, there)
            if len(common) > best[0] * len(own):
                answered = sum(i >= len(own) - self.answer[piece] for i in common)
                best = (len(common) / len(own), answered / self.answer[piece] if self.answer[piece] else 1.0, a - lo)
        return best


def longest_common(a: list[int], b: list[int]) -> list[int]:
    """Places in a of a longest common subsequence of a and b, by bit rows: one integer of len(a) bits for each word of b."""
    masks: dict[int, int] = {}
    for i, x in enumerate(a):
        masks[x] = masks.get(x, 0) | 1 << i
    full, row, rows, used = (1 << len(a)) - 1, (1 << len(a)) - 1, [], []
    for x in b:
        m = masks.get(x, 0)
        if m:
            u = row & m
            row = ((row + u) | (row - u)) & full
            rows.append(row)
            used.append(m)
    out, i = [], len(a) - 1
    length = lambda k, i: (i + 1) - (rows[k] & ((1 << (i + 1)) - 1)).bit_count() if k >= 0 else 0  # noqa: E731  zero bits count
    k = len(rows) - 1
    while k >= 0 and i >= 0 and (here := length(k, i)):
        if length(k - 1, i) == here:
            k -= 1
        elif length(k, i - 1) == here:
            i -= 1
        else:
            out.append(i)
            k, i = k - 1, i - 1
    return out[::-1]


def build(docs: DataFrame, items: list[tuple[int, str]], *, id_col: str = "doc_id", text_col: str = "text", answer_words: int = ANSWER_WORDS, fit_passages: int = FIT_PASSAGES) -> Index:
    """Statistics over all documents; the SVD on the benchmark and all passages of all documents, which weigh as fit_passages."""
    spark = docs.sparkSession
    df, n = document_frequencies(docs.select(F.col(text_col).cast("string")))
    idf = idf_of(df, n)
    longest, middle = SCALES[-1][0], SCALES[1][0]
    w = tokens(pa.array([t for _, t in items], pa.string()))
    pieces = [(i, int(w.first[k] + a), int(w.first[k] + b)) for k, (i, _) in enumerate(items) for a, b in _pieces(int(w.counts[k]), longest)]
    last = {k: int(w.first[k + 1]) for k in range(len(items))}
    ends = {i: last[k] for k, (i, _) in enumerate(items)}

    flat = np.concatenate([w.hash[a:b] for _, a, b in pieces] or [w.hash[:0]])
    sizes = np.array([b - a for _, a, b in pieces], dtype=np.int64)
    vocabulary = np.unique(flat.view(np.int64))
    weight = idf[(vocabulary.view(np.uint64) >> np.uint64(64 - BITS)).astype(np.int64)]
    texts = docs.select(F.col(text_col).cast("string").alias("text"))
    share = lambda found: SAMPLE_WEIGHT * min(1.0, fit_passages / max(1, found)) ** 0.5
    if not len(vocabulary):
        vectors = np.zeros((0, 1), dtype=np.float32)
    elif len(vocabulary) <= GRAM_WORDS:
        products, rank, found = corpus_products(texts, vocabulary, idf)
        products *= np.float32(share(found) ** 2)
        place, value, piece = unit_rows(flat, np.repeat(np.arange(len(sizes)), sizes), len(sizes), vocabulary, idf)
        add_products(products.reshape(-1), len(vocabulary), rank[place], value, piece, both=True)
        vectors = weight[:, None] * leading_vectors(products)[rank]
        del products
    else:

        def every(batch: pa.RecordBatch):
            for a, b in slices(batch.column(0)):
                x = tokens(batch.column(0).slice(a, b - a))
                passage, n = windows_of(x, middle)
                yield {"hashes": list_array(x.hash.view(np.int64), np.bincount(passage, minlength=n), pa.int64())}

        all_ = cut(map_batches(texts, every, "hashes array<long>"))
        own = spark.createDataFrame(pa.table({"hashes": list_array(flat.view(np.int64), sizes, pa.int64())}))
        vectors = weight[:, None] * singular_vectors(all_.withColumn("share", F.lit(share(all_.count()))).unionByName(own.withColumn("share", F.lit(1.0))), vocabulary, idf)
        drop(all_)
    vectors = np.concatenate([vectors, np.zeros((1, vectors.shape[1]), dtype=np.float32)]).astype(np.float32)
    index = Index(vocabulary, vectors, idf, np.array([i for i, _, _ in pieces], dtype=np.int64), np.array([int(np.argmin([abs(np.log((b - a) / s)) for s, _ in SCALES])) for _, a, b in pieces], dtype=np.int64), np.zeros((len(pieces), vectors.shape[1]), dtype=np.float32), [w.hash[a:b].tolist() for _, a, b in pieces], [min(answer_words, b - a) if b == ends[i] else 0 for i, a, b in pieces])
    for k, (_, a, b) in enumerate(pieces):
        square = (idf[(w.hash[a:b] >> np.uint64(64 - BITS)).astype(np.int64)] ** 2).sum()
        z = vectors[index.place(w.hash[a:b].view(np.int64))].sum(axis=0) / np.sqrt(square)
        index.latent[k] = z / max(float(z @ z), 1e-6)
    give_back()
    return index


def hits_in(index: Index, column: pa.Array) -> list[list[tuple[int, float, float, int]]]:
    """For each text the (item, share, answer share, first word) of the benchmark items it holds."""
    out: list[list[tuple[int, float, float, int]]] = []
    of_item: dict[int, list[int]] = {}
    for k, i in enumerate(index.item.tolist()):
        of_item.setdefault(i, []).append(k)
    for a, b in slices(column):
        w = tokens(column.slice(a, b - a))
        near: dict[tuple[int, int], list[int]] = {}
        for text, piece, at, _ in index.search(w):
            near.setdefault((text, piece), []).append(at)
        found: dict[tuple[int, int], list[tuple[float, float, int, int]]] = {}
        for (text, piece), around in near.items():
            share, answered, at = index.check(w, text, piece, around)
            found.setdefault((text, int(index.item[piece])), []).append((share * len(index.words[piece]), answered if index.answer[piece] else -1.0, at, piece))
        rows: list[list[tuple[int, float, float, int]]] = [[] for _ in range(b - a)]
        for (text, item), parts in sorted(found.items()):
            share = sum(p[0] for p in parts) / sum(len(index.words[k]) for k in of_item[item])
            answered = max(p[1] for p in parts)
            if share >= COPY or share >= PARAPHRASE and answered >= ANSWER:
                rows[text].append((item, round(share, 6), round(max(answered, 0.0), 6), min(p[2] for p in parts)))
        out += rows
    return out


def load_items(benchmark: DataFrame, item_col: str = "item_id", text_col: str = "text") -> list[tuple[int, str]]:
    """The query set, on the driver: the benchmark, whose size the user answers for.  Null ids and texts hold nothing to find."""
    rows = benchmark.select(F.col(item_col).cast("long"), F.col(text_col).cast("string")).dropna().distinct().collect()
    return sorted((r[0], r[1]) for r in rows)


def _blocks(index: Index) -> list[Index]:
    """Of at most about BLOCK pieces, an item's pieces together."""
    out, start = [], 0
    while start < len(index.item):
        end = min(start + BLOCK, len(index.item))
        while end < len(index.item) and index.item[end] == index.item[end - 1]:
            end += 1
        out.append(index.block(np.arange(start, end)))
        start = end
    return out


def _broadcast(spark: SparkSession, index: Index):
    """The words' vectors once (words of the benchmark x DIMENSIONS floats), and the pieces in blocks."""
    return spark.sparkContext.broadcast(index.words_only()), [spark.sparkContext.broadcast(b) for b in _blocks(index)]


def scan(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, contaminated, items, best_share, hits) of every row; items are the ids found, ascending.

    Null and empty texts hold nothing.  An empty benchmark contaminates nothing.  Rows are answered one by one.
    """
    index = build(docs, load_items(benchmark), id_col=id_col, text_col=text_col)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    hit = "hits array<struct<item:long,share:double,answer:double,first:long>>"
    common, shared = _broadcast(docs.sparkSession, index)

    def run(batch: pa.RecordBatch) -> dict:
        found: list[list] = [[] for _ in range(batch.num_rows)]
        for block in shared:
            for own, more in zip(found, hits_in(block.value.with_words(common.value), batch.column(1))):
                own += more
        return {
            "doc_id": batch.column(0), "contaminated": [bool(x) for x in found], "items": [sorted(h[0] for h in x) for x in found], "best_share": [max((h[1] for h in x), default=0.0) for x in found],
            "hits": [[{"item": i, "share": s, "answer": t, "first": f} for i, s, t, f in x] for x in found],
        }

    return map_batches(rows, run, f"doc_id long, contaminated boolean, items array<long>, best_share double, {hit}")


def keep_clean(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that hold no item, all columns, without a shuffle."""
    common, shared = _broadcast(docs.sparkSession, build(docs, load_items(benchmark), id_col=id_col, text_col=text_col))

    @F.pandas_udf("boolean")
    def holds(texts: pd.Series) -> pd.Series:
        column = pa.array([t if isinstance(t, str) else None for t in texts], pa.string())
        found = np.zeros(len(column), dtype=bool)
        for block in shared:
            found |= np.array([bool(x) for x in hits_in(block.value.with_words(common.value), column)], dtype=bool)
        return pd.Series(found)

    small_batches(docs.sparkSession)
    return docs.where(~holds(F.col(text_col).cast("string")))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark")).drop("hits")

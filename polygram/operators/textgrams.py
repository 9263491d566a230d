"""Character grams of whole texts, counted and ranked text by text in numpy: no row for a gram leaves its task.

A gram is a number whose digits are the places of its letters in the sorted alphabet of a batch, 0 where a shorter gram has
none. So numbers sort as grams do, and a text's profile takes two sorts. Batches with more letters than 64 bits hold for the
longest order use Python's integers in the same way. Texts are dealt by their key, so that texts of one key are one text.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DataType

from ..functions.grams import PAD_CHAR, char_grams_upto, pad_width
from ..functions.text import tokens

#: Characters of the texts that are coded together.
POOL = 1 << 20
#: Texts that are compared with queries at once.
TEXTS = 256


class Coder:
    """Grams of given words as numbers."""

    def __init__(self, words: list[str], orders: tuple[int, ...], pad: str):
        self.longest = max(orders)
        self.letters = np.unique(np.array([PAD_CHAR + "".join(words)]).view(np.uint32))
        self.bits = len(self.letters).bit_length()
        self.dtype = np.int64 if self.bits * self.longest < 64 else object
        self.start, self.size = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by_length.setdefault(len(w), []).append(i)
        side, parts, end = self.digits(PAD_CHAR)[0], [], 0
        for length, at in by_length.items():
            own = self.digits("".join(words[i] for i in at)).reshape(-1, length)
            made = []
            for n in orders:
                width = pad_width(n, pad)
                full = np.pad(own, ((0, 0), (width, width)), constant_values=side) if width else own
                count = full.shape[1] - n + 1
                if count >= 1:
                    made.append(self.packed([full[:, k : k + count] for k in range(n)]))
            if made:
                codes = np.concatenate(made, axis=1)
                self.start[at], self.size[at] = end + np.arange(len(at)) * codes.shape[1], codes.shape[1]
                end += codes.size
                parts.append(codes.reshape(-1))
        self.flat = np.concatenate(parts) if parts else np.zeros(0, self.dtype)

    def digits(self, text: str) -> np.ndarray:
        """Places of letters from 1; 0 for those outside the alphabet."""
        points = np.array([text]).view(np.uint32)
        at = np.minimum(np.searchsorted(self.letters, points), len(self.letters) - 1)
        return np.where(self.letters[at] == points, at + 1, 0)

    def packed(self, digits: list[np.ndarray]) -> np.ndarray:
        out = np.zeros(digits[0].shape, self.dtype)
        for k, d in enumerate(digits):
            out = out + (d.astype(self.dtype) << (self.bits * (self.longest - 1 - k)))
        return out

    def codes(self, grams: list[str]) -> np.ndarray:
        """Numbers of grams; -1 for those that no word can have."""
        out = np.full(len(grams), -1, self.dtype)
        by_length: dict[int, list[int]] = {}
        for i, g in enumerate(grams):
            if 0 < len(g) <= self.longest:
                by_length.setdefault(len(g), []).append(i)
        for n, at in by_length.items():
            digits = self.digits("".join(grams[i] for i in at)).reshape(-1, n)
            out[at] = np.where((digits > 0).all(1), self.packed(list(digits.T)), -1)
        return out

    def counted(self, words: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(distinct grams in rising order, counts) of a text by the places and counts of its words."""
        size = self.size[words]
        at = np.repeat(self.start[words] - np.cumsum(size) + size, size) + np.arange(size.sum())
        codes, weight = self.flat[at], np.repeat(times, size)
        order = np.argsort(codes)
        codes = codes[order]
        first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]])) if len(codes) else np.zeros(0, np.int64)
        return codes[first], np.add.reduceat(weight[order], first) if len(first) else weight

    def by_order(self, codes: np.ndarray, times: np.ndarray) -> np.ndarray:
        """How many of the grams have 1, 2, ... letters, and the sums of their counts."""
        longer = [codes & ((1 << (self.bits * (self.longest - k))) - 1) != 0 for k in range(1, self.longest)]
        least = [np.array([len(codes), times.sum()]), *(np.array([at.sum(), times[at].sum()]) for at in longer)]
        return np.array(least) - np.array([*least[1:], np.zeros(2, np.int64)])


def dealt(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, words): the words of each text with blanks between them, rows of a key side by side."""
    rows = docs.select(F.col(doc).alias("key"), F.array_join(tokens(F.col(text)), " ").alias("words"))
    return rows.repartition("key").sortWithinPartitions("key")


def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[object, Counter, int]]:
    """(key, words with counts, their characters) of each key."""
    last, held, size, some = None, Counter(), 0, False
    for batch in batches:
        for key, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if some and key != last:
                yield last, held, size
                held, size = Counter(), 0
            last, some = key, True
            held.update(words.split())
            size += len(words)
    if some:
        yield last, held, size


def coded(batches: Iterator[pa.RecordBatch], orders: tuple[int, ...], pad: str) -> Iterator[tuple[Coder, list[tuple[object, np.ndarray, np.ndarray]]]]:
    """Coders with the texts (key, distinct grams, counts) of a pool each."""

    def made(pool: list[tuple[object, Counter]]) -> tuple[Coder, list[tuple[object, np.ndarray, np.ndarray]]]:
        place: dict[str, int] = {}
        found = [(key, np.array([place.setdefault(w, len(place)) for w in c], np.int64), np.fromiter(c.values(), np.int64, len(c))) for key, c in pool]
        coder = Coder(list(place), orders, pad)
        return coder, [(key, *coder.counted(words, n)) for key, words, n in found]

    pool, size = [], 0
    for key, words, n in texts(batches):
        pool.append((key, words))
        size += n
        if size >= POOL:
            yield made(pool)
            pool, size = [], 0
    if pool:
        yield made(pool)


def distances(docs: DataFrame, refs: list[tuple[str, str, int]], penalties: dict[str, int], orders: tuple[int, ...], k: int | None = None, pad: str = "full", text: str = "text") -> DataFrame:
    """(doc_id, ref, dist, size, hits) as `out_of_place` has them, of docs (doc_id, text) and references of a bounded size:
    rows (ref, gram, rank). A text without a gram, or without an id, has one row of size 0 without a reference."""
    names = sorted(penalties)
    at = {n: i for i, n in enumerate(names)}
    grams = sorted({g for _, g, _ in refs})
    place = {g: i for i, g in enumerate(grams)}
    ranks = np.zeros((len(grams), len(names)), np.int64)
    for ref, gram, rank in refs:
        ranks[place[gram], at[ref]] = rank
    kind = docs.schema["doc_id"].dataType
    key_type = to_arrow_type(kind)
    shared = docs.sparkSession.sparkContext.broadcast((grams, ranks, np.array([penalties[n] for n in names], np.int64)))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams, ranks, penalty = shared.value
        for coder, pool in coded(batches, orders, pad):
            codes = coder.codes(grams)
            known = np.flatnonzero(codes >= 0)
            known = known[np.argsort(codes[known])]
            codes, held = codes[known], ranks[known]
            rows: list[tuple] = []
            for key, own, n in pool:
                if key is None or not len(own) or not names:
                    rows.append((key, None, None, 0, 0))
                    continue
                order = np.argsort(-n, kind="stable")
                if k is not None:
                    order = order[:k]
                own, rank = own[order], np.arange(1, len(order) + 1)
                if len(codes):
                    found = np.minimum(np.searchsorted(codes, own), len(codes) - 1)
                    hit = codes[found] == own
                    q = held[found[hit]]
                    there = q > 0
                    moved, hits = (np.abs(rank[hit][:, None] - q) * there).sum(0), there.sum(0)
                else:
                    moved = hits = np.zeros(len(penalty), np.int64)
                dist = penalty * len(own) + moved - penalty * hits
                rows += [(key, name, d, len(own), h) for name, d, h in zip(names, dist.tolist(), hits.tolist(), strict=True)]
            types = (key_type, pa.string(), pa.int64(), pa.int64(), pa.int64())
            columns = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "ref", "dist", "size", "hits"])

    return dealt(docs, text=text).mapInArrow(of, f"doc_id {kind.simpleString()}, ref string, dist long, size long, hits long")


def index_sizes(docs: DataFrame, orders: range, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(ord, terms, postings, occurrences) of the character-gram indexes of orders 1, 2, ... in one pass: a text's postings are
    counted where it is, and terms come from the distinct words."""
    every = tuple(orders)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros((len(every), 2), np.int64)
        for coder, pool in coded(batches, every, "full"):
            for _, grams, n in pool:
                out += coder.by_order(grams, n)[[o - 1 for o in every]]
        yield pa.RecordBatch.from_arrays([pa.array(every, pa.int32()), pa.array(out[:, 0]), pa.array(out[:, 1])], names=["ord", "postings", "occurrences"])

    counts = dealt(docs, doc, text).mapInArrow(of, "ord int, postings long, occurrences long")
    counts = counts.groupBy("ord").agg(F.sum("postings").alias("postings"), F.sum("occurrences").alias("occurrences"))
    words = docs.select(F.explode(tokens(F.col(text))).alias("word")).distinct()
    terms = words.select(F.explode(char_grams_upto(F.col("word"), every)).alias("g")).select("g.ord", "g.gram").distinct().groupBy("ord").agg(F.count("*").alias("terms"))
    sizes = counts.sparkSession.range(1).select(F.explode(F.array(*map(F.lit, every))).alias("ord")).join(counts, "ord", "left").join(terms, "ord", "left")
    terms, postings = (F.coalesce(c, F.lit(0)).alias(c) for c in ("terms", "postings"))
    # No postings have no sum, as in `index_size`.
    return sizes.select("ord", terms, postings, F.nullif("occurrences", F.lit(0).cast("long")).alias("occurrences"))


def scalar_search(docs: DataFrame, asked: list[tuple[object, str, int]], query_kind: DataType, k: int, n: int, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(query_id, doc_id, score): of each task's texts the `k` best of each query, by the scalar product of the counts of character
    grams of order `n`, then doc_id. Queries of a bounded size: rows (query_id, term, count)."""
    terms, ids = sorted({t for _, t, _ in asked}), sorted({q for q, _, _ in asked})
    row, column = {t: i for i, t in enumerate(terms)}, {q: i for i, q in enumerate(ids)}
    matrix = np.zeros((len(terms), len(ids)))
    for q, t, c in asked:
        matrix[row[t], column[q]] = c
    shared, kind = docs.sparkSession.sparkContext.broadcast((terms, ids, matrix)), docs.schema[doc].dataType
    types = to_arrow_type(query_kind), to_arrow_type(kind), pa.float64()

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms, ids, matrix = shared.value
        best: list[list[tuple]] = [[] for _ in ids]
        for coder, pool in coded(batches, (n,), "full"):
            codes = coder.codes(terms)
            known = np.flatnonzero(codes >= 0)
            known = known[np.argsort(codes[known])]
            codes = codes[known]
            for part in (pool[s : s + TEXTS] for s in range(0, len(pool) if len(codes) else 0, TEXTS)):
                counts = np.zeros((len(part), len(codes)))
                for i, (_, grams, times) in enumerate(part):
                    at = np.minimum(np.searchsorted(codes, grams), len(codes) - 1)
                    hit = codes[at] == grams
                    counts[i, at[hit]] = times[hit]
                # Sums of whole numbers, so that no order of adding matters.
                scores = counts @ matrix[known]
                for j in range(len(ids)):
                    least = best[j][-1][0] if len(best[j]) == k else None
                    found = np.flatnonzero(scores[:, j] > 0 if least is None else scores[:, j] >= -least)
                    if len(found):
                        rows = [(-float(scores[i, j]), part[i][0] is None, part[i][0]) for i in found]
                        best[j] = sorted(best[j] + rows)[:k]
        out = [(q, key, -score) for q, rows in zip(ids, best, strict=True) for score, _, key in rows]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=["query_id", "doc_id", "score"])

    return dealt(docs, doc, text).mapInArrow(of, f"query_id {query_kind.simpleString()}, doc_id {kind.simpleString()}, score double")

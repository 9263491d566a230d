"""Trigram models whose words are numbers: counts of three words are written as sorted, packed numbers and no string is shuffled
but the distinct words of each task.

A language's words seen twice or more have numbers by falling count; they are held by every task, up to HELD_WORDS of all
languages (larger vocabularies take the joins of `lm.py`). Sequences are dealt by the middle word of the trigram, so that counts of orders
2 and 3, totals of both histories and back-off weights of a place lie in one part; unigram counts are held. A word is
looked up by 64 bits of its digest.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from hashlib import blake2b
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..sources.io import materialised
from . import lm

#: Words that every task holds at most, 16 bytes each; documents whose side of the split is held.
HELD_WORDS, HELD_MOVED = 8_000_000, 1_000_000
#: Parts that trigrams are dealt to; characters of texts that are counted together; words remembered with their numbers, and counted words.
PARTS, POOL, REMEMBERED, COUNTED = 512, 1 << 25, 1_000_000, 500_000
BOS, EOS, UNK, FIRST = 0, 1, 2, 3
_ZSTD = pa.Codec("zstd", compression_level=1)
BLOCKS = "part int, key string, held_out boolean, n int, body binary, docs binary"


def flagged(docs: DataFrame, parts: int = 5) -> DataFrame:
    """(doc_id, lang, is_test, words) as `identify.split_documents` deals documents, without moving a text: only copies whose
    own id would put them on another side than the smallest of their group are joined."""
    digest = F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256))
    rows = docs.where("doc_id IS NOT NULL").withColumn("h", digest)
    keyed = rows.select("doc_id", "h")
    first = keyed.groupBy("h").agg(F.min("doc_id").alias("grp"), F.count("*").alias("copies")).where("copies > 1")
    moved = materialised(keyed.join(first, "h").where((F.col("grp") % parts == 0) != (F.col("doc_id") % parts == 0)).select("doc_id", "h", F.lit(True).alias("moved")).distinct(), "moved")
    held = F.broadcast(moved) if moved.count() <= HELD_MOVED else moved
    is_test = (F.col("doc_id") % parts == 0) != F.coalesce("moved", F.lit(False))
    return rows.join(held, ["doc_id", "h"], "left").select("doc_id", "lang", is_test.alias("is_test"), F.array_join(tokens(F.col("text")), " ").alias("words"))


def word_counts(train: DataFrame) -> DataFrame:
    """(lang, word, n) of texts (lang, words), with texts as the count of their end; each task counts its own first."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[str, Counter] = {}

        def out() -> Iterator[pa.RecordBatch]:
            for lang, c in found.items():
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(c), pa.string()), pa.array(c.keys(), pa.string()), pa.array(c.values(), pa.int64())], names=["lang", "word", "n"])
            found.clear()

        for batch in batches:
            for lang, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                c = found.setdefault(lang, Counter())
                c.update(words.split())
                c[lm.EOS] += 1
            if sum(map(len, found.values())) >= COUNTED:
                yield from out()
        yield from out()

    return train.mapInArrow(of, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def digest(lang: str, word: str) -> bytes:
    return blake2b(f"{lang}\0{word}".encode(), digest_size=8).digest()


class Held(NamedTuple):
    """What every task holds. `langs`; sorted digests of words and their numbers; counts of each language's numbers; words by number."""

    langs: dict[str, int]
    digests: np.ndarray
    numbers: np.ndarray
    counts: list[np.ndarray]
    words: list[pa.Array] | None


def vocabulary(train: DataFrame, with_words: bool = False, least: int = 2, limit: int | None = None) -> Held | None:
    """The words with at least `least` occurrences in texts (lang, words); None where they are more than `limit`."""
    table = materialised(word_counts(train), "vocabulary")
    often = (F.col("n") >= least) & (F.col("word") != lm.EOS)
    end = F.col("word") == lm.EOS
    rows = table.groupBy("lang").agg(F.sum(F.when(end, F.col("n"))).alias("texts"), F.sum(F.when(~often & ~end, F.col("n"))).alias("rare"), F.count_if(often).alias("known")).orderBy("lang").collect()
    if sum(r.known for r in rows) > (HELD_WORDS if limit is None else limit):
        return None
    langs = {r.lang: i for i, r in enumerate(rows)}

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, words = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            h = np.frombuffer(b"".join(map(digest, keys, words)), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array([langs[k] for k in keys], pa.int32()), pa.array(h), batch.column(2), batch.column(1) if with_words else pa.nulls(len(h), pa.string())], names=["key", "h", "n", "word"])

    got = table.where(often).select("lang", "word", "n").mapInArrow(of, "key int, h long, n long, word string").toArrow()
    key, h, n = (got[c].to_numpy() for c in ("key", "h", "n"))
    order = np.lexsort((h, -n, key))
    edges = np.searchsorted(key[order], np.arange(len(rows) + 1))
    number = np.empty(len(h), np.uint32)
    number[order] = np.arange(len(h)) - np.repeat(edges[:-1], np.diff(edges)) + FIRST
    parts = [order[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]
    kind = np.uint32 if not len(n) or n.max() < 1 << 32 else np.int64
    counts = [np.concatenate([[0, r.texts or 0, r.rare or 0], n[p]]).astype(np.int64 if max(r.texts or 0, r.rare or 0) >= 1 << 32 else kind) for r, p in zip(rows, parts, strict=True)]
    words = [pa.concat_arrays([pa.array([lm.BOS, lm.EOS, lm.UNK]), got["word"].take(pa.array(p)).combine_chunks()]) for p in parts] if with_words else None
    by_digest = np.argsort(h)
    return Held(langs, h[by_digest], number[by_digest], counts, words)


class Numbers:
    """Numbers of words by digests, with a memory of those met."""

    def __init__(self, held: Held):
        self.held, self.known = held, [{} for _ in held.langs]

    def of(self, lang: str | None, words: list[str]) -> np.ndarray:
        at = self.held.langs.get(lang) if lang is not None else None
        if at is None:
            return np.full(len(words), UNK, np.uint32)
        if len(self.known[at]) > REMEMBERED:
            self.known[at] = {}
        known, digests = self.known[at], self.held.digests
        fresh = list(set(words).difference(known))
        if fresh:
            h = np.frombuffer(b"".join(digest(lang, w) for w in fresh), np.int64)
            found = np.full(len(h), UNK, np.uint32)
            if len(digests):
                place = np.minimum(np.searchsorted(digests, h), len(digests) - 1)
                found = np.where(digests[place] == h, self.held.numbers[place], np.uint32(UNK))
            known.update(zip(fresh, found.tolist(), strict=True))
        return np.fromiter(map(known.__getitem__, words), np.uint32, len(words))


def packed(columns: list[np.ndarray]) -> bytes:
    """Columns of equal length as compressed planes of bytes."""
    return _ZSTD.compress(b"".join(c.view(np.uint8).reshape(-1, c.itemsize).T.tobytes() for c in columns), asbytes=True)


def unpacked(body: bytes, n: int, kinds: tuple[type, ...]) -> list[np.ndarray]:
    sizes = [np.dtype(k).itemsize for k in kinds]
    raw, at, out = np.frombuffer(_ZSTD.decompress(body, n * sum(sizes)), np.uint8), 0, []
    for k, s in zip(kinds, sizes, strict=True):
        out.append(np.ascontiguousarray(raw[at : at + n * s].reshape(s, n).T).view(k).reshape(-1))
        at += n * s
    return out


def _summed(h1: np.ndarray, w: np.ndarray, h2: np.ndarray, n: np.ndarray | None = None) -> tuple[np.ndarray, ...]:
    """Distinct (h1, w, h2) in rising order with their sums of `n`, or how often they are there."""
    bits = [max(1, int(c.max()).bit_length()) if len(c) else 1 for c in (h1, w, h2)]
    if sum(bits) <= 64:
        code = (h1.astype(np.uint64) << np.uint64(bits[1] + bits[2])) | (w.astype(np.uint64) << np.uint64(bits[2])) | h2
        if n is None:
            code.sort()
        else:
            order = np.argsort(code)
            code, n = code[order], n[order]
        start = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]])) if len(code) else np.zeros(0, np.int64)
        code, full = code[start], len(code)
        h1 = (code >> np.uint64(bits[1] + bits[2])).astype(np.uint32)
        w, h2 = ((code >> np.uint64(s)) & np.uint64((1 << b) - 1) for s, b in ((bits[2], bits[1]), (0, bits[2])))
        w, h2 = w.astype(np.uint32), h2.astype(np.uint32)
    else:
        order = np.lexsort((h2, w, h1))
        h1, w, h2 = h1[order], w[order], h2[order]
        n = n if n is None else n[order]
        start = np.flatnonzero(np.concatenate([[True], (h1[1:] != h1[:-1]) | (w[1:] != w[:-1]) | (h2[1:] != h2[:-1])]))
        full, h1, w, h2 = len(h1), h1[start], w[start], h2[start]
    if n is None:
        return h1, w, h2, np.diff(np.append(start, full)).astype(np.int64)
    return h1, w, h2, np.add.reduceat(n, start) if len(start) else n


def blocks(rows: DataFrame, held: Held, by_doc: bool = False) -> DataFrame:
    """BLOCKS of texts (doc_id, lang, is_test, words): trigrams with their counts, of each task's texts of a language and side; with
    `by_doc` those of test texts keep their document and lie one by one."""
    shared = rows.sparkSession.sparkContext.broadcast(held)

    def made(lang: str | None, salt: int, held_out: bool, ids: list[np.ndarray], docs: list[int]) -> Iterator[tuple]:
        every = np.concatenate(ids)
        w, h1, h2 = every[2:], every[1:-1], every[:-2]
        there = w != BOS
        w, h1, h2 = w[there], h1[there], h2[there]
        owner, n = None, None
        if by_doc and held_out:
            owner = np.repeat(np.array(docs, np.int64), [len(x) - 2 for x in ids])
        else:
            h1, w, h2, n = _summed(h1, w, h2)
        part = (((h1.astype(np.uint64) + np.uint64(salt)) * np.uint64(2654435761) >> np.uint64(7)) % np.uint64(PARTS)).astype(np.uint16)
        order = np.argsort(part, kind="stable")
        columns = [c[order] for c in (h1, w, h2, n) if c is not None]
        part, owner = part[order], None if owner is None else owner[order]
        edges = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]])).tolist()
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            yield int(part[a]), lang, held_out, b - a, packed([c[a:b] for c in columns]), None if owner is None else packed([owner[a:b]])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = shared.value
        numbers, pool, size = Numbers(held), {}, 0

        def out() -> Iterator[pa.RecordBatch]:
            types = pa.int32(), pa.string(), pa.bool_(), pa.int32(), pa.binary(), pa.binary()
            for (lang, held_out), (ids, docs) in pool.items():
                found = list(made(lang, 1000 * held.langs.get(lang, 0), held_out, ids, docs))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), types, strict=True)], names=["part", "key", "held_out", "n", "body", "docs"])
            pool.clear()

        begin, end = np.array([BOS, BOS], np.uint32), np.array([EOS], np.uint32)
        for batch in batches:
            for doc, lang, held_out, words in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                ids, docs = pool.setdefault((lang, held_out), ([], []))
                ids.append(np.concatenate([begin, numbers.of(lang, words.split()), end]))
                docs.append(doc)
                size += len(words)
                if size >= POOL:
                    yield from out()
                    size = 0
        yield from out()

    return rows.select("doc_id", "lang", "is_test", "words").mapInArrow(of, BLOCKS)


class Part:
    """A part's trigrams of a language: counts of training by (h1, w, h2) and what follows from them."""

    def __init__(self, counts: np.ndarray | None, h1: np.ndarray, w: np.ndarray, h2: np.ndarray, n: np.ndarray):
        self.h1, self.w, self.h2, self.c3 = _summed(h1, w, h2, n)
        self.single = np.zeros(FIRST, np.int64) if counts is None else counts
        self.total, self.k = int(self.single.sum()), int((self.single > 0).sum())
        pair = self.h1.astype(np.uint64) << np.uint64(32) | self.w
        start = _starts(pair)
        self.pairs, self.of_pair = pair[start], np.cumsum(_first(pair)) - 1
        self.c2 = np.add.reduceat(self.c3, start) if len(start) else self.c3
        self.triples = self.of_pair.astype(np.uint64) << np.uint64(32) | self.h2
        one = (self.pairs >> np.uint64(32)).astype(np.uint32)
        start = _starts(one)
        self.ones, self.of_one = one[start], np.cumsum(_first(one)) - 1
        self.t2 = np.add.reduceat(self.c2, start) if len(start) else self.c2
        history = self.h1.astype(np.uint64) << np.uint64(32) | self.h2
        self.histories, self.of_history = np.unique(history, return_inverse=True)
        self.t3 = np.bincount(self.of_history, self.c3, len(self.histories))

    def p1(self, w: np.ndarray) -> np.ndarray:
        there = w < len(self.single)
        return np.where(there, self.single[np.where(there, w, 0)], 0) / float(max(1, self.total))

    def at(self, h1: np.ndarray, w: np.ndarray, h2: np.ndarray) -> tuple[np.ndarray, ...]:
        """Places of rows among pairs, triples, words before and histories; -1 where training has none."""
        high = h1.astype(np.uint64) << np.uint64(32)
        pair, one, history = _place(self.pairs, high | w), _place(self.ones, h1), _place(self.histories, high | h2)
        triple = _place(self.triples, np.maximum(pair, 0).astype(np.uint64) << np.uint64(32) | h2)
        return pair, np.where(pair >= 0, triple, -1), one, history

    def interpolated(self, places: tuple[np.ndarray, ...], w: np.ndarray, lambdas: tuple[float, ...]) -> np.ndarray:
        pair, triple, one, history = places
        value = lambdas[0] / float(self.k) + lambdas[1] * self.p1(w)
        value = value + lambdas[2] * np.where(pair >= 0, _taken(self.c2, pair) / np.maximum(1, _taken(self.t2, one)), 0.0)
        return value + lambdas[3] * np.where(triple >= 0, _taken(self.c3, triple) / np.maximum(1, _taken(self.t3, history)), 0.0)

    def backed_off(self, least: int = 2) -> None:
        """Back-off weights of both orders, as `lm.backoff_model` has them: listed sequences are those of `least` and more."""
        self.listed2, self.p2 = self.c2 >= least, self.c2 / self.t2[self.of_one].astype(float)
        p1 = self.p1((self.pairs & np.uint64(0xFFFFFFFF)).astype(np.int64))
        self.b2 = _weights(self.t2, self.of_one, self.c2, p1, self.listed2)
        low = np.where(self.listed2, self.p2, self.b2[self.of_one] * p1)
        self.listed3, self.p3 = self.c3 >= least, self.c3 / self.t3[self.of_history]
        self.b3 = _weights(self.t3, self.of_history, self.c3, low[self.of_pair], self.listed3)

    def backoff(self, places: tuple[np.ndarray, ...], w: np.ndarray) -> np.ndarray:
        pair, triple, one, history = places
        low = np.where(one >= 0, _taken(self.b2, one), 1.0) * self.p1(w)
        low = np.where((pair >= 0) & _taken(self.listed2, pair), _taken(self.p2, pair), low)
        low = np.where(history >= 0, _taken(self.b3, history), 1.0) * low
        return np.where((triple >= 0) & _taken(self.listed3, triple), _taken(self.p3, triple), low)


def _first(sorted_values: np.ndarray) -> np.ndarray:
    return np.concatenate([[True], sorted_values[1:] != sorted_values[:-1]]) if len(sorted_values) else np.zeros(0, bool)


def _starts(sorted_values: np.ndarray) -> np.ndarray:
    return np.flatnonzero(_first(sorted_values))


def _place(sorted_values: np.ndarray, asked: np.ndarray) -> np.ndarray:
    if not len(sorted_values):
        return np.full(len(asked), -1)
    at = np.minimum(np.searchsorted(sorted_values, asked), len(sorted_values) - 1)
    return np.where(sorted_values[at] == asked, at, -1)


def _taken(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    return values[np.maximum(at, 0)] if len(values) else np.zeros(len(at), values.dtype)


def _weights(total: np.ndarray, of: np.ndarray, counts: np.ndarray, lower: np.ndarray, listed: np.ndarray) -> np.ndarray:
    n = len(total)
    mass = (total - np.bincount(of[listed], counts[listed], n)) / total
    rest = 1 - np.bincount(of[listed], lower[listed], n)
    none = (mass <= lm.TINY) | (rest <= lm.TINY)
    return np.where(none, 0.0, mass / np.where(none, 1.0, rest))


Rows = Callable[["Part", str | None, tuple[np.ndarray, ...] | None, np.ndarray | None], list[tuple]]


def by_part(dealt: DataFrame, held: Held, rows: Rows, schema: str, kinds: tuple[pa.DataType, ...]) -> DataFrame:
    """`rows(part, key, test rows (h1, w, h2, n), their documents)` of each part and language of BLOCKS."""
    shared = dealt.sparkSession.sparkContext.broadcast(held)
    names = [x.split()[0] for x in schema.split(", ")]

    def joined(found: list[tuple], width: int) -> list[np.ndarray]:
        parts = [unpacked(body, n, (np.uint32, np.uint32, np.uint32, np.int64)[:width]) for n, body, _ in found]
        return [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, np.uint32)] * 3 + [np.zeros(0, np.int64)] * (width - 3)

    def made(key: str | None, train: list[tuple], test: list[tuple]) -> list[tuple]:
        held = shared.value
        at = held.langs.get(key) if key is not None else None
        # Texts without a language train nothing.
        part = Part(None if at is None else held.counts[at], *joined(train if at is not None else [], 4))
        if not test:
            return rows(part, key, None, None)
        by_doc = test[0][2] is not None
        asked = joined(test, 3 if by_doc else 4)
        docs = np.concatenate([unpacked(d, n, (np.int64,))[0] for n, _, d in test]) if by_doc else None
        return rows(part, key, tuple(asked), docs)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, some, sides = None, False, ([], [])

        def out() -> Iterator[pa.RecordBatch]:
            found = made(last[1], *sides)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), kinds, strict=True)], names=names)

        for batch in batches:
            for part, key, held_out, n, body, docs in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if some and (part, key) != last:
                    yield from out()
                    sides = ([], [])
                last, some = (part, key), True
                sides[held_out].append((n, body, docs))
        if some:
            yield from out()

    return dealt.repartition("part").sortWithinPartitions("part", "key").mapInArrow(of, schema)


def document_scores(rows: DataFrame, held: Held, lambdas: tuple[float, ...]) -> DataFrame:
    """(doc_id, tokens, logp) of the test texts under the interpolated model, as `lm.score_text` of `lm.interpolated_prob`."""

    def of(part: Part, key: str | None, asked: tuple[np.ndarray, ...] | None, docs: np.ndarray | None) -> list[tuple]:
        if asked is None or not part.total:
            return []
        logs = np.log(part.interpolated(part.at(*asked), asked[1], lambdas))
        who, at = np.unique(docs, return_inverse=True)
        return list(zip(who.tolist(), np.bincount(at).tolist(), np.bincount(at, logs).tolist(), strict=True))

    found = by_part(blocks(rows, held, by_doc=True), held, of, "doc_id long, tokens long, logp double", (pa.int64(), pa.int64(), pa.float64()))
    return found.groupBy("doc_id").agg(F.sum("tokens").alias("tokens"), F.sum("logp").alias("logp"))


def model_reports(rows: DataFrame, held: Held, lambdas: tuple[float, ...], models: tuple[str, ...] = ("interpolated", "backoff")) -> DataFrame:
    """(model, key, tokens, impossible, perplexity, bits_per_word, code_bits) of the test texts, as `lm.lm_report`."""

    def of(part: Part, key: str | None, asked: tuple[np.ndarray, ...] | None, _: np.ndarray | None) -> list[tuple]:
        if asked is None:
            return []
        places, (_, w, _, n), out = part.at(*asked[:3]), asked, []
        for model in models:
            if model == "backoff":
                part.backed_off()
                prob = part.backoff(places, w)
            elif part.total:
                prob = part.interpolated(places, w, lambdas)
            else:
                continue
            possible = prob > 0
            out.append((model, key, int(n.sum()), int(n[~possible].sum()), float(np.log(prob[possible]) @ n[possible])))
        return out

    found = by_part(blocks(rows, held), held, of, "model string, key string, tokens long, impossible long, logp double", (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.float64()))
    sums = found.groupBy("model", "key").agg(*(F.sum(c).alias(c) for c in ("tokens", "impossible", "logp")))
    mean = F.col("logp") / F.nullif(F.col("tokens") - F.col("impossible"), F.lit(0).cast("long"))
    two = F.log(F.lit(2.0))
    return sums.select("model", "key", "tokens", "impossible", F.exp(-mean).alias("perplexity"), (-mean / two).alias("bits_per_word"), F.when(mean.isNotNull(), -F.col("logp") / two).alias("code_bits"))


def levels(rows: DataFrame, held: Held) -> DataFrame:
    """(key, tokens, unknown, order1, order2, order3) of the test texts, as `lm.level_report`."""

    def of(part: Part, key: str | None, asked: tuple[np.ndarray, ...] | None, _: np.ndarray | None) -> list[tuple]:
        if asked is None:
            return []
        (pair, triple, _, _), (_, w, _, n) = part.at(*asked[:3]), asked
        one = part.p1(w) > 0
        return [(key, int(n.sum()), int(n[w == UNK].sum()), int(n[one & (pair < 0)].sum()), int(n[(pair >= 0) & (triple < 0)].sum()), int(n[triple >= 0].sum()))]

    names = ("tokens", "unknown", "order1", "order2", "order3")
    found = by_part(blocks(rows, held), held, of, "key string, " + ", ".join(f"{c} long" for c in names), (pa.string(), *[pa.int64()] * len(names)))
    return found.groupBy("key").agg(*(F.sum(c).alias(c) for c in names))


def history_weights(train: DataFrame, held: Held) -> DataFrame:
    """(key, hist, bow): back-off weights of the histories of two words that have a listed successor. `held` has words."""
    shared = train.sparkSession.sparkContext.broadcast(held)

    def of(part: Part, key: str | None, *_) -> list[tuple]:
        if not part.total:
            return []
        part.backed_off()
        listed = np.unique(part.of_history[part.listed3])
        words, found = shared.value.words[shared.value.langs[key]], part.histories[listed]
        first, second = (words.take(pa.array(x)).to_pylist() for x in (found & np.uint64(0xFFFFFFFF), found >> np.uint64(32)))
        return [(key, f"{a} {b}", x) for a, b, x in zip(first, second, part.b3[listed].tolist(), strict=True)]

    return by_part(blocks(train, held), held, of, "key string, hist string, bow double", (pa.string(), pa.string(), pa.float64()))

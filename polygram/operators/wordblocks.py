"""Document frequencies of word grams of several lengths, from sorted, packed blocks of numbered words.

A gram is in two documents only if each of its words is, so words of one document part a text like its ends do. A window
is a place's word with the words behind it: the grams that start at this place are its beginnings. Each task sorts the windows of
many texts, counts the texts of each beginning and writes what differs from the window before; blocks are dealt by the first two
words and hold different texts, so the counts of equal beginnings add up. Words have numbers that every task holds, up to
HELD_WORDS (larger vocabularies take the joins of `rules.py`), looked up by 64 bits of their digest.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from hashlib import blake2b
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..sources.io import materialised
from .idgrams import packed, unpacked

#: Words that every task holds at most; characters of texts whose windows are sorted together; words remembered with their numbers,
#: and counted words; windows of a part, about, and parts at most.
HELD_WORDS, POOL, REMEMBERED, COUNTED, ROWS, PARTS = 8_000_000, 1 << 24, 500_000, 500_000, 1 << 20, 1 << 15
#: Rows of a batch that leaves a task.
OUT = 50_000


def word_counts(rows: DataFrame) -> DataFrame:
    """(lang, word, n, df) of texts (lang, words): how often a word is there, and in how many texts; each task counts its own first."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[str | None, tuple[Counter, Counter]] = {}

        def out() -> Iterator[pa.RecordBatch]:
            for lang, (n, df) in found.items():
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(n), pa.string()), pa.array(n.keys(), pa.string()), pa.array(n.values(), pa.int64()), pa.array(map(df.__getitem__, n), pa.int64())], names=["lang", "word", "n", "df"])
            found.clear()

        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                n, df = found.setdefault(lang, (Counter(), Counter()))
                words = text.split()
                n.update(words)
                df.update(set(words))
                if len(n) >= COUNTED:
                    yield from out()
            if sum(len(n) for n, _ in found.values()) >= COUNTED:
                yield from out()
        yield from out()

    return rows.mapInArrow(of, "lang string, word string, n long, df long").groupBy("lang", "word").agg(F.sum("n").alias("n"), F.sum("df").alias("df"))


def digest(word: str) -> bytes:
    return blake2b(word.encode(), digest_size=8).digest()


class Held(NamedTuple):
    """Sorted digests of words with their numbers from 1; words by number; sorted numbers of each language's stop words."""

    digests: np.ndarray
    numbers: np.ndarray
    words: pa.Array
    stops: dict[str, np.ndarray]


def vocabulary(known: DataFrame, stop: list[tuple[str, str]]) -> Held:
    """`known` (word, df), with the words of `stop` (lang, word) if they aren't there."""
    got = known.select("word", "df").toArrow()
    words, df = got["word"].combine_chunks(), got["df"].to_numpy()
    more = pc.unique(pa.array([w for _, w in stop], pa.string()))
    more = more.filter(pc.invert(pc.is_in(more, words)))
    words, df = pa.concat_arrays([words, more.cast(words.type)]), np.concatenate([df, np.zeros(len(more), np.int64)])
    h = np.frombuffer(b"".join(digest(w) for w in words.to_pylist()), np.int64)
    order = np.lexsort((h, -df))
    number = np.empty(len(h), np.uint32)
    number[order] = np.arange(1, len(h) + 1)
    by_digest = np.argsort(h)
    at = {w: int(n) for w, n in zip(more.to_pylist(), number[len(df) - len(more) :], strict=True)}
    places = pc.index_in(pa.array([w for _, w in stop], pa.string()), words).to_numpy(zero_copy_only=False)
    stops: dict[str, list[int]] = {}
    for (lang, w), place in zip(stop, places, strict=True):
        stops.setdefault(lang, []).append(at.get(w, int(number[int(place)])))
    return Held(h[by_digest], number[by_digest], pa.concat_arrays([pa.array([""], words.type), words.take(pa.array(order))]), {k: np.sort(np.array(v, np.uint32)) for k, v in stops.items()})


class Numbers:
    """Numbers of a text's words without the stop words of its language; 0 for words without a number."""

    def __init__(self, held: Held):
        self.held, self.known = held, {}

    def of(self, lang: str | None, words: list[str]) -> np.ndarray:
        if len(self.known) > REMEMBERED:
            self.known = {}
        fresh = list(set(words).difference(self.known))
        if fresh:
            h = np.frombuffer(b"".join(map(digest, fresh)), np.int64)
            digests, found = self.held.digests, np.zeros(len(h), np.uint32)
            if len(digests):
                place = np.minimum(np.searchsorted(digests, h), len(digests) - 1)
                found = np.where(digests[place] == h, self.held.numbers[place], np.uint32(0))
            self.known.update(zip(fresh, found.tolist(), strict=True))
        out = np.fromiter(map(self.known.__getitem__, words), np.uint32, len(words))
        stop = self.held.stops.get(lang)
        return out if stop is None else out[~np.isin(out, stop)]


def windows(texts: list[np.ndarray], longest: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Words 1 to `longest` of the window at each place that has two at least, 0 from the first place without one; and their texts."""
    size = np.array([len(t) + longest for t in texts])
    flat, ends = np.zeros(size.sum() + longest, np.uint32), np.cumsum(size)
    for t, e in zip(texts, ends.tolist(), strict=True):
        flat[e - longest - len(t) : e - longest] = t
    n = len(flat) - longest
    at = np.flatnonzero((flat[:n] > 0) & (flat[1 : n + 1] > 0))
    columns = [flat[at], flat[at + 1]]
    for k in range(2, longest):
        columns.append(np.where(columns[-1] > 0, flat[at + k], np.uint32(0)))
    return columns, np.searchsorted(ends, at, side="right")


def sort_order(columns: list[np.ndarray]) -> np.ndarray:
    """The order of rows by columns of numbers, put together where 64 bits hold them."""
    keys, room = [], 0
    for c in columns:
        bits = max(1, int(c.max()).bit_length()) if len(c) else 1
        if bits <= room:
            keys[-1] = (keys[-1] << np.uint64(bits)) | c.astype(np.uint64)
        else:
            keys.append(c.astype(np.uint64))
            room = 64
        room -= bits
    return np.lexsort(keys[::-1])


def beginnings(columns: list[np.ndarray]) -> list[np.ndarray]:
    """For 1, 2, ... words, whether a sorted row begins otherwise than the row before."""
    out, new = [], np.zeros(len(columns[0]), bool)
    new[:1] = True
    for c in columns:
        new = new.copy()
        new[1:] |= c[1:] != c[:-1]
        out.append(new)
    return out


def text_counts(texts: list[np.ndarray], longest: int) -> tuple[list[np.ndarray], list[np.ndarray], list[np.ndarray]]:
    """Distinct windows in order (columns), where each length begins anew, and there the number of texts of the gram (0 elsewhere)."""
    columns, owner = windows(texts, longest)
    order = sort_order([*columns, owner])
    columns, owner = [c[order] for c in columns], owner[order]
    new, counts = beginnings(columns), []
    for at in new:
        group = np.cumsum(at) - 1
        sizes = np.bincount(group)
        n = np.minimum(sizes, 1)
        several = sizes[group] > 1
        pairs = group[several] * np.int64(len(texts)) + owner[several]
        pairs.sort()
        pairs = pairs[np.concatenate([[True], pairs[1:] != pairs[:-1]])] if len(pairs) else pairs
        found = np.bincount(pairs // len(texts), minlength=len(n))
        full = np.zeros(len(at), np.uint32)
        full[at] = np.where(found > 0, found, n)
        counts.append(full)
    keep = new[-1]
    return [c[keep] for c in columns], [c[keep] for c in new], [np.where(c > 0, n, np.uint32(0))[keep] for c, n in zip(columns, counts, strict=True)]


def pack_block(columns: list[np.ndarray], counts: list[np.ndarray]) -> tuple[list[int], list[bytes]]:
    """Sizes and bodies: the number of words that a row shares with the row before, and by length its new words and counts."""
    new = beginnings(columns)
    shared = len(columns) - np.sum(new, axis=0).astype(np.uint8)
    bodies = [packed([shared])] + [packed([c[at], n[at]]) for c, n, at in zip(columns, counts, new, strict=True)]
    return [len(shared), *(int(at.sum()) for at in new)], bodies


def unpack_block(sizes: list[int], bodies: list[bytes]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    shared, columns, counts = unpacked(bodies[0], sizes[0], (np.uint8,))[0], [], []
    for k, (size, body) in enumerate(zip(sizes[1:], bodies[1:], strict=True)):
        word, n = unpacked(body, size, (np.uint32, np.uint32))
        new = shared <= k
        full = np.zeros(len(shared), np.uint32)
        full[new] = n
        columns.append(word[np.cumsum(new) - 1])
        counts.append(full)
    return columns, counts


def _blocks(rows: DataFrame, held, longest: int, parts: int) -> DataFrame:
    """(part, sizes, bodies) of the texts (lang, words) of each task."""

    def made(texts: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        columns, _, counts = text_counts(texts, longest)
        part = ((columns[0].astype(np.uint64) * np.uint64(2654435761) + columns[1].astype(np.uint64) * np.uint64(40503) >> np.uint64(5)) % np.uint64(parts)).astype(np.uint16)
        order = np.argsort(part, kind="stable")
        part, columns, counts = part[order], [c[order] for c in columns], [c[order] for c in counts]
        edges = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]])).tolist() if len(part) else [0]
        for s in range(0, len(edges) - 1, 64):
            found = [(int(part[a]), *pack_block([c[a:b] for c in columns], [c[a:b] for c in counts])) for a, b in zip(edges[s : s + 64], edges[s + 1 : s + 65], strict=False)]
            types = pa.int32(), pa.list_(pa.int64()), pa.list_(pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), types, strict=True)], names=["part", "sizes", "bodies"])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers, texts, size = Numbers(held.value), [], 0
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                texts.append(numbers.of(lang, text.split()))
                size += len(text)
                if size >= POOL:
                    yield from made(texts)
                    texts, size = [], 0
        if texts:
            yield from made(texts)

    return rows.mapInArrow(of, "part int, sizes array<long>, bodies array<binary>")


def _by_part(batches: Iterator[pa.RecordBatch], made) -> Iterator[pa.RecordBatch]:
    """`made` of the blocks (sizes, bodies) of each part; parts lie side by side."""
    last, found = None, []
    for batch in batches:
        for i, part in enumerate(batch.column(0).to_pylist()):
            if found and part != last:
                yield from made(found)
                found = []
            last = part
            found.append((batch.column(1)[i].as_py(), batch.column(2)[i].as_py()))
    if found:
        yield from made(found)


def _added(blocks: DataFrame, held, longest: int, least: int) -> DataFrame:
    """(feature, df) of grams of two words and more of the blocks of each part."""

    def made(found: list[tuple[list[int], list[bytes]]]) -> Iterator[pa.RecordBatch]:
        words, parts = held.value.words, [unpack_block(*x) for x in found]
        columns, counts = ([np.concatenate([p[side][k] for p in parts]) for k in range(longest)] for side in (0, 1))
        order = sort_order(columns)
        columns = [c[order] for c in columns]
        for k, new in enumerate(beginnings(columns)):
            if k == 0:
                continue
            at = np.flatnonzero(new)
            df = np.add.reduceat(counts[k][order].astype(np.int64), at)
            at, df = at[df >= least], df[df >= least]
            for s in range(0, len(at), OUT):
                some = at[s : s + OUT]
                grams = pc.binary_join_element_wise(*(words.take(pa.array(c[some])) for c in columns[: k + 1]), " ")
                yield pa.RecordBatch.from_arrays([grams.cast(pa.string()), pa.array(df[s : s + OUT])], names=["feature", "df"])

    return blocks.repartition("part").sortWithinPartitions("part").mapInArrow(lambda batches: _by_part(batches, made), "feature string, df long")


def postings(docs: DataFrame, longest: int, least: int = 2) -> DataFrame | None:
    """(feature, docs): the documents (doc_id, text) of each word gram of 1 to `longest` words that has `least` at least; None where the
    words can't be held. As the frequencies, but windows keep their documents, and single words are windows of their own."""
    spark = docs.sparkSession
    rows = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), F.array_join(tokens(F.col("text")), " ").alias("words"))
    counts = word_counts(rows.select(F.lit(None).cast("string").alias("lang"), "words"))
    known = materialised(counts.where(F.col("df") >= least).select("word", "df", "n"), "known-words")
    size = known.agg(F.count("*").alias("words"), F.coalesce(F.sum("n"), F.lit(0)).alias("places")).first()
    if size.words > HELD_WORDS:
        return None
    held = spark.sparkContext.broadcast(vocabulary(known, []))
    parts = min(max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-2 * size.places // ROWS)), PARTS)

    def made(texts: list[np.ndarray], ids: list[int]) -> Iterator[pa.RecordBatch]:
        columns, owner = windows(texts, longest) if longest > 1 else ([np.zeros(0, np.uint32)], np.zeros(0, np.int64))
        single = [np.unique(t[t > 0]) for t in texts]
        none = np.zeros(sum(map(len, single)), np.uint32)
        columns = [np.concatenate([c, x]) for c, x in zip(columns, [np.concatenate(single), *[none] * (longest - 1)], strict=True)]
        owner = np.concatenate([owner, np.repeat(np.arange(len(texts)), list(map(len, single)))])
        second = columns[1] if longest > 1 else none
        part = ((columns[0].astype(np.uint64) * np.uint64(2654435761) + second.astype(np.uint64) * np.uint64(40503) >> np.uint64(5)) % np.uint64(parts)).astype(np.uint16)
        order = sort_order([part, *columns, owner])
        part, columns, owner = part[order], [c[order] for c in columns], owner[order]
        keep = beginnings([part, *columns, owner])[-1]
        part, columns, doc = part[keep], [c[keep] for c in columns], np.array(ids, np.int64)[owner[keep]]
        none = np.zeros(len(part), np.uint32)
        edges = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]])).tolist() if len(part) else [0]
        for s in range(0, len(edges) - 1, 64):
            found = []
            for a, b in zip(edges[s : s + 64], edges[s + 1 : s + 65], strict=False):
                sizes, bodies = pack_block([c[a:b] for c in columns], [none[a:b]] * longest)
                found.append((int(part[a]), sizes, [*bodies, packed([doc[a:b]])]))
            types = pa.int32(), pa.list_(pa.int64()), pa.list_(pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), types, strict=True)], names=["part", "sizes", "bodies"])

    def blocks_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers, texts, ids, size = Numbers(held.value), [], [], 0
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                texts.append(numbers.of(None, text.split()))
                ids.append(doc)
                size += len(text)
                if size >= POOL:
                    yield from made(texts, ids)
                    texts, ids, size = [], [], 0
        if texts:
            yield from made(texts, ids)

    def joined(found: list[tuple[list[int], list[bytes]]]) -> Iterator[pa.RecordBatch]:
        words, blocks = held.value.words, [unpack_block(x, y[:-1])[0] for x, y in found]
        columns = [np.concatenate([b[k] for b in blocks]) for k in range(longest)]
        names, doc = np.unique(np.concatenate([unpacked(y[-1], x[0], (np.int64,))[0] for x, y in found]), return_inverse=True)
        order = sort_order(columns)
        columns, doc = [c[order] for c in columns], doc[order]
        for k in range(longest):
            there = columns[k] > 0 if k else columns[1] == 0 if longest > 1 else columns[0] > 0
            grams, pairs = [c[there] for c in columns[: k + 1]], doc[there]
            new = beginnings(grams)[-1]
            at = np.flatnonzero(new)
            pairs = np.unique((np.cumsum(new) - 1) * np.int64(len(names)) + pairs)
            df = np.bincount(pairs // len(names), minlength=len(at)) if len(at) else np.zeros(0, np.int64)
            ends = np.cumsum(df)
            often = np.flatnonzero(df >= least)
            # Rows leave in batches of about so many documents.
            cuts = np.searchsorted(np.cumsum(df[often]), np.arange(OUT * 4, df[often].sum(), OUT * 4)).tolist()
            for a, b in zip([0, *cuts], [*cuts, len(often)], strict=True):
                some = often[a:b]
                if len(some):
                    lists = pairs[np.repeat(ends[some] - np.cumsum(df[some]), df[some]) + np.arange(df[some].sum())] % len(names)
                    feature = pc.binary_join_element_wise(*(words.take(pa.array(c[at[some]])) for c in grams), " ").cast(pa.string())
                    yield pa.RecordBatch.from_arrays([feature, pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(df[some])]).astype(np.int32)), pa.array(names[lists]))], names=["feature", "docs"])

    dealt = rows.mapInArrow(blocks_of, "part int, sizes array<long>, bodies array<binary>").repartition("part").sortWithinPartitions("part")
    return dealt.mapInArrow(lambda batches: _by_part(batches, joined), "feature string, docs array<long>")


def document_frequencies(docs: DataFrame, longest: int, top: int = 50, least: int = 2) -> DataFrame | None:
    """(feature, df): word grams of 1 to `longest` words in at least `least` texts of documents (lang, text), after the `top` most frequent
    words of each language go; None where the words can't be held."""
    spark = docs.sparkSession
    rows = docs.select(F.col("lang").cast("string").alias("lang"), F.array_join(tokens(F.col("text")), " ").alias("words"))
    counts = materialised(word_counts(rows), "words")
    at = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))
    stop = counts.where("lang IS NOT NULL").select("lang", "word", at.alias("at")).where(F.col("at") <= top).select("lang", "word")
    listed = [(r.lang, r.word) for r in stop.collect()]
    stop = spark.createDataFrame(listed, "lang string, word string")
    known = counts.join(F.broadcast(stop), ["lang", "word"], "left_anti").groupBy("word").agg(F.sum("df").alias("df"), F.sum("n").alias("n")).where(F.col("df") >= least)
    known = materialised(known, "known-words")
    size = known.agg(F.count("*").alias("words"), F.coalesce(F.sum("n"), F.lit(0)).alias("places")).first()
    if size.words > HELD_WORDS:
        return None
    held = spark.sparkContext.broadcast(vocabulary(known, listed))
    parts = min(max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size.places // ROWS)), PARTS)
    single = known.select(F.col("word").alias("feature"), "df")
    return single.unionByName(_added(_blocks(rows, held, longest, parts), held, longest, least)) if longest > 1 else single

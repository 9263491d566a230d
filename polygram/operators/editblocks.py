"""The nearest lexicon word of many words by edit distance, chunk by chunk in numpy.

Two words at a distance of d at most are equal after up to d letters of each go: what is left is held as hashes, and words that
share one are compared letter by letter. In words of over LONG letters one of d + 1 even pieces is untouched and moves by d places at
most: their pieces are hashed instead. A word that has a candidate looks for better ones only. Hashes find pairs, distances decide:
what comes out is exact.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .gramblocks import cells, chunked

#: Letters of words whose deletions are hashed at most; bits of a hash that sift the others' hashes; pairs compared at once.
LONG, SIFT, PAIRS = 20, 24, 1 << 20
_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 1 << 64)
Grouped = dict[int, tuple[np.ndarray, np.ndarray]]


def _powers(base: int, n: int) -> np.ndarray:
    return np.array([pow(base, k, 1 << 64) for k in range(n)], np.uint64)


def by_length(words: list[str]) -> Grouped:
    """By length: places of the words in the list, and their letters as a matrix."""
    at: dict[int, list[int]] = {}
    for i, w in enumerate(words):
        at.setdefault(len(w), []).append(i)
    return {n: (np.array(x), np.frombuffer("".join(words[i] for i in x).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(x), n)) for n, x in at.items()}


def codes(words: Grouped, distance: int, asked: bool) -> tuple[np.ndarray, np.ndarray]:
    """(places, hashes) of what is left of words after up to `distance` deletions, and of long words' pieces: those that an asked word
    may share with a lexicon word of a length in reach, or a lexicon word's own."""
    owners, out = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]

    def add(at: np.ndarray, h: np.ndarray) -> None:
        owners.append(at)
        out.append(h)

    for n, (at, letters) in words.items():
        ends = np.zeros((n + 1, len(at)), np.uint64)
        np.cumsum((letters.T.astype(np.uint64) + np.uint64(1)) * _powers(_BASE, n)[:, None], axis=0, out=ends[1:])
        back = _powers(_BACK, max(n, distance) + 1)
        if n - (distance if asked else 0) <= LONG:
            for d in range(min(distance, n) + 1):
                for gone in combinations(range(n), d):
                    h, begin = np.zeros(len(at), np.uint64), 0
                    for k, end in enumerate([*gone, n]):
                        h += (ends[end] - ends[begin]) * back[k]
                        begin = end + 1 if end < n else n
                    add(at, h)
        for size in range(max(n - distance, 0), n + distance + 1) if asked else (n,):
            if size > LONG:
                edges = [size * i // (distance + 1) for i in range(distance + 2)]
                for i, (a, b) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
                    for move in range(-distance, distance + 1) if asked else (0,):
                        if a + move >= 0 and b + move <= n:
                            add(at, (ends[b + move] - ends[a + move]) * back[a + move] + np.uint64((size * (distance + 1) + i) * 0xD6E8FEB86659FD93 % (1 << 64)))
    return np.concatenate(owners), np.concatenate(out)


class Sorted:
    """Hashes of asked words in order, and a sieve for those of others."""

    def __init__(self, owner: np.ndarray, code: np.ndarray):
        order = np.argsort(code)
        self.owner, self.code, self.sieve = owner[order], code[order], np.zeros(1 << SIFT, bool)
        self.sieve[self.code >> np.uint64(64 - SIFT)] = True

    def pairs(self, owner: np.ndarray, code: np.ndarray, wanted: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Places (asked, others) of words that share a hash, where the asked one is wanted; a pair may come again."""
        there = self.sieve[code >> np.uint64(64 - SIFT)]
        owner, code = owner[there], code[there]
        low = np.searchsorted(self.code, code)
        n = np.searchsorted(self.code, code, side="right") - low
        owner, low, n = owner[n > 0], low[n > 0], n[n > 0]
        ends = np.cumsum(n)
        cuts = np.searchsorted(ends, np.arange(PAIRS, ends[-1] if len(ends) else 0, PAIRS)).tolist()
        for a, b in zip([0, *cuts], [*cuts, len(n)], strict=True):
            some = n[a:b]
            at = self.owner[np.repeat(low[a:b] - np.cumsum(some) + some, some) + np.arange(some.sum())]
            keep = wanted[at]
            yield at[keep], np.repeat(owner[a:b], some)[keep]


def distances(x: np.ndarray, y: np.ndarray, distance: int) -> np.ndarray:
    """Edit distances of rows of letters, `distance` + 1 for any greater; only places near the diagonal are filled."""
    k, far = len(x), np.uint8(distance + 1)
    x, y = np.ascontiguousarray(x.T), np.ascontiguousarray(y.T)
    last = {j: np.full(k, min(j, distance + 1), np.uint8) for j in range(min(distance, len(y)) + 1)}
    for i in range(1, len(x) + 1):
        row: dict[int, np.ndarray] = {}
        for j in range(max(i - distance, 0), min(i + distance, len(y)) + 1):
            if j == 0:
                row[j] = np.full(k, min(i, distance + 1), np.uint8)
                continue
            best = last[j - 1] + (x[i - 1] != y[j - 1])
            if j in last:
                best = np.minimum(best, last[j] + np.uint8(1))
            if j - 1 in row:
                best = np.minimum(best, row[j - 1] + np.uint8(1))
            row[j] = np.minimum(best, far).astype(np.uint8)
        last = row
    return last[len(y)] if len(y) in last else np.full(k, far)


class Nearest:
    """The least edits, then greatest count, then smallest place of each asked word."""

    def __init__(self, words: list[str], distance: int):
        self.distance, self.words, n = distance, by_length(words), len(words)
        self.length, self.row = np.array([len(w) for w in words], np.int64), np.zeros(n, np.int64)
        for at, _ in self.words.values():
            self.row[at] = np.arange(len(at))
        self.sorted = [Sorted(*codes(self.words, d, True)) for d in range(distance + 1)]
        self.edits, self.count, self.place, self.term = np.full(n, distance + 1), np.zeros(n, np.int64), np.zeros(n, np.int64), np.empty(n, object)

    def meet(self, terms: list[str], count: np.ndarray, place: np.ndarray) -> None:
        others, row, length = by_length(terms), np.zeros(len(terms), np.int64), np.array([len(t) for t in terms], np.int64)
        for at, _ in others.values():
            row[at] = np.arange(len(at))
        # Each distance asks only for words without a candidate nearer than it.
        for d in range(self.distance + 1):
            wanted = self.edits >= d
            if not wanted.any():
                continue
            for a, b in self.sorted[d].pairs(*codes(others, d, False), wanted):
                pair = np.unique(a * len(terms) + b)
                a, b = pair // len(terms), pair % len(terms)
                kind = self.length[a] * (self.distance + 1) * 4 + (length[b] - self.length[a])
                near = np.flatnonzero((np.abs(length[b] - self.length[a]) <= d) & (self.edits[a] >= d))
                near = near[np.argsort(kind[near], kind="stable")]
                starts = np.flatnonzero(np.concatenate([[True], np.diff(kind[near]) != 0, [True]])) if len(near) else np.zeros(1, np.int64)
                for s, e in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                    p, q = a[near[s:e]], b[near[s:e]]
                    found = distances(self.words[int(self.length[p[0]])][1][self.row[p]], others[int(length[q[0]])][1][row[q]], d).astype(np.int64)
                    keep = found <= d
                    self.take(p[keep], found[keep], count[q[keep]], place[q[keep]], [terms[k] for k in q[keep].tolist()])

    def take(self, at: np.ndarray, edits: np.ndarray, count: np.ndarray, place: np.ndarray, terms: list[str]) -> None:
        order = np.lexsort((place, -count, edits, at))
        order = order[np.concatenate([[True], at[order][1:] != at[order][:-1]])] if len(at) else order
        i = at[order]
        e, c, p = edits[order], count[order], place[order]
        better = (e < self.edits[i]) | ((e == self.edits[i]) & ((c > self.count[i]) | ((c == self.count[i]) & (p < self.place[i]))))
        i, order = i[better], order[better]
        self.edits[i], self.count[i], self.place[i] = edits[order], count[order], place[order]
        self.term[i] = np.array([terms[k] for k in order.tolist()], object)


def nearest_cells(words: DataFrame, lexicon: DataFrame, distance: int, by: tuple[str, ...]) -> DataFrame:
    """(by, word, candidate, edits): of lexicon (by, term, cnt), the word of least edits, then greatest count, then smallest name, for
    each word that has one at `distance` edits or less."""
    keyed = [F.col(c).cast("string").alias(c) for c in by]

    def known(df: DataFrame, name: str, *rest) -> DataFrame:
        return df.where(" AND ".join(f"{c} IS NOT NULL" for c in (*by, name))).select(*keyed, name, *rest)

    asked = chunked(known(words, "word").distinct(), by, "word")
    lex = chunked(known(lexicon, "term", F.col("cnt").cast("long").alias("cnt")), by, "term", "cnt")
    schema = ", ".join([*(f"{c} string" for c in by), "word string, candidate string, edits int"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, x, held = [], [], None

        def out() -> pa.RecordBatch:
            at = np.flatnonzero(held.edits <= distance)
            columns = [pa.array([k] * len(at), pa.string()) for k in key] + [pa.array([x[i] for i in at.tolist()], pa.string()), pa.array(held.term[at].tolist(), pa.string()), pa.array(held.edits[at].astype(np.int32))]
            return pa.RecordBatch.from_arrays(columns, names=[*by, "word", "candidate", "edits"])

        for batch in batches:
            for row in range(batch.num_rows):
                at = {c: batch.column(c)[row].as_py() for c in (*by, "j", "part")}
                here = batch.column("words")[row].as_py()
                if at["part"] == 0:
                    if held is not None:
                        yield out()
                    key, x, held = [at[c] for c in by], here, Nearest(here, distance)
                else:
                    held.meet(here, np.array(batch.column("cnt")[row].as_py(), np.int64), at["j"] * 65_536 + np.arange(len(here)))
        if held is not None:
            yield out()

    found = cells(asked, lex, by, True).mapInArrow(run, schema)
    return found.select(*(F.col(c).cast(words.schema[c].dataType).alias(c) for c in by), "word", "candidate", "edits")

"""Common grams of many pairs of words, counted 64 pairs at a time.

A block of words is a bit matrix: a row for each gram, a bit for each word. Adding the rows of a word's grams, bit by bit
in binary counters, gives its number of common grams with every word of the block; a comparison in the same form finds
the words with enough of them. Words side by side are a group, which has a gram if one of them has it: groups are counted
first, 64 at a time too, and only those with enough common grams are looked into. Nothing is hashed or left out: what comes
out is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import PAD_CHAR, pad_width
from ..sources.io import materialised

#: Words of a block at most, bytes of its matrix at most, and bytes of one counter.
WORDS, MATRIX, COUNTER = 32_768, 64 << 20, 1 << 17
#: The bits of a group of words, and pairs of a word and a group that are looked into at once.
UNIT, PAIRS = np.dtype(np.uint16), 1 << 14
#: Pairs that a search by falling thresholds compares at once.
FOUND = 1 << 25
#: Heights at which a cell looks whether two words are linked already, and edges between two looks.
HEIGHTS, EDGES = (0.35, 0.3, 0.25, 0.2, 0.15), 1 << 19


def gram_codes(words: list[str], order: int, pad: str) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By number of unique grams: places of the words in the list, and their grams as a matrix of codes."""
    side, by_length, found = PAD_CHAR * pad_width(order, pad), {}, {}
    for i, w in enumerate(words):
        by_length.setdefault(len(w), []).append(i)
    for length, at in by_length.items():
        full = length + 2 * len(side)
        if not length or full < order:
            continue
        letters = np.array([side + words[i] + side for i in at], dtype=f"U{full}").view(np.uint32).reshape(-1, full)
        parts = np.lib.stride_tricks.sliding_window_view(letters, order, axis=1)
        if order <= 3:  # 21 bits hold a code point
            codes = np.zeros(parts.shape[:2], np.int64)
            for k in range(order):
                codes = (codes << 21) | parts[:, :, k]
        else:
            codes = np.ascontiguousarray(parts).view(f"U{order}")[:, :, 0]
        codes = np.sort(codes, axis=1)
        first = np.ones(codes.shape, bool)
        first[:, 1:] = codes[:, 1:] != codes[:, :-1]
        sizes, places = first.sum(1), np.array(at)
        for n in np.unique(sizes).tolist():
            here = sizes == n
            found.setdefault(n, []).append((places[here], codes[here][first[here]].reshape(-1, n)))
    return {n: (np.concatenate([p for p, _ in x]), np.concatenate([c for _, c in x])) for n, x in found.items()}


class Block:
    """Words as columns of bits under their grams; `at` are their places in the list, `n` their numbers of grams."""

    def __init__(self, at: np.ndarray, n: np.ndarray, names: np.ndarray, grams: np.ndarray, owner: np.ndarray):
        self.at, self.n, self.names, self.width = at, n, names, (len(at) + 63) // 64
        self.rows = np.zeros((len(names) + 1, self.width), np.uint64)  # the last row is that of unknown grams
        np.add.at(self.rows.reshape(-1), grams * self.width + (owner >> 6), np.left_shift(np.uint64(1), (owner & 63).astype(np.uint64)))
        self.parts = self.rows.view(UNIT)
        held = np.packbits(self.parts != 0, axis=1, bitorder="little")
        self.groups = np.ascontiguousarray(np.pad(held, ((0, 0), (0, -held.shape[1] % 8)))).view(np.uint64)

    def ids(self, codes: np.ndarray) -> np.ndarray:
        """Rows of grams."""
        found = np.minimum(np.searchsorted(self.names, codes), len(self.names) - 1)
        return np.where(self.names[found] == codes, found, len(self.names))


def blocks(sized: dict[int, tuple[np.ndarray, np.ndarray]]) -> Iterator[Block]:
    """Blocks over words in the order of their numbers of grams."""
    sizes = sorted(sized)
    if not sizes:
        return
    at = np.concatenate([sized[n][0] for n in sizes])
    n = np.repeat(sizes, [len(sized[n][0]) for n in sizes])
    codes, ends = np.concatenate([sized[n][1].reshape(-1) for n in sizes]), np.concatenate([[0], np.cumsum(n)])

    def cut(lo: int, hi: int) -> Iterator[Block]:
        names, grams = np.unique(codes[ends[lo] : ends[hi]], return_inverse=True)
        if (len(names) + 1) * ((hi - lo + 63) // 64) * 8 > MATRIX and hi - lo > 64:
            yield from cut(lo, (lo + hi) // 2)
            yield from cut((lo + hi) // 2, hi)
        else:
            yield Block(at[lo:hi], n[lo:hi], names, grams, np.repeat(np.arange(hi - lo), n[lo:hi]))

    for lo in range(0, len(at), WORDS):
        yield from cut(lo, min(lo + WORDS, len(at)))


class Counters:
    """Binary counters over a block for a batch of words with as many grams each; buffers are used again."""

    def __init__(self, unit: np.dtype) -> None:
        self.free: dict[tuple[int, ...], list[np.ndarray]] = {}
        self.unit = unit

    def buffer(self, shape: tuple[int, ...]) -> np.ndarray:
        held = self.free.setdefault(shape, [])
        return held.pop() if held else np.empty(shape, self.unit)

    def count(self, rows: np.ndarray, ids: np.ndarray | list[np.ndarray]) -> list[np.ndarray]:
        """Slices of the number of rows that have each bit, the lowest bit first; ids are (grams, words)."""
        shape, levels = (len(ids[0]), *rows.shape[1:]), [[]]
        held = self.free.setdefault(shape, [])
        for at in ids:
            row = self.buffer(shape)
            np.take(rows, at, axis=0, out=row, mode="clip")
            levels[0].append(row)
            k = 0
            while len(levels[k]) == 3:  # a full adder: three of one weight are one of it and one of the next
                a, b, c = levels[k]
                carry = self.buffer(shape)
                np.bitwise_and(a, b, out=carry)
                np.bitwise_xor(a, b, out=a)
                np.bitwise_and(a, c, out=b)
                np.bitwise_or(carry, b, out=carry)
                np.bitwise_xor(a, c, out=a)
                levels[k] = [a]
                held += [b, c]
                if k + 1 == len(levels):
                    levels.append([])
                levels[k + 1].append(carry)
                k += 1
        k = 0
        while k < len(levels):
            if len(levels[k]) == 3:
                a, b, c = levels[k]
                carry = self.buffer(shape)
                np.bitwise_and(a, b, out=carry)
                np.bitwise_xor(a, b, out=a)
                np.bitwise_and(a, c, out=b)
                np.bitwise_or(carry, b, out=carry)
                np.bitwise_xor(a, c, out=a)
                held += [b, c]
            elif len(levels[k]) == 2:
                a, b = levels[k]
                carry = self.buffer(shape)
                np.bitwise_and(a, b, out=carry)
                np.bitwise_xor(a, b, out=a)
                held.append(b)
            else:
                k += 1
                continue
            levels[k] = [a]
            if k + 1 == len(levels):
                levels.append([])
            levels[k + 1].append(carry)
            k += 1
        return [x[0] if x else self._zero(shape) for x in levels]

    def _zero(self, shape: tuple[int, ...]) -> np.ndarray:
        out = self.buffer(shape)
        out[:] = 0
        return out

    def at_least(self, slices: list[np.ndarray], least: list[np.ndarray]) -> np.ndarray:
        """Bits of the words whose count is `least` (slices of one row) or more."""
        shape = slices[0].shape
        ge, eq, t = self.buffer(shape), self.buffer(shape), self.buffer(shape)
        ge[:], eq[:] = 0, ~self.unit.type(0)
        for k in range(max(len(slices), len(least)) - 1, -1, -1):
            if k >= len(slices):
                np.bitwise_and(eq, ~least[k], out=eq)
            elif k >= len(least):
                np.bitwise_and(eq, slices[k], out=t)
                np.bitwise_or(ge, t, out=ge)
                np.bitwise_xor(eq, t, out=eq)
            else:
                np.bitwise_and(slices[k], ~least[k], out=t)
                np.bitwise_and(t, eq, out=t)
                np.bitwise_or(ge, t, out=ge)
                np.bitwise_xor(slices[k], ~least[k], out=t)
                np.bitwise_and(eq, t, out=eq)
        np.bitwise_or(ge, eq, out=ge)
        self.free[shape] += [eq, t]
        return ge

    def give(self, *arrays: np.ndarray) -> None:
        for a in arrays:
            self.free[a.shape].append(a)


def slices_of(values: np.ndarray, width: int, unit: np.dtype) -> list[np.ndarray]:
    """Numbers as slices of so many units; places beyond them get the greatest number, which nothing reaches."""
    bits = max(int(values.max()).bit_length(), 1) + 1
    every = np.full(width * 8 * unit.itemsize, (1 << bits) - 1, np.int64)
    every[: len(values)] = values
    return [np.packbits((every >> k) & 1, bitorder="little").view(unit) for k in range(bits)]


def found_bits(bits: np.ndarray) -> tuple[np.ndarray, ...]:
    """Places of the bits that are set: those of their numbers by axis, then the bit."""
    at = np.nonzero(bits)
    b = np.unpackbits(bits[at].view(np.uint8).reshape(-1, bits.itemsize), axis=1, bitorder="little")
    i, j = np.nonzero(b)
    return (*(x[i] for x in at), j)


def counts_at(slices: list[np.ndarray], at: np.ndarray, bit: np.ndarray) -> np.ndarray:
    out, bit = np.zeros(len(at), np.int64), bit.astype(slices[0].dtype)
    for k, s in enumerate(slices):
        out |= ((s[at] >> bit) & slices[0].dtype.type(1)).astype(np.int64) << k
    return out


def needed(na: int, nb: np.ndarray, num: int, den: int) -> np.ndarray:
    """Grams in common for dice >= num/den, one at least."""
    return np.maximum(-(-num * (na + nb) // (2 * den)), 1)


def search(block: Block, ids: np.ndarray, least: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(places in ids, places in the block, common) where a word has `least` grams (one number a word of the block) in common or more."""
    n, width = 8 * UNIT.itemsize, block.parts.shape[1]
    lowest = np.full(width * n, ids.shape[1] + 1)
    lowest[: len(least)] = np.minimum(least, ids.shape[1] + 1)
    lowest = lowest.reshape(-1, n).min(1)
    coarse, fine = Counters(block.groups.dtype), Counters(UNIT)
    wanted, inside = slices_of(lowest, block.groups.shape[1], coarse.unit), slices_of(least, width, UNIT)
    flat, step = block.parts.reshape(-1), max(COUNTER // (8 * block.groups.shape[1]), 1)
    columns = np.ascontiguousarray(ids.T)
    starts = columns * width
    for s in range(0, len(ids), step):
        slices = coarse.count(block.groups, columns[:, s : s + step])
        bits = coarse.at_least(slices, wanted)
        rows, words, bit = found_bits(bits)
        coarse.give(bits, *slices)
        rows, groups = rows + s, words * 64 + bit
        for p in range(0, len(rows), PAIRS):
            r, g = rows[p : p + PAIRS], groups[p : p + PAIRS]
            slices = fine.count(flat, [start[r] + g for start in starts])
            bits = fine.at_least(slices, [x[g] for x in inside])
            at, bit = found_bits(bits)
            if len(at):
                yield r[at], g[at] * n + bit, counts_at(slices, at, bit)
            fine.give(bits, *slices)
            if len(r) < PAIRS:
                fine.free.pop((len(r),))


def near(x: dict[int, tuple[np.ndarray, np.ndarray]], y: dict[int, tuple[np.ndarray, np.ndarray]], num: int, den: int, larger: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray, int, np.ndarray, np.ndarray]]:
    """(places in x, places in y, na, nb, common) of all pairs with 2 den common >= num (na + nb); `larger` takes nb >= na only."""
    for block in blocks(y):
        for na, (at, codes) in x.items():
            # common <= min(na, nb) bounds the sizes in reach.
            ok = (block.n * (2 * den - num) >= num * na) & (na * (2 * den - num) >= num * block.n)
            if larger:
                ok &= block.n >= na
            if not ok.any():
                continue
            # What is out of reach needs more than there can be.
            least = np.where(ok, needed(na, block.n, num, den), na + 1)
            yield from ((at[r], block.at[c], na, block.n[c], k) for r, c, k in search(block, block.ids(codes), least))


def nearest(x: dict[int, tuple[np.ndarray, np.ndarray]], y: dict[int, tuple[np.ndarray, np.ndarray]], held: "Best", weight: np.ndarray, place: np.ndarray, top: int, steps: tuple[tuple[int, int], ...]) -> None:
    """Brings `held` up to date with the words of y, which have a weight and a place in the order of all words.

    A word starts at the threshold that its worst place allows and goes down while it has free places; those of the `top` best that
    are at or above a threshold end it. The last threshold is one common gram.
    """
    levels = [*steps, (0, 1)]
    values = np.array([n / d for n, d in levels])
    for block in blocks(y):
        for na, (at, codes) in x.items():
            full = held.worst[at]
            # Words whose places are taken go to the threshold at or below the worst one at once, and end there.
            start = np.where(full > 0, np.argmax(values[None, :] <= full[:, None], axis=1), 0)
            ids, left = block.ids(codes), np.ones(len(at), bool)
            for k, (num, den) in enumerate(levels):
                asked = np.flatnonzero(left & (start <= k))
                # Low thresholds find many pairs, which are held for so many words at a time.
                step = max(((FOUND if 2 * num >= den else FOUND // 8) // len(block.at)), 1)
                for rows in (asked[s : s + step] for s in range(0, len(asked), step)):
                    found = list(search(block, ids[rows], needed(na, block.n, num, den)))
                    r, c, common = (np.concatenate(v) for v in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
                    dice = 2 * common / (na + block.n[c]).astype(np.float64)
                    # A word's rows of a lower threshold hold those of the higher ones: only its last ones are kept.
                    reached = np.bincount(r[dice >= values[k]], minlength=len(rows)) >= top
                    ended = reached | (full[rows] >= values[k]) | (k + 1 == len(levels))
                    keep = ended[r] & (dice >= full[rows[r]])
                    held.add(at[rows[r[keep]]], dice[keep], weight[block.at[c[keep]]], place[block.at[c[keep]]])
                    left[rows[ended]] = False
        held.settle()


class Best:
    """The `top` best of each word by dice, then weight, then place."""

    def __init__(self, words: int, top: int):
        self.top, self.worst = top, np.zeros(words)
        self.parts = [(np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64))]
        self.rows = 0

    def add(self, *columns: np.ndarray) -> None:
        self.parts.append(columns)
        self.rows += len(columns[0])
        if self.rows > 1 << 21:
            self.settle()

    def settle(self) -> None:
        if len(self.parts) > 1:
            word, dice, weight, place = (np.concatenate(c) for c in zip(*self.parts, strict=True))
            order = np.lexsort((place, -weight, -dice, word))
            word, dice, weight, place = (c[order] for c in (word, dice, weight, place))
            rank = np.arange(len(word)) - np.searchsorted(word, word)
            last = rank == self.top - 1
            self.worst[word[last]] = dice[last]
            keep = rank < self.top
            self.parts, self.rows = [tuple(c[keep] for c in (word, dice, weight, place))], 0

    def result(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(word, rank from 1, dice, place)."""
        self.settle()
        word, dice, _, place = self.parts[0]
        return word, np.arange(len(word)) - np.searchsorted(word, word) + 1, dice, place


def forest(a: np.ndarray, b: np.ndarray, height: np.ndarray, nodes: int) -> np.ndarray:
    """Places of the edges of the minimum spanning forest in the total order (height, a, b), a < b numbered by name."""
    # Few heights are different, so an edge is one number where its parts fit.
    levels, level = np.unique(height, return_inverse=True)
    if len(levels) * nodes * nodes < 1 << 63:
        order = np.argsort((level * nodes + a) * nodes + b)
    else:
        order = np.lexsort((b, a, level))
    a, b, key = a[order], b[order], np.arange(len(order))
    own, picked, none = np.arange(nodes), [], len(order)
    x, y = a, b
    while len(key):
        # Keys fall, so the last one that is written is the least.
        best, other = np.full(nodes, none), np.full(nodes, none)
        best[x[::-1]], other[y[::-1]] = key[::-1], key[::-1]
        best = np.minimum(best, other)
        roots = np.flatnonzero(best < none)
        edge = best[roots]
        picked.append(np.unique(edge))
        to = np.arange(nodes)
        to[roots] = own[a[edge]] + own[b[edge]] - roots
        # Two that took the same edge point at each other: the smaller one stays.
        both = (to[to] == np.arange(nodes)) & (np.arange(nodes) < to)
        to[both] = np.flatnonzero(both)
        while True:
            far = to[to]
            if (far == to).all():
                break
            to = far
        own = to[own]
        x, y = own[a[key]], own[b[key]]
        left = x != y
        key, x, y = key[left], x[left], y[left]
    return order[np.concatenate(picked)] if picked else order[:0]


def labels(a: np.ndarray, b: np.ndarray, nodes: int) -> np.ndarray:
    """The smallest node that each node reaches by edges (a, b)."""
    to = np.arange(nodes)
    while True:
        last = to.copy()
        low = np.minimum(to[a], to[b])
        np.minimum.at(to, last[a], low)
        np.minimum.at(to, last[b], low)
        to = to[to]
        if (to == last).all():
            return to


def chunked(words: DataFrame, by: tuple[str, ...], name: str, *rest: str) -> DataFrame:
    """Distinct words as (by, chunk, words, rest): arrays in the order of all words, at most WORDS of a key a row."""
    parts = int(words.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = min(max(-(-words.count() // (2 * parts)), 1024), WORDS)
    placed = words.sort(*by, name).select(*by, name, *rest, F.monotonically_increasing_id().alias("at"))
    held = placed.groupBy(*by, F.floor(F.col("at") / size).cast("long").alias("chunk")).agg(F.array_sort(F.collect_list(F.struct("at", name, *rest))).alias("s"))
    return materialised(held.select(*by, "chunk", F.col(f"s.{name}").alias("words"), *(F.col(f"s.{r}").alias(r) for r in rest)), "chunks")


def cells(x: DataFrame, y: DataFrame | None, by: tuple[str, ...], whole: bool) -> DataFrame:
    """Chunks of x and y as rows (by, i, j, part, words, rest) that are dealt and sorted for reading in this order.

    `whole` keeps each chunk of x with all chunks of y: its row, of j = -1, leads, and those of about its own place in the order
    of words are next, as they hold most words alike. Else each pair of chunks is a cell of its
    own, of two rows (part 0, 1); without y, those are the pairs i <= j of x with itself.
    """
    other = x if y is None else y
    names, parts = ["words", *other.columns[len(by) + 2 :]], int(x.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rest = [F.col(c) if c in x.columns else F.lit(None).cast(other.schema[c].dataType).alias(c) for c in names]
    i, j = x.select(*by, F.col("chunk").alias("i")), other.select(*by, F.col("chunk").alias("j"))
    if whole:
        i, j = (c.withColumn(f"at_{c.columns[-1]}", F.percent_rank().over(Window.partitionBy(*by).orderBy(c.columns[-1]))) for c in (i, j))
    pairs = i.join(j, list(by)) if by else i.crossJoin(j)
    pairs = pairs.select(*by, "i", "j", (F.abs(F.col("at_i") - F.col("at_j")) if whole else F.lit(0.0)).alias("turn"))
    right = pairs.join(other.withColumnRenamed("chunk", "j"), [*by, "j"])
    left = x.select(*by, F.col("chunk").alias("i"), *rest)
    if whole:
        left = left.withColumn("j", F.lit(-1).cast("long"))
    else:
        left = left.join(j, list(by)) if by else left.crossJoin(j)
    rows = left.select(*by, "i", "j", F.lit(-1.0).alias("turn"), F.lit(0).alias("part"), *names).unionByName(right.select(*by, "i", "j", "turn", F.lit(1).alias("part"), *names))
    if y is None:
        rows = rows.where("i <= j")
    per = x.groupBy(*by).agg(F.count("*").alias("n")).agg(F.sum("n" if whole else F.col("n") * (F.col("n") + 1) / 2)).first()[0] or 1
    key = [*by, "i"] if whole else [*by, "i", "j"]
    return rows.repartition(max(parts, min(int(per), 20 * parts)), *key).sortWithinPartitions(*key, "turn", "j", "part")


def _column(values: list, index: np.ndarray) -> pa.Array:
    return pa.array(values, pa.string()).take(pa.array(index))


def join_cells(words: DataFrame, num: int, den: int, order: int, pad: str, by: tuple[str, ...], name: str, trees: bool) -> DataFrame:
    """(by, a, b, common, na, nb), a < b, of all pairs with dice >= num/den; `trees` keeps those of each cell's minimum
    spanning forest by (1 - dice, a, b) only, which hold the forest of all pairs."""
    keyed = [F.col(c).cast("string").alias(c) for c in by]
    known = words.where(" AND ".join(f"{c} IS NOT NULL" for c in (*by, name))).select(*keyed, F.col(name).alias("term")).distinct()
    held = chunked(known, by, "term")
    schema = ", ".join([*(f"{c} string" for c in by), "a string, b string, common int, na int, nb int"])

    def one(key: list, x: list[str], y: list[str] | None) -> Iterator[pa.RecordBatch]:
        names = x if y is None else x + y
        first, moved = gram_codes(x, order, pad), 0 if y is None else len(x)
        both = [(first, first, True)] if y is None else [(first, gram_codes(y, order, pad), False)]
        parts, rows, linked = [], 0, []

        def kept() -> tuple[np.ndarray, ...]:
            a, b, common, na, nb = (np.concatenate(c) for c in zip(*parts, strict=True))
            if trees:
                least = forest(a, b, 1 - 2 * common / (na + nb), len(names))
                a, b, common, na, nb = a[least], b[least], common[least], na[least], nb[least]
            return a, b, common, na, nb

        def out() -> Iterator[pa.RecordBatch]:
            a, b, common, na, nb = kept()
            if len(a):
                columns = [pa.array([k] * len(a), pa.string()) for k in key] + [_column(names, a), _column(names, b), *(pa.array(v.astype(np.int32)) for v in (common, na, nb))]
                yield pa.RecordBatch.from_arrays(columns, names=[*by, "a", "b", "common", "na", "nb"])

        for u, v, larger in both:
            for a, b, na, nb, common in near(u, v, num, den, larger):
                n, b = np.full(len(a), na), b + moved
                if larger:  # pairs of one size come twice
                    use = (nb > na) | (a < b)
                    a, b, n, nb, common = a[use], b[use], n[use], nb[use], common[use]
                for height, to in linked:  # a path of lower edges leaves the edge out of the forest
                    use = (to[a] != to[b]) | (2 * common >= (1 - height - 1e-9) * (n + nb))
                    a, b, n, nb, common = a[use], b[use], n[use], nb[use], common[use]
                swap = a > b
                parts.append((np.where(swap, b, a), np.where(swap, a, b), common, np.where(swap, nb, n), np.where(swap, n, nb)))
                rows += len(a)
                if rows > EDGES + (len(parts[0][0]) if trees else 0):
                    if trees:
                        parts = [kept()]
                        rows = len(parts[0][0])
                        ta, tb, tc, tna, tnb = parts[0]
                        low = [(h, 1 - 2 * tc / (tna + tnb) <= h) for h in HEIGHTS]
                        linked = [(h, labels(ta[at], tb[at], len(names))) for h, at in low]
                    else:
                        yield from out()
                        parts, rows = [], 0
        if parts:
            yield from out()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        x = None
        for batch in batches:
            for row in range(batch.num_rows):
                at = {c: batch.column(c)[row].as_py() for c in (*by, "i", "j", "part")}
                here = batch.column("words")[row].as_py()
                key = [at[c] for c in by]
                if at["part"] == 0:
                    x = here
                else:
                    yield from one(key, x, None if at["i"] == at["j"] else here)

    found = cells(held, None, by, False).mapInArrow(run, schema)
    return found.select(*(F.col(c).cast(words.schema[c].dataType).alias(c) for c in by), "a", "b", "common", "na", "nb")


def best_cells(words: DataFrame, lexicon: DataFrame, order: int, pad: str, top: int, by: tuple[str, ...], steps: tuple[tuple[int, int], ...]) -> DataFrame:
    """(by, word, rank, term, dice): the `top` best of lexicon (by, term, cnt) that share a gram, by dice, then count, then name."""
    keyed = [F.col(c).cast("string").alias(c) for c in by]

    def known(df: DataFrame, name: str, *rest) -> DataFrame:
        return df.where(" AND ".join(f"{c} IS NOT NULL" for c in (*by, name))).select(*keyed, name, *rest)

    asked = chunked(known(words, "word").distinct(), by, "word")
    lex = chunked(known(lexicon, "term", F.col("cnt").cast("long").alias("cnt")), by, "term", "cnt")
    schema = ", ".join([*(f"{c} string" for c in by), "word string, rank int, term string, dice double"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, x, held, names = None, [], None, {}

        def out() -> Iterator[pa.RecordBatch]:
            word, rank, dice, place = held.result()
            for s in range(0, len(word), 50_000):
                w, p = word[s : s + 50_000], place[s : s + 50_000]
                columns = [pa.array([k] * len(w), pa.string()) for k in key] + [_column(x, w), pa.array(rank[s : s + 50_000].astype(np.int32)), pa.array([names[v] for v in p.tolist()], pa.string()), pa.array(dice[s : s + 50_000])]
                yield pa.RecordBatch.from_arrays(columns, names=[*by, "word", "rank", "term", "dice"])

        for batch in batches:
            for row in range(batch.num_rows):
                at = {c: batch.column(c)[row].as_py() for c in (*by, "j", "part")}
                here = batch.column("words")[row].as_py()
                if at["part"] == 0:
                    if held is not None:
                        yield from out()
                    key, x, names = [at[c] for c in by], here, {}
                    codes, held = gram_codes(x, order, pad), Best(len(x), top)
                else:
                    place = at["j"] * 65_536 + np.arange(len(here))
                    nearest(codes, gram_codes(here, order, pad), held, np.array(batch.column("cnt")[row].as_py(), np.int64), place, top, steps)
                    # Only the names that still lead are kept.
                    best = held.parts[0][3]
                    names = {p: names[p] if p in names else here[p - at["j"] * 65_536] for p in np.unique(best).tolist()}
        if held is not None:
            yield from out()

    found = cells(asked, lex, by, True).mapInArrow(run, schema)
    return found.select(*(F.col(c).cast(words.schema[c].dataType).alias(c) for c in by), "word", "rank", "term", "dice")

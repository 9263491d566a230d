"""Near-duplicate groups by a signature-coordinate inverted join.

1. A text's set is its distinct word shingles as 64-bit hashes; its signature has COORDINATES least values under as many
   hash functions. Texts with equal sets are one node, named by their smallest doc_id: copies never multiply.
2. Nodes are posted under each (coordinate, value) pair. Two nodes are candidates when MATCHES coordinates agree. Of any
   two such nodes, each has a common pair among its COORDINATES - MATCHES + 1 rarest ones, so longer lists are skipped: this
   prefix is taken in order of list length, and a list of one node counts as used up.
3. In the first merge, each node is held against one leader per list of its prefix (the node with the least hash for this
   list); links are confirmed on the full sets. In the second, only lists whose nodes are still in several components
   remain; their nodes meet block against block. Agreeing coordinates are counted on the signatures, a pair counts in its
   smallest common list only, and the nodes with a pair above the threshold bring their full sets to that cell, where all
   their pairs are confirmed at once. No row is made for a pair, only for a link that joins two components of the cell;
   a pair is left out only when its nodes are connected already.
4. Components come from contraction rounds over the links, each written to the shared folder.

A list with a third of all nodes is joined by its key under Spark's skew handling and met in blocks; it's never collected
into one task. A link of similarity s or more is missed only if fewer than MATCHES of its coordinates agree (about 1e-8 at
0.85, 3e-7 at 0.8).

Defined results: null, empty and blank texts have the empty set and are linked with nothing; rows of one doc_id are one
document, linked by any of their texts; a row with a null doc_id has its set's component, or null where no other row has
that set, and links nothing by itself; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, written

COORDINATES, MATCHES = 32, 14
#: Nodes and shingles of a block, at most about.
BLOCK, BLOCK_SHINGLES = 1024, 1_000_000
WORD_MEMORY = 500_000
_MASK = (1 << 64) - 1
_odd = np.random.default_rng(20240101).integers(1, 1 << 63, 2 * COORDINATES + 8, dtype=np.uint64) | np.uint64(1)


class _WordHashes(dict):
    """64-bit hashes of words, remembered up to a bound."""

    def __missing__(self, word: bytes) -> int:
        h = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        if len(self) >= WORD_MEMORY:
            self.clear()
        self[word] = h
        return h


_words = _WordHashes()


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """Sorted distinct hashes of the `width`-word shingles; of the whole sequence where that is shorter."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))
    n = min(width, len(words))
    out = np.zeros(len(words) - n + 1, np.uint64)
    for i in range(n):
        out = _mix(out + h[i : len(words) - n + 1 + i] * _odd[2 * COORDINATES + i % 8] + np.uint64(i + n))
    return np.unique(out)


def signature(hashes: np.ndarray) -> np.ndarray:
    """Least value of each coordinate's hash."""
    out = np.full(COORDINATES, _MASK, np.uint64)
    for start in range(0, len(hashes), 2048):
        y = (hashes[None, start : start + 2048] ^ _odd[:COORDINATES, None]) * _odd[COORDINATES : 2 * COORDINATES, None]
        y ^= y >> np.uint64(32)
        out = np.minimum(out, y.min(1))
    return out


def _fingerprint(raw: bytes) -> bytes | None:
    return hashlib.blake2b(raw, digest_size=16).digest() if raw else None


def _sets(docs: DataFrame, width: int) -> DataFrame:
    """doc_id, fp (16 bytes of the set), n_shingles, sig per row."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps, sizes, sigs = [], [], []
            for text in batch.column(1):
                s = shingle_set(text.as_py() or b"", width)
                fps.append(_fingerprint(s.tobytes()))
                sizes.append(len(s))
                sigs.append(signature(s).view(np.int64))
            flat = np.concatenate([np.empty(0, np.int64), *sigs])
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, COORDINATES, dtype=np.int32)), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.binary()), pa.array(sizes, pa.int64()), lists], names=["doc_id", "fp", "n_shingles", "sig"])

    return docs.mapInArrow(of, "doc_id long, fp binary, n_shingles long, sig array<long>")


def _full_sets(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(node, fp, shingles) of the nodes in `wanted` (doc_id), made again from their texts; a row per node and set."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [shingle_set(t.as_py() or b"", width).tobytes() for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(map(_fingerprint, raw), pa.binary()), pa.array(raw, pa.binary())], names=["node", "fp", "shingles"])

    made = docs.join(wanted, "doc_id", "left_semi").select("doc_id", "text").mapInArrow(of, "node long, fp binary, shingles binary")
    return made.groupBy("node", "fp").agg(F.first("shingles").alias("shingles"))


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The (a, b) whose full sets are similar enough."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                a, b = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
                    keep.append(False)
                    continue
                common = len(np.intersect1d(a, b, assume_unique=True))
                keep.append(100 * common >= percent * (len(a) + len(b) - common))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    held = pairs.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("y")), "b")
    return held.select("a", "b", "x", "y").mapInArrow(check, "a long, b long")


def components(links: DataFrame, label: str = "components") -> DataFrame:
    """(node, component) for the nodes of links (a, b): component is the smallest node reachable.

    Each round points every node at its smallest neighbour, follows pointers, and keeps the links between different
    pointers; a component loses at least half of its names a round.
    """
    edges = written(links.select("a", "b").where("a <> b").distinct(), f"{label}-links")
    mapping = None
    while edges.take(1):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        to = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("to")).select(F.col("a").alias("node"), "to")
        to = written(to, f"{label}-to")
        for _ in range(2):
            hop = to.select(F.col("node").alias("to"), F.col("to").alias("far"))
            to = to.join(hop, "to").select("node", F.col("far").alias("to"))
        to = written(to, f"{label}-to")
        if mapping is None:
            mapping = to.withColumnRenamed("to", "component")
        else:
            step = to.select(F.col("node").alias("component"), "to")
            mapping = mapping.join(step, "component", "left").select("node", F.coalesce("to", "component").alias("component"))
        mapping = written(mapping, f"{label}-names")
        a, b = to.select(F.col("node").alias("a"), F.col("to").alias("x")), to.select(F.col("node").alias("b"), F.col("to").alias("y"))
        edges = written(edges.join(a, "a").join(b, "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), f"{label}-links")
    if mapping is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return mapping


def _by_cell(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
    """Rows (key, i, j, block, ...) of one cell after the other; they come sorted by cell."""
    held: list[tuple] = []
    for batch in batches:
        for r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if held and held[0][:3] != r[:3]:
                yield held
                held = []
            held.append(r)
    if held:
        yield held


def _sides(rows: list[tuple]) -> tuple[list[tuple], list[tuple], bool]:
    """The rows of block i and of block j; the same rows where the blocks are one."""
    same = rows[0][1] == rows[0][2]
    left = [r for r in rows if r[3] == r[1]]
    return left, left if same else [r for r in rows if r[3] == r[2]], same


def _candidates(cells: DataFrame) -> DataFrame:
    """The rows of cells that have a partner there: MATCHES agreeing coordinates, another component, and no smaller list in common."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _by_cell(batches):
            left, right, same = _sides(rows)
            found: dict[tuple[int, int], tuple] = {}
            if left and right:
                sigs, nodes, comps = np.array([r[6] for r in right], np.int64), np.array([r[4] for r in right]), np.array([r[5] for r in right])
                width = COORDINATES - MATCHES + 1
                lists = np.array([r[7] + [rows[0][0]] * (width - len(r[7])) for r in right], np.int64)
                for k, r in enumerate(left):
                    near = np.flatnonzero((comps != r[5]) & (nodes != r[4]) & ((sigs == np.array(r[6], np.int64)).sum(1) >= MATCHES))
                    near = near[near > k] if same else near
                    for smaller in [x for x in r[7] if x < r[0]] if len(near) else ():
                        near = near[~(lists[near] == smaller).any(1)]
                    if len(near):
                        found[r[3], r[4]] = r
                        found |= {(right[o][3], right[o][4]): right[o] for o in near}
            cols = list(zip(*(r[:6] for r in found.values()), strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64(), *[pa.int32()] * 3, pa.int64(), pa.int64()], strict=True)], names=["key", "i", "j", "block", "node", "component"])

    return cells.mapInArrow(of, "key long, i int, j int, block int, node long, component long")


def _linked(cells: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between components in each cell, by the full sets; a link between nodes that a cell has joined is left out."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _by_cell(batches):
            left, right, same = _sides(rows)
            if not left or not right:
                continue
            every = left if same else left + right
            sets = [np.frombuffer(r[6], np.uint64) for r in every]
            sizes = np.array([len(x) for x in sets])
            code = np.unique(np.concatenate(sets), return_inverse=True)[1]
            starts = np.concatenate([[0], np.cumsum(sizes)])
            first = 0 if same else len(left)
            codes, offsets = code[starts[first] :], starts[first:-1] - starts[first]
            mark = np.zeros(int(code.max()) + 1, bool)
            joined: dict[int, int] = {}

            def root(c: int, joined: dict[int, int] = joined) -> int:
                while c in joined:
                    c = joined[c]
                return c

            links = []
            for k, r in enumerate(left):
                own = code[starts[k] : starts[k + 1]]
                mark[own] = True
                common = np.add.reduceat(mark[codes], offsets, dtype=np.int64)
                mark[own] = False
                good = np.flatnonzero(100 * common >= percent * (sizes[k] + sizes[first:] - common))
                for o in good[good > k].tolist() if same else good.tolist():
                    x, y = root(r[5]), root(right[o][5])
                    if x != y:
                        joined[max(x, y)] = min(x, y)
                        links.append((min(r[4], right[o][4]), max(r[4], right[o][4])))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in links], pa.int64()), pa.array([x[1] for x in links], pa.int64())], names=["a", "b"])

    return cells.mapInArrow(of, "a long, b long")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document: doc_id, n_shingles, component_id (smallest doc_id reachable over links), kept (it's that document).

    Links: percent% similarity (Jaccard) or more of the sets of `width`-word shingles.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    rows = written(_sets(texts, width), "signatures")
    nodes = rows.where("fp IS NOT NULL AND doc_id IS NOT NULL").groupBy("fp").agg(F.min(F.struct("doc_id", "sig")).alias("m"))
    nodes = written(nodes.select("fp", F.col("m.doc_id").alias("node"), F.col("m.sig").alias("sig")), "nodes")

    # Lists of two nodes or more, with length and leader; then each node's prefix of the shortest lists.
    posted = nodes.select("node", F.posexplode("sig").alias("c", "v")).select("node", F.xxhash64("c", "v").alias("key"))
    lists = posted.groupBy("key").agg(F.count("*").alias("n"), F.min(F.struct(F.xxhash64("key", "node").alias("h"), F.col("node").alias("leader"))).alias("m")).where("n > 1")
    lists = written(lists.select("key", "n", "m.leader"), "lists")
    shared = posted.join(lists, "key").groupBy("node").agg(F.sort_array(F.collect_list(F.struct("n", "key", "leader"))).alias("lists"))
    prefix = F.slice("lists", F.lit(1), F.greatest(F.lit(0), F.size("lists") - (MATCHES - 1)))
    used = shared.where(F.size("lists") >= MATCHES).select("node", prefix.alias("lists"))
    used = written(used.select("node", F.col("lists.key").alias("keys"), F.explode("lists").alias("l")).select("node", "keys", "l.key", "l.leader"), "prefixes")

    stars = used.where("node <> leader").select(F.least("node", "leader").alias("a"), F.greatest("node", "leader").alias("b")).distinct()
    sets = written(_full_sets(texts, used.select(F.col("node").alias("doc_id")).distinct(), width), "shingles")
    first = written(_confirmed(stars, sets, percent), "links")
    named = components(first, "stars")

    # What is left: lists whose nodes are in several components, met block by block.
    placed = used.select("node", "keys", "key").join(named, "node", "left").withColumn("component", F.coalesce("component", "node"))
    placed = written(placed, "placed")
    sized = placed.join(rows.groupBy(F.col("doc_id").alias("node")).agg(F.max("n_shingles").alias("n_shingles")), "node")
    mixed = sized.groupBy("key").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("held"), F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi")
    mixed = mixed.select("key", F.greatest(F.ceil(F.col("n") / BLOCK), F.ceil(F.col("held") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    apart = placed.join(mixed, "key").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    apart = apart.join(nodes.select("node", "sig"), "node").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    cells = apart.select("key", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "node", "component", "sig", "keys")
    cells = cells.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    partnered = written(_candidates(cells), "cells")
    full = partnered.join(sets.select("node", "shingles"), "node").select("key", "i", "j", "block", "node", "component", "shingles")
    second = written(_linked(full.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j"), percent), "more-links")
    final = components(first.unionByName(second), "all") if second.take(1) else named

    owner = nodes.join(final, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return with_groups(rows, owner)


def with_groups(rows: DataFrame, owner: DataFrame) -> DataFrame:
    """Every row with its component; the hot fingerprints of a big group of copies are salted."""
    salts = 8
    spread = owner.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    salted = rows.select("doc_id", "fp", "n_shingles").withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
    out = salted.join(spread, ["fp", "salt"], "left")
    component = F.coalesce("component_id", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.col("fp").isNull()).alias("kept"))


def op2_minhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), width=3, percent=85)


def deduplicated(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """`docs` with one document of each group: the one with the smallest id, all its columns as they are.

    Rows that repeat a kept id stay (they are that document); a row with a null id goes where its text's set belongs to a
    document with an id, and stays otherwise; texts without words stay.
    """
    groups = near_duplicates(docs, width, percent, id_col, text_col)
    dropped = groups.where("doc_id IS NOT NULL AND NOT kept").select(F.col("doc_id").alias("_dropped")).distinct()
    named = docs.join(dropped, F.col(f"`{id_col}`").cast("long") == F.col("_dropped"), "left_anti")
    unnamed = docs.where(F.col(f"`{id_col}`").cast("long").isNull())
    if not unnamed.take(1):
        return named
    text = F.col(f"`{text_col}`").cast("binary")
    held = docs.where(F.col(f"`{id_col}`").cast("long").isNotNull()).select(_set_print(text, width).alias("_set")).where("_set IS NOT NULL").distinct()
    rest = unnamed.withColumn("_set", _set_print(text, width)).join(held, "_set", "left_anti").drop("_set")
    return named.where(F.col(f"`{id_col}`").cast("long").isNotNull()).unionByName(rest)


def _set_print(text, width: int):
    """The fingerprint of a text's shingle set as a column; null for the empty set."""

    @F.pandas_udf("binary")
    def made(raw: pd.Series) -> pd.Series:
        return raw.map(lambda t: _fingerprint(shingle_set(bytes(t or b""), width).tobytes()))

    return made(text)

"""Streams of object codes: classes of features, grams of streams, similarity; text shapes as codes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..sources.io import materialised
from . import textgrams
from .vectors import vector_sim

#: Rows (query, code, count) that every task holds at most; codes at most whose counts are multiplied as a full matrix.
HELD_CODES, FULL_CODES = 4_000_000, 1024

#: Letter shapes (fixed values): A ascender, D descender, x plain, i with a mark above.
SHAPE_LETTERS = "bdfhkltßgjpqyçacemnorsuvwxziéèêëáàâäíìîïóòôöúùûüñ"
SHAPE_CODES = "AAAAAAAADDDDDDxxxxxxxxxxxxxiiiiiiiiiiiiiiiiiiiiiii"


def shape_code(col: Column) -> Column:
    """Letters as their shapes: what an image shows of a text without recognising it."""
    return F.translate(F.lower(col), SHAPE_LETTERS, SHAPE_CODES)


def code_grams(df: DataFrame, key: str, order: list[str], code: str, n: int = 3) -> DataFrame:
    """(doc_id, gram, c): grams of n codes of each key's stream, in the order of columns `order`."""
    w = Window.partitionBy(key).orderBy(*order)
    codes = [F.col(code), *(F.lead(code, i).over(w) for i in range(1, n))]
    rows = df.select(F.col(key).alias("doc_id"), codes[-1].alias("last"), F.concat_ws(" ", *codes).alias("gram"))
    return rows.where("last IS NOT NULL").groupBy("doc_id", "gram").agg(F.count("*").alias("c"))


def code_vectors(grams: DataFrame) -> DataFrame:
    return grams.withColumn("w", F.col("c") / F.sum("c").over(Window.partitionBy("doc_id")).cast("double")).select("doc_id", "gram", "w", "c")


def code_similarity(queries: DataFrame, vectors: DataFrame, kind: str = "scalar") -> DataFrame:
    """(a, b, sim) of query streams against all, a <> b."""
    return vector_sim(queries, vectors, kind).where("a <> b")


def nearest_shapes(docs: DataFrame, asked: Column, k: int = 5) -> DataFrame | None:
    """(a, b, sim) with the `k` best texts b of each task for each text a of docs (doc_id, text) with `asked`, by `sim` rounded to 9 digits,
    then b, as `code_similarity` of word shapes has them; None where the asked texts have too many codes to hold."""
    rows = docs.where("doc_id IS NOT NULL").select("doc_id", shape_code(F.array_join(tokens(F.col("text")), " ")).alias("words"))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, c, _ in textgrams.texts(batches):
            yield pa.RecordBatch.from_arrays([pa.array([key] * len(c), pa.int64()), pa.array(c.keys(), pa.string()), pa.array(c.values(), pa.int64())], names=["a", "gram", "c"])

    def dealt(x: DataFrame) -> DataFrame:
        return x.repartition("doc_id").sortWithinPartitions("doc_id")

    held = materialised(dealt(rows.where(asked)).mapInArrow(counted, "a long, gram string, c long"), "shapes")
    if held.count() > HELD_CODES:
        return None
    got = held.toArrow()
    ids, column = np.unique(got["a"].to_numpy(), return_inverse=True)
    codes = got["gram"].combine_chunks().dictionary_encode()
    row, times = codes.indices.to_numpy(), got["c"].to_numpy().astype(np.float64)
    order = np.argsort(row, kind="stable")
    names = codes.dictionary.to_pylist()
    shared = docs.sparkSession.sparkContext.broadcast((ids, names, np.searchsorted(row[order], np.arange(len(names) + 1)), column[order].astype(np.int32), times[order], np.bincount(column, times, len(ids))))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, names, edges, column, times, total = shared.value
        place, size = {g: i for i, g in enumerate(names)}, np.diff(edges)
        # Codes of many asked texts are multiplied as a matrix, the others one by one.
        often = np.argsort(-size, kind="stable")[:FULL_CODES]
        often = often[size[often] * 32 > len(ids)]
        full, at = np.zeros((len(often), len(ids))), np.full(len(names), -1)
        at[often] = np.arange(len(often))
        for i, g in enumerate(often.tolist()):
            full[i, column[edges[g] : edges[g + 1]]] = times[edges[g] : edges[g + 1]]
        best: list[list[tuple]] = [[] for _ in ids]
        least = np.zeros(len(ids))

        def meet(pool: list[tuple]) -> None:
            owner = np.repeat(np.arange(len(pool)), [len(g) for _, g, _, _ in pool])
            gram, n = np.concatenate([g for _, g, _, _ in pool]), np.concatenate([c for _, _, c, _ in pool])
            many = at[gram] >= 0
            counts = np.zeros((len(pool), len(often)))
            counts[owner[many], at[gram[many]]] = n[many]
            gram, n, owner = gram[~many], n[~many], owner[~many]
            width = size[gram]
            hit = np.repeat(edges[gram] - np.cumsum(width) + width, width) + np.arange(width.sum())
            rest = np.bincount(np.repeat(owner, width) * len(ids) + column[hit], np.repeat(n, width) * times[hit], len(pool) * len(ids))
            # Sums of whole numbers, and one division.
            sims = (counts @ full + rest.reshape(len(pool), -1)) / (total * np.array([t for _, _, _, t in pool])[:, None])
            rounded = np.floor(sims * 1e9 + 0.5)
            found, asks = np.nonzero((sims > 0) & (rounded >= least))
            for i, j in zip(found.tolist(), asks.tolist(), strict=True):
                b = pool[i][0]
                if b != ids[j]:
                    best[j].append((-rounded[i, j], b, sims[i, j]))
            for j in np.unique(asks).tolist():
                best[j] = sorted(best[j])[:k]
                if len(best[j]) == k:
                    least[j] = -best[j][-1][0]

        pool = []
        for key, c, _ in textgrams.texts(batches):
            known = [(place[g], n) for g, n in c.items() if g in place]
            if known:
                g, n = zip(*known, strict=True)
                pool.append((key, np.array(g), np.array(n, np.float64), float(sum(c.values()))))
            if len(pool) == textgrams.TEXTS:
                meet(pool)
                pool = []
        if pool and len(ids):
            meet(pool)
        out = [(int(a), b, float(sim)) for a, found in zip(ids, best, strict=True) for _, b, sim in found]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["a", "b", "sim"])

    return dealt(rows).mapInArrow(of, "a long, b long, sim double")


def assign_classes(embeddings: DataFrame, k: int = 10, seed: int = 7) -> DataFrame:
    """(vec_id, label, code) of feature vectors by k-means: the unsupervised classifier of objects."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = embeddings.select("vec_id", "label", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"))
    return KMeans(k=k, seed=seed, predictionCol="code").fit(rows).transform(rows).select("vec_id", "label", "code")


def lloyd_classes(embeddings: DataFrame, k: int = 8, rounds: int = 3) -> DataFrame:
    """(vec_id, code) by k-means from the first k vectors, a fixed number of rounds, so that reruns and other engines agree.

    Centres are k rows, broadcast; a round is one aggregate by (code, place). Ties go to the smallest code; a class that
    loses all vectors keeps its centre.
    """
    rows = embeddings.select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    centres = rows.where(F.col("vec_id") < k).select(F.col("vec_id").cast("int").alias("code"), F.col("v").alias("m"))
    for i in range(rounds + 1):
        far = F.aggregate(F.zip_with("v", "m", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, d: s + d)
        best = rows.crossJoin(F.broadcast(centres)).groupBy("vec_id").agg(F.min(F.struct(F.round(far, 6).alias("d"), "code")).alias("b"))
        codes = best.select("vec_id", F.col("b.code").alias("code"))
        if i < rounds:
            parts = rows.join(codes, "vec_id").select("code", F.posexplode("v").alias("at", "x")).groupBy("code", "at").agg(F.round(F.avg("x"), 9).alias("x"))
            moved = parts.groupBy("code").agg(F.array_sort(F.collect_list(F.struct("at", "x"))).alias("p")).select("code", F.transform("p", lambda s: s["x"]).alias("n"))
            centres = materialised(centres.join(moved, "code", "left").select("code", F.coalesce("n", "m").alias("m")), "centres")
    return codes


def block_streams(classes: DataFrame, size: int = 50) -> DataFrame:
    """(stream_id, pos, code): streams of `size` objects in the order of their ids."""
    return classes.select(F.floor(F.col("vec_id") / size).alias("stream_id"), (F.col("vec_id") % size).alias("pos"), F.col("code").cast("string").alias("code"))

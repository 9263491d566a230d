"""Harmonic packing of token sequences.

Lengths fall into reciprocal-capacity classes: class k holds pieces of capacity / 2^k tokens, and each of its bins takes
exactly 2^k of them, so bins of a class fill without regard to any other class. A document is cut into whole capacities and
then, by the binary digits of its rest, into at most one piece per class. A worker numbers its own pieces class by class;
prefix sums over the workers' class counts turn these into bins, so no worker waits for another and no document moves. The
last bin of a class, with m < 2^k pieces, becomes one sequence for each binary digit of m: its length is a power of two
and it needs no padding.

Defined results: null text is the empty text (its end id alone is one piece); rows that repeat a doc_id are packed one
by one, each with its own start from 0; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import subword
from .common import scratch, table

PIECES = "part int, doc_id long, doc_tokens long, start long, length long, ids_crc32 long, class int, local long"


def piece_lengths(n_tokens: int, capacity: int) -> list[tuple[int, int]]:
    """(length, class) of the pieces of a document, in order: whole capacities, then falling powers of two."""
    if capacity < 1 or capacity & (capacity - 1):
        raise ValueError("the capacity must be a power of two")
    rest, top = n_tokens % capacity, capacity.bit_length() - 1
    return [(capacity, 0)] * (n_tokens // capacity) + [(1 << b, top - b) for b in range(top - 1, -1, -1) if rest >> b & 1]


def cut_documents(docs: DataFrame, tokenizer: str, end_id: int, capacity: int, path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Encodes and cuts every document and writes its pieces with their number within worker and class under `path`."""
    spark = docs.sparkSession
    schema = PIECES + (", ids binary" if with_ids else "")
    names = ["part", "doc_id", "doc_tokens", "start", "length", "ids_crc32", "class", "local"] + ["ids"] * with_ids
    kinds = [pa.int32(), *[pa.int64()] * 5, pa.int32(), pa.int64(), *[pa.binary()] * with_ids]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, memory = TaskContext.get().partitionId(), subword.cache(tokenizer)
        end = memory._pack([end_id])
        seen = [0] * capacity.bit_length()
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, texts in subword.text_groups(batch.column(1)):
                cols: list[list] = [[] for _ in names[1:]]
                for i, raw in enumerate(memory.documents([t or b"" for t in texts])):
                    ids = np.frombuffer(raw + end, memory.dtype).astype("<u4")
                    whole, at = ids.tobytes(), 0
                    for length, k in piece_lengths(len(ids), capacity):
                        piece = whole[4 * at : 4 * (at + length)]
                        for c, v in zip(cols, (keys[first + i], len(ids), at, length, zlib.crc32(piece), k, seen[k], piece), strict=False):
                            c.append(v)
                        seen[k] += 1
                        at += length
                yield pa.RecordBatch.from_arrays([pa.array([part] * len(cols[0]), kinds[0]), *(pa.array(c, t) for c, t in zip(cols, kinds[1:], strict=True))], names=names)

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    rows.mapInArrow(cut, schema).write.parquet(path)
    return spark.read.schema(schema).parquet(path)


def place(pieces: DataFrame, capacity: int) -> DataFrame:
    """Adds sequence_id and offset to pieces that `cut_documents` numbered.

    The broadcast side has a row for each worker (input split) and class, whatever the number of documents.
    """
    size = F.expr(f"shiftright({capacity}L, class)")
    fit = F.expr("shiftleft(1L, class)")
    counts = pieces.groupBy("part", "class").agg(F.count("*").alias("n"))
    in_class = Window.partitionBy("class")
    counts = counts.withColumns({"before": F.sum("n").over(in_class.orderBy("part")) - F.col("n"), "total": F.sum("n").over(in_class)})
    totals = counts.groupBy("class").agg(F.first("total").alias("total")).withColumn("sequences", F.expr("total div shiftleft(1L, class) + bit_count(total % shiftleft(1L, class))"))
    first = totals.select("class", (F.sum("sequences").over(Window.orderBy("class")) - F.col("sequences")).alias("first"))
    bases = counts.join(F.broadcast(first), "class").select("part", "class", "before", "total", "first")
    placed = pieces.join(F.broadcast(bases), ["part", "class"]).withColumn("rank", F.col("before") + F.col("local"))
    placed = placed.withColumns({"full": F.expr("total div shiftleft(1L, class)"), "m": F.expr("total % shiftleft(1L, class)")})
    # In the last bin, piece q goes to the sequence of the highest binary digit in which q and m differ.
    placed = placed.withColumn("q", F.col("rank") - F.col("full") * fit)
    digit = F.floor(F.log2(F.greatest(F.col("q").bitwiseXOR(F.col("m")), F.lit(1)).cast("double"))).cast("int")
    placed = placed.withColumn("digit", digit).withColumn("higher", F.expr("shiftright(m, digit + 1)"))
    whole = F.col("q") < 0
    return placed.withColumns(
        {
            "sequence_id": F.col("first") + F.when(whole, F.expr("rank div shiftleft(1L, class)")).otherwise(F.col("full") + F.bit_count("higher")),
            "offset": size * F.when(whole, F.expr("rank % shiftleft(1L, class)")).otherwise(F.col("q") - F.expr("shiftleft(higher, digit + 1)")),
        }
    ).drop("part", "class", "local", "before", "total", "first", "rank", "full", "m", "q", "digit", "higher")


def pack(docs: DataFrame, tokenizer: str, end_id: int = 1, capacity: int = 2048, with_ids: bool = False) -> DataFrame:
    """Pieces of every document with their place: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids)."""
    path = scratch(docs.sparkSession, "pieces")
    placed = place(cut_documents(docs, tokenizer, end_id, capacity, path, with_ids=with_ids), capacity)
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    return placed.select(*(F.col(c).cast("long").alias(c) for c in cols), *["ids"] * with_ids)


def op4_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), subword.public_path("word_bpe_49k.json"))

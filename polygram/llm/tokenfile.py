"""Token-id files: flat unsigned ids plus 64-bit document offsets, memory-mapped on reading.

A shard is two files. `*.ids` is the ids of its documents, one after the other, in the narrowest of uint16 and
uint32 that holds the vocabulary. `*.idx` is a header (magic, version, bytes per id, documents, null-id flag
count) and then int64 document ids, uint8 null flags and int64 offsets (documents + 1, in ids, from the shard's
start). A manifest table has a row per shard; the ids before a shard come from prefix sums over the manifest.

Defined results: null text is the empty text (the end id alone); a null doc_id sorts first and reads back as
null; rows that repeat a doc_id are ordered by a hash of the text; an empty table gives no shards and no rows;
other columns of the input are ignored, whatever their names.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import subword
from .common import filesystem, local_path, scratch, table

MAGIC = b"PGTOKIDX"
HEADER = struct.Struct("<8sIIq")
MANIFEST = "shard int, file string, n_docs long, n_tokens long"
READ = "doc_id long, start long, n_tokens long, ids_crc32 long"


def write_shard(base: str, doc_ids: list, lengths: list[int]) -> None:
    """Writes the index beside the ids of a shard."""
    n = len(doc_ids)
    store, path = filesystem(f"{base}.idx")
    with store.open_output_stream(path, compression=None) as out:
        out.write(HEADER.pack(MAGIC, 1, 0, n))
        out.write(np.array([d if d is not None else 0 for d in doc_ids], "<i8").tobytes())
        out.write(np.array([d is None for d in doc_ids], "u1").tobytes())
        out.write(np.concatenate([[0], np.cumsum(np.array(lengths, "<i8"))]).astype("<i8").tobytes())


def write_token_files(docs: DataFrame, tokenizer: str, end_id: int | None, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes the shards under `path` in ascending id order and returns their manifest with `base` (ids before each shard).

    Each task writes files under a name of its own attempt, and only a finished task's row reaches the manifest,
    so a repeated or lost task leaves no wrong file in it.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    rows = rows.repartitionByRange(F.col("doc_id").asc_nulls_first(), F.xxhash64("text")).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    store, folder = filesystem(path)
    store.create_dir(folder, recursive=True)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        shard = TaskContext.get().partitionId()
        base = f"{path}/part-{shard:06d}-{uuid.uuid4().hex}"
        memory = subword.cache(tokenizer)
        end = b"" if end_id is None else memory._pack([end_id])
        width, ids, lengths, out = memory.dtype.itemsize, [], [], None
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for start, texts in subword.text_groups(batch.column(1)):
                if out is None:
                    at, target = filesystem(f"{base}.ids{width * 8}")
                    out = at.open_output_stream(target, compression=None)
                packed = memory.documents([t or b"" for t in texts])
                for raw in packed:
                    out.write(raw + end)
                    lengths.append((len(raw) + len(end)) // width)
                ids += keys[start : start + len(texts)]
        if out is not None:
            out.close()
            write_shard(base, ids, lengths)
            yield pa.RecordBatch.from_pylist([{"shard": shard, "file": f"{base}.ids{width * 8}", "n_docs": len(ids), "n_tokens": sum(lengths)}], schema=pa.schema([("shard", pa.int32()), ("file", pa.string()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]))

    rows.mapInArrow(write, MANIFEST).write.parquet(f"{path}/manifest")
    return read_manifest(spark, path)


def read_manifest(spark: SparkSession, path: str) -> DataFrame:
    """One row per shard with `base`; the window runs over shards, never over documents."""
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return spark.read.schema(MANIFEST).parquet(f"{path}/manifest").withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).cast("long"))


def open_shard(file: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(ids, doc ids, null flags, offsets) of a shard; memory-mapped where the store is a mounted one."""
    stem, dtype = file.rpartition(".ids")[0], np.dtype(f"<u{int(file.rpartition('.ids')[2]) // 8}")
    if (plain := local_path(file)) is not None:
        ids = np.memmap(plain, dtype, "r") if filesystem(file)[0].get_file_info(plain).size else np.empty(0, dtype)
    else:
        store, path = filesystem(file)
        with store.open_input_file(path) as f:
            ids = np.frombuffer(f.read_buffer(), dtype)
    store, path = filesystem(f"{stem}.idx")
    with store.open_input_file(path) as f:
        raw = f.read_buffer()
    magic, version, _, n = HEADER.unpack(raw[: HEADER.size])
    if magic != MAGIC or version != 1:
        raise ValueError(f"{stem}.idx isn't an index of token ids")
    keys = np.frombuffer(raw, "<i8", n, HEADER.size)
    nulls = np.frombuffer(raw, "u1", n, HEADER.size + 8 * n)
    return ids, keys, nulls, np.frombuffer(raw, "<i8", n + 1, HEADER.size + 9 * n)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """One row per document, from the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""
    manifest = read_manifest(spark, path).select("file", "base")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids, keys, nulls, offsets = open_shard(file)
                crcs = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(keys, pa.int64(), mask=nulls.astype(bool)), pa.array(offsets[:-1] + base), pa.array(np.diff(offsets)), pa.array(crcs, pa.int64())],
                    names=["doc_id", "start", "n_tokens", "ids_crc32"],
                )

    return manifest.repartition(F.col("file")).mapInArrow(read, READ)


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "token-files")
    write_token_files(table(spark, sf_dir, "documents"), subword.public_path("word_bpe_49k.json"), 2, path)
    return read_token_files(spark, path)

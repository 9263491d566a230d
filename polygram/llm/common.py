"""Helpers shared by the training-data operators: scratch space, word rules, let-bindings."""

from __future__ import annotations

import atexit
import os
import shutil
import uuid

from pyarrow import fs as pafs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Java and DuckDB pattern of the separators between words.
SEPARATORS = r"[\x20\x09-\x0D]+"
ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = "abcdefghijklmnopqrstuvwxyz"
#: Used only where the session names no checkpoint folder and runs in one process.
LOCAL_SCRATCH = "/tmp/checkpoints/polygram"


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, as the cluster names it.

    Only a local master without that setting gets a folder of this process, removed at exit.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    own = f"{LOCAL_SCRATCH}/{os.getpid()}"
    if not os.path.isdir(own):
        os.makedirs(own, exist_ok=True)
        atexit.register(shutil.rmtree, own, ignore_errors=True)
    return f"file://{own}"


def scratch(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> DataFrame:
    """`df` as a Parquet table in the shared folder: cuts the lineage and survives lost executors."""
    path = scratch(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    """pyarrow's file system and path for a URI or a plain path."""
    if "://" not in uri and not uri.startswith("file:"):
        return pafs.LocalFileSystem(), uri
    if uri.startswith("file:/") and not uri.startswith("file://"):
        uri = "file://" + uri[len("file:") :]
    return pafs.FileSystem.from_uri(uri)


def local_path(uri: str) -> str | None:
    """The plain path behind a URI where the store can be memory-mapped, else None."""
    store, path = filesystem(uri)
    return path if isinstance(store, pafs.LocalFileSystem) else None


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(col: Column) -> Column:
    return F.translate(col, ASCII_UPPER, ASCII_LOWER)


def words(col: Column) -> Column:
    """ARRAY of the words of a text; empty for null."""
    return F.filter(F.split(F.coalesce(col, F.lit("")), SEPARATORS), lambda w: w != "")


def let(value: Column, body) -> Column:
    """`body(value)` with `value` computed once: a lambda variable can't be inlined again."""
    return F.transform(F.array(value), body)[0]

"""Tables in and out, and intermediate tables."""

from __future__ import annotations

import atexit
import os
import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only where the session names no checkpoint folder and runs in one process.
LOCAL_SCRATCH = "/tmp/checkpoints/polygram-tables"

DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long"
EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_texts(spark: SparkSession, path: str) -> DataFrame:
    """A file is a document: (file, text), the key of a collection being its folder."""
    return spark.read.text(path, wholetext=True).select(F.input_file_name().alias("file"), F.element_at(F.split(F.input_file_name(), "/"), -2).alias("key"), F.col("value").alias("text"))


def load_json_lines(spark: SparkSession, path: str, schema: str = DOCUMENTS) -> DataFrame:
    return spark.read.schema(schema).json(path)


def load_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).csv(path, header=True)


def write_profile(profile: DataFrame, path: str) -> None:
    """Partitioned by key, so that reading one key's profile prunes the rest."""
    profile.write.mode("overwrite").partitionBy("key").parquet(path)


def read_profile(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("gram string, ord int, cnt long, rnk int, key string").parquet(path).select("key", "gram", "ord", "cnt", "rnk")


def write_bucketed(df: DataFrame, table: str, column: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by `column`: later joins on it need no exchange of this side."""
    df.write.mode("overwrite").bucketBy(buckets, column).sortBy(column).format("parquet").saveAsTable(table)


def html_pages(pages: DataFrame) -> DataFrame:
    """(page_id, url, lang, text) of a table of pages."""
    from ..functions.text import html_lang, html_text

    return pages.select("page_id", "url", html_lang(F.col("html")).alias("lang"), html_text(F.col("html")).alias("text"))


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, spark.checkpoint.dir; a local master without it gets one of its own, removed at exit."""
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


class Scratch:
    """Intermediate tables of one computation: written as Parquet in the shared folder and read again with their schema.

    That cuts lineage and size estimates alike (a checkpoint keeps the estimate of the plan that it cuts, which loops of joins
    multiply beyond bounds), survives lost executors, and makes what several branches use only once.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root = spark, f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
        self.paths: list[str] = []

    def table(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{len(self.paths)}"
        self.paths.append(path)
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, keep: int = 0) -> None:
        """Deletes all tables but the last `keep`; nothing lazy may still read them."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for path in self.paths[: len(self.paths) - keep]:
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(conf).delete(at, True)

    def result(self, df: DataFrame) -> DataFrame:
        """`df` as the last table; all others are deleted."""
        out = self.table(df)
        self.drop(1)
        return out


def materialised(df: DataFrame, label: str) -> DataFrame:
    """`df` as one intermediate table, for what several branches of a plan use."""
    return Scratch(df.sparkSession, label).table(df)

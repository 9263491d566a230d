"""A training-data pipeline over `documents`: quality rules, near-duplicate removal, mixing to source weights, packing.

Each stage takes (spark, docs, sf_dir) and returns a table that is written as Parquet and read again as the next one's
docs. All but the last return the columns of documents, whatever their names. The mix returns a document as often as it takes
it (0 to 2 times), and each such row is packed by itself.

Defined results: null and empty texts have too few words for the quality rules and go; in the later stages alone they are
linked with nothing, have size 0 and are packed as their end id. Rows that repeat are judged alike and stay together. A row with
a null doc_id stays unless its text's set belongs to a document with an id; a null source is a source. An empty table gives
an empty table from every stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from polygram.llm import mixing, neardup, packing, quality, subword
from polygram.llm.common import table, written
from polygram.session import ship

TOKENIZER = "word_bpe_49k.json"


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the quality rules."""
    return quality.keep_good(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one with the smallest id, of each group of near copies (five-word shingles, similarity 0.8)."""
    ship(spark)
    return neardup.deduplicated(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each time that the mix takes a document."""
    return mixing.mixed_rows(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 2048 tokens."""
    ship(spark)
    return packing.pack(docs, subword.public_path(TOKENIZER))


STAGES = [("quality", keep_good), ("near_duplicates", drop_near_copies), ("mix", mix_sources), ("pack", pack_sequences)]
#: Tokens can't be made in SQL; tests/llm/test_pipeline.py holds the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs

"""Streams: windows with late data, identification of arriving documents, growing profiles, running languages."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.text import tokens
from ..operators import identify as ident
from ..operators.profiles import gram_counts, word_counts


def windowed(events: DataFrame, length: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """(start, event_type, n, total) of tumbling or sliding windows; the same for a table and, with `late`, for a stream."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.window("ts", length, slide).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str, late: str | None = None) -> DataFrame:
    """(user_id, start, n) of each user's runs of events with gaps under `gap`."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    """A stream without events seen before within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def read_documents(spark: SparkSession, path: str, schema: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def identify_stream(stream: DataFrame, refs: DataFrame, sink: str, checkpoint: str, **how) -> StreamingQuery:
    """Identifies each micro-batch with the batch plan: ranks need sorts, which a stream may not do. Appends to `sink`; a batch
    that is run again overwrites its own folder, so a failure leaves no row twice."""

    def write(batch: DataFrame, number: int) -> None:
        ident.identify(batch, refs, **how).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return stream.select("doc_id", "text").writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def grow_profile(stream: DataFrame, key: str, table: str, checkpoint: str) -> StreamingQuery:
    """Gram counts of each micro-batch under `table`; their sum is the profile so far (read_grown). Counts add, so batches need no state."""

    def write(batch: DataFrame, number: int) -> None:
        gram_counts(word_counts(batch, key, "text")).write.mode("overwrite").parquet(f"{table}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_grown(spark: SparkSession, table: str) -> DataFrame:
    return spark.read.parquet(table).groupBy("key", "gram", "ord").agg(F.sum("cnt").alias("cnt"))


def running_words(turns: DataFrame) -> DataFrame:
    """(conv_id, turns, words) so far of each conversation of a stream: a state of two numbers a conversation."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, words = state.get if state.exists else (0, 0)
        for b in batches:
            n, words = n + len(b), words + int(b.words.sum())
        state.update((n, words))
        yield pd.DataFrame({"conv_id": [key[0]], "turns": [n], "words": [words]})

    rows = turns.select("conv_id", F.size(tokens(F.col("text"))).alias("words"))
    return rows.groupBy("conv_id").applyInPandasWithState(step, "conv_id long, turns long, words long", "turns long, words long", "update", GroupStateTimeout.NoTimeout)


def stream_code_grams(events: DataFrame, n: int = 3) -> DataFrame:
    """(user_id, gram, c) of a stream of codes: the last n-1 codes of a user stay as state, so grams span micro-batches."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0].split() if state.exists else []
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        codes = [*last, *rows.event_type]
        grams = pd.Series([" ".join(codes[i : i + n]) for i in range(len(codes) - n + 1)], dtype=object)
        state.update((" ".join(codes[-(n - 1) :]),))
        counts = grams.value_counts()
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "gram": list(counts.index), "c": counts.to_numpy()})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, gram string, c long", "last string", "update", GroupStateTimeout.NoTimeout)

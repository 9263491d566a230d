"""Ranked gram frequency profiles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import char_grams_upto, with_order, word_grams
from ..functions.text import tokens
from ..sources.io import materialised

ORDERS = range(1, 6)


def word_counts(df: DataFrame, key: str, text: str, fold: str = "lower") -> DataFrame:
    """(key, word, c): each distinct word of a key once. Grams of orders 1 to 5 are then made per distinct word, not per token."""
    words = df.select(F.col(key).alias("key"), F.explode(tokens(F.col(text), fold)).alias("word")).where("key IS NOT NULL")
    return words.groupBy("key", "word").agg(F.count("*").alias("c"))


def gram_counts(counts: DataFrame, orders=ORDERS, pad: str = "full") -> DataFrame:
    """(key, gram, ord, cnt) from word counts: grams lie within words, so a word's count is its grams' weight."""
    grams = counts.select("key", "c", F.explode(char_grams_upto(F.col("word"), orders, pad)).alias("g"))
    return grams.groupBy("key", F.col("g.gram").alias("gram"), F.col("g.ord").alias("ord")).agg(F.sum("c").cast("long").alias("cnt"))


def wordgram_counts(df: DataFrame, key: str, text: str, orders=range(1, 4)) -> DataFrame:
    """(key, gram, ord, cnt) of word grams."""
    words = tokens(F.col(text))
    parts = [with_order(word_grams(words, n), n) for n in orders]
    grams = df.select(F.col(key).alias("key"), F.explode(F.flatten(F.array(*parts))).alias("g")).where("key IS NOT NULL")
    return grams.groupBy("key", F.col("g.gram").alias("gram"), F.col("g.ord").alias("ord")).agg(F.count("*").alias("cnt"))


def _rank(ties: str, by_count: Window, total: Window) -> Column:
    if ties == "lexical":
        return F.row_number().over(total)
    if ties == "dense":
        return F.dense_rank().over(by_count)
    if ties == "min":
        return F.rank().over(by_count)
    if ties == "mean":
        same = F.count("*").over(Window.partitionBy("key", "cnt"))
        return F.rank().over(by_count) + (same - 1) / 2
    raise ValueError(f"unknown tie rule {ties!r}")


def rank_profile(counts: DataFrame, k: int | None = None, ties: str = "lexical", small: bool = False) -> DataFrame:
    """(key, gram, ord, cnt, rnk): all orders in one ranking, count falling, then gram in binary order; cut at `k`.

    Profiles are ranked without one task per key, a cut one among the grams that can be in it (`can_lead`), whatever limits
    the session sets; except where keys are `small` (documents): then one window by key reuses the partitioning that the
    counts have. Other tie rules than the lexical one rank a key's grams in one window, after the same cut.
    """
    if not small:
        counts = materialised(counts, "gram-counts")
        if k is not None:
            counts = can_lead(counts, k)
        if ties == "lexical":
            ranked = rank_whole(counts)
            return ranked if k is None else ranked.where(F.col("rnk") <= k)
    keep = ["key", "gram", "ord", "cnt"]
    by_count = Window.partitionBy("key").orderBy(F.desc("cnt"))
    total = Window.partitionBy("key").orderBy(F.desc("cnt"), F.asc("gram"))
    ranked = counts.select(*keep, _rank(ties, by_count, total).alias("rnk"))
    if k is None:
        return ranked
    if ties == "lexical":
        return ranked.where(F.col("rnk") <= k)
    return ranked.withColumn("at", F.row_number().over(total)).where(F.col("at") <= k).drop("at")


def can_lead(counts: DataFrame, k: int) -> DataFrame:
    """The rows of counts (key, cnt, ...) that can be among the first k of their key: those with at least the greatest count
    that k rows reach. The window runs over a key's distinct counts, not over its grams."""
    reach = F.sum("n").over(Window.partitionBy("key").orderBy(F.desc("cnt")))
    sizes = counts.groupBy("key", "cnt").agg(F.count("*").alias("n")).withColumn("reach", reach)
    least = sizes.groupBy("key").agg(F.coalesce(F.max(F.when(F.col("reach") >= k, F.col("cnt"))), F.min("cnt")).alias("least"))
    return counts.join(least, "key").where(F.col("cnt") >= F.col("least")).drop("least")


def rank_whole(counts: DataFrame, prefix: int = 2) -> DataFrame:
    """Ranks of a profile of any length. A gram's rank is the grams of greater count, those of its count with a smaller
    prefix, and its place among those of its count and prefix; only the last needs the grams, in groups that stay small."""
    slot = F.substring("gram", 1, prefix)
    counts = counts.withColumn("slot", slot)
    groups = counts.groupBy("key", "cnt", "slot").agg(F.count("*").alias("n"))
    ahead = Window.partitionBy("key").orderBy(F.desc("cnt"), F.asc("slot")).rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.select("key", "cnt", "slot", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("ahead"))
    place = F.row_number().over(Window.partitionBy("key", "cnt", "slot").orderBy("gram"))
    placed = counts.withColumn("place", place).join(groups, ["key", "cnt", "slot"])
    return placed.select("key", "gram", "ord", "cnt", (F.col("ahead") + F.col("place")).cast("int").alias("rnk"))


def build_profile(df: DataFrame, key: str, text: str = "text", orders=ORDERS, k: int | None = None, pad: str = "full", ties: str = "lexical", kind: str = "char", small: bool = False) -> DataFrame:
    """Profile of each key; kind 'char', 'word', or 'both' (then with a column `kind`)."""
    if kind == "char":
        return rank_profile(gram_counts(word_counts(df, key, text), orders, pad), k, ties, small)
    if kind == "word":
        return rank_profile(wordgram_counts(df, key, text), k, ties, small)
    if kind == "both":
        parts = [build_profile(df, key, text, orders, k, pad, ties, x, small).withColumn("kind", F.lit(x)) for x in ("char", "word")]
        return parts[0].unionByName(parts[1])
    raise ValueError(f"unknown kind {kind!r}")


def training_sample(df: DataFrame, key: str, n: int = 100, order: str = "doc_id") -> DataFrame:
    """The first `n` documents of each key."""
    return df.withColumn("_at", F.row_number().over(Window.partitionBy(key).orderBy(order))).where(F.col("_at") <= n).drop("_at")


def merge_profiles(*profiles: DataFrame, k: int | None = None, ties: str = "lexical") -> DataFrame:
    """Profile of the union: counts add, ranks are made anew. Exact for profiles that weren't cut."""
    both = profiles[0].select("key", "gram", "ord", "cnt")
    for p in profiles[1:]:
        both = both.unionByName(p.select("key", "gram", "ord", "cnt"))
    return rank_profile(both.groupBy("key", "gram", "ord").agg(F.sum("cnt").alias("cnt")), k, ties)


def profile_composition(profile: DataFrame, bands=(10, 50, 100, 300)) -> DataFrame:
    """(key, band, ord, n): how many grams of each order lead the profile, up to each rank in `bands`."""
    banded = profile.withColumn("band", F.explode(F.array(*(F.lit(b) for b in bands)))).where(F.col("rnk") <= F.col("band"))
    return banded.groupBy("key", "band", "ord").agg(F.count("*").alias("n"))


def with_relative(profile: DataFrame) -> DataFrame:
    return profile.withColumn("rel", F.col("cnt") / F.sum("cnt").over(Window.partitionBy("key")))


def document_frequency(df: DataFrame, doc: str, text: str, orders=(3,), pad: str = "full") -> DataFrame:
    """(gram, df): documents that have the gram."""
    grams = gram_counts(word_counts(df, doc, text), orders, pad)
    return grams.groupBy("gram").agg(F.count("*").alias("df"))


def stop_words(df: DataFrame, key: str, text: str = "text", top: int = 50) -> DataFrame:
    """(key, word): the `top` most frequent words of each key, whatever its language."""
    counts = word_counts(df, key, text)
    at = F.row_number().over(Window.partitionBy("key").orderBy(F.desc("c"), F.asc("word")))
    return counts.withColumn("at", at).where(F.col("at") <= top).select("key", "word")

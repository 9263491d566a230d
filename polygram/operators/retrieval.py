"""Gram-indexed retrieval and text search."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import char_grams, text_grams, word_grams
from ..functions.text import squeezed, tokens
from ..sources.io import materialised
from . import textgrams

#: Terms times queries that every task holds at most, as numbers of eight bytes.
HELD_CELLS = 1 << 22


def terms_of(text: Column, kind: str = "char", n: int = 4) -> Column:
    """ARRAY of index terms: padded character grams of the words, words, or word grams."""
    words = tokens(text)
    if kind == "char":
        return F.flatten(F.transform(words, lambda w: char_grams(w, n)))
    if kind == "word":
        return words
    if kind == "wordgram":
        return word_grams(words, n)
    raise ValueError(f"unknown terms {kind!r}")


def build_index(docs: DataFrame, kind: str = "char", n: int = 4, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Postings (term, doc_id, tf). Character terms are counted by word first, as a document repeats its words."""
    if kind == "char":
        words = docs.select(F.col(doc).alias("doc_id"), F.explode(tokens(F.col(text))).alias("w")).groupBy("doc_id", "w").agg(F.count("*").alias("c"))
        return words.select("doc_id", "c", F.explode(char_grams(F.col("w"), n)).alias("term")).groupBy("term", "doc_id").agg(F.sum("c").alias("tf"))
    return docs.select(F.col(doc).alias("doc_id"), F.explode(terms_of(F.col(text), kind, n)).alias("term")).groupBy("term", "doc_id").agg(F.count("*").alias("tf"))


def search(index: DataFrame, queries: DataFrame, k: int = 10, weight: str = "cosine") -> DataFrame:
    """(query_id, rank, doc_id, score) for postings `queries` (term, query_id, tf) against an index.

    'cosine': (1 + ln tf) ln(N / df) on both sides over the document's norm; 'scalar': tf times tf; 'bm25'. Only the
    postings of the queries' terms are met; a document's norm comes from the whole index, which is written once for all that need it.
    """
    index = materialised(index, "index")
    lengths = index.groupBy("doc_id").agg(F.sum("tf").alias("len"))
    df = index.groupBy("term").agg(F.count("*").alias("df"))
    totals = lengths.agg(F.count("*").alias("n"), F.avg("len").alias("mean"))
    asked = queries.select("term", "query_id", F.col("tf").alias("qtf"))
    terms = asked.select("term").distinct()
    hits = index.join(terms, "term", "left_semi").join(asked, "term")
    if weight == "scalar":
        scored = hits.groupBy("query_id", "doc_id").agg(F.sum(F.col("tf") * F.col("qtf")).cast("double").alias("score"))
    else:
        weighed = df.crossJoin(totals)
        if weight == "cosine":
            idf = F.log(F.col("n") / F.col("df").cast("double"))
            own = index.join(weighed.select("term", idf.alias("idf")), "term").withColumn("w", (1 + F.log("tf")) * F.col("idf"))
            norms = own.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
            value = (1 + F.log("tf")) * (1 + F.log("qtf")) * F.col("idf") * F.col("idf")
            parts = hits.join(weighed.select("term", idf.alias("idf")), "term").groupBy("query_id", "doc_id").agg(F.sum(value).alias("s"))
            scored = parts.join(norms, "doc_id").select("query_id", "doc_id", (F.col("s") / F.nullif("norm", F.lit(0.0))).alias("score")).where("score > 0")
        elif weight == "bm25":
            idf = F.log(1 + (F.col("n") - F.col("df") + 0.5) / (F.col("df") + 0.5))
            value = F.col("qtf") * F.col("idf") * F.col("tf") * 2.2 / (F.col("tf") + 1.2 * (0.25 + 0.75 * F.col("len") / F.col("mean")))
            scored = hits.join(weighed.select("term", idf.alias("idf"), "mean"), "term").join(lengths, "doc_id").groupBy("query_id", "doc_id").agg(F.sum(value).alias("score"))
        else:
            raise ValueError(f"unknown weight {weight!r}")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), "doc_id"))
    return scored.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")


def scalar_search(docs: DataFrame, queries: DataFrame, k: int = 10, n: int = 4) -> DataFrame:
    """(query_id, rank, doc_id, score) as `search` has them for 'scalar', of docs (doc_id, text) and postings `queries` (term,
    query_id, tf) of character grams. Queries of a bounded size meet each text where it is; for others an index is made."""
    queries = materialised(queries.where("query_id IS NOT NULL"), "queries")
    size = queries.agg(F.countDistinct("term").alias("t"), F.countDistinct("query_id").alias("q")).first()
    if size.t * size.q > HELD_CELLS:
        return search(build_index(docs, "char", n), queries, k, "scalar")
    asked = [(r.query_id, r.term, r.tf) for r in queries.collect()]
    found = textgrams.scalar_search(docs, asked, queries.schema["query_id"].dataType, k, n)
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc_nulls_last("doc_id")))
    return found.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")


def known_items(items: DataFrame, docs: DataFrame, n: int = 5) -> DataFrame:
    """(item_id, doc_id) where the document holds the item's text, letters only: rare grams of the items pick candidates, then the texts are compared."""
    x, y = items.select("item_id", squeezed(F.col("text")).alias("pattern")).where("pattern <> ''"), docs.select("doc_id", squeezed(F.col("text")).alias("body"))
    return text_search(y, x, n)


def text_search(docs: DataFrame, patterns: DataFrame, n: int = 5) -> DataFrame:
    """(item_id, doc_id) of docs (doc_id, body) that contain the pattern (item_id, pattern): all of the pattern's n-word grams must occur, then contains() decides.

    A pattern under n words is looked for by its own number of words; the first and last word of a pattern may be cut, so one of two words or less is looked for by its letters.
    """
    split = F.split("pattern", " ")
    pats = patterns.withColumn("ws", split).withColumn("w", F.greatest(F.lit(1), F.least(F.lit(n), F.size("ws") - 2)))
    inner = F.when(F.size("ws") > 2, F.slice("ws", F.lit(2), F.greatest(F.size("ws") - 2, F.lit(1)))).otherwise(F.array().cast("array<string>"))
    asked = pats.withColumn("inner", inner)
    parts = []
    for size in range(1, n + 1):
        of = asked.where((F.col("w") == size) & (F.size("inner") > 0))
        grams = of.select("item_id", "pattern", F.explode(F.array_distinct(word_grams(F.col("inner"), size))).alias("g"))
        need = grams.groupBy("item_id").agg(F.count("*").alias("need"))
        held = docs.select("doc_id", F.explode(F.array_distinct(word_grams(F.split("body", " "), size))).alias("g"))
        hits = held.join(grams.select("g").distinct(), "g", "left_semi").join(grams.select("item_id", "g"), "g").groupBy("item_id", "doc_id").agg(F.count("*").alias("have")).join(need, "item_id").where("have = need")
        parts.append(hits.select("item_id", "doc_id"))
    found = parts[0]
    for p in parts[1:]:
        found = found.unionByName(p)
    checked = found.join(patterns.select("item_id", "pattern"), "item_id").join(docs.select("doc_id", "body"), "doc_id").where(F.contains("body", "pattern")).select("item_id", "doc_id")
    return checked.unionByName(char_search(docs, asked.where(F.size("inner") == 0).select("item_id", "pattern")))


def substring_index(docs: DataFrame, n: int = 5) -> DataFrame:
    """(gram, doc_id): raw character grams of folded texts, for patterns that may start inside a word."""
    return docs.select("doc_id", F.explode(F.array_distinct(text_grams(F.lower("text"), n))).alias("gram"))


def char_search(docs: DataFrame, patterns: DataFrame, n: int = 5) -> DataFrame:
    """(item_id, doc_id) of docs (doc_id, body) that contain the pattern (item_id, pattern), which may start inside a word.

    All of a pattern's distinct character grams must occur, then contains() decides; a pattern under n letters is one gram of
    its own length. Documents keep only grams that some pattern has, so no text meets a pattern without a gram in common.
    """

    def grams_of(text: Column, size: int) -> Column:
        """Distinct pieces of `size` characters, blanks included, as they are."""
        pieces = F.transform(F.sequence(F.lit(1), F.length(text) - size + 1), lambda i: F.substring(text, i, F.lit(size)))
        return F.when(F.length(text) >= size, F.array_distinct(pieces))

    asked = patterns.where("length(pattern) > 0").withColumn("size", F.least(F.length("pattern"), F.lit(n)))
    found = asked.select("item_id", F.lit(0).cast("long").alias("doc_id")).where("false")
    # At most n sizes: texts are taken apart only for those that a pattern has.
    for size in sorted(r["size"] for r in asked.select("size").distinct().collect()):
        grams = asked.where(F.col("size") == size).select("item_id", F.explode(grams_of(F.col("pattern"), size)).alias("g"))
        need = grams.groupBy("item_id").agg(F.count("*").alias("need"))
        held = docs.select("doc_id", F.explode(grams_of(F.col("body"), size)).alias("g"))
        hits = held.join(grams, "g").groupBy("item_id", "doc_id").agg(F.count("*").alias("have")).join(need, "item_id").where("have = need").select("item_id", "doc_id")
        found = found.unionByName(hits)
    checked = found.join(patterns.select("item_id", "pattern"), "item_id").join(docs.select("doc_id", "body"), "doc_id")
    return checked.where(F.contains("body", "pattern")).select("item_id", "doc_id")


def substring_search(docs: DataFrame, pattern: str, n: int = 5) -> DataFrame:
    """(doc_id) of texts that contain `pattern`, folded, blanks in runs as one; a pattern under n letters scans."""
    folded = " ".join(pattern.lower().split())
    body = docs.select("doc_id", F.trim(F.regexp_replace(F.lower(F.coalesce("text", F.lit(""))), r"\s+", " ")).alias("body"))
    if len(folded) < n:
        return body.where(F.contains("body", F.lit(folded))).select("doc_id")
    grams = sorted({folded[i : i + n] for i in range(len(folded) - n + 1)})
    have = substring_index(docs, n).where(F.col("gram").isin(grams)).groupBy("doc_id").agg(F.count("*").alias("have")).where(F.col("have") == len(grams))
    return body.join(have, "doc_id", "left_semi").where(F.contains("body", F.lit(folded))).select("doc_id")


def index_size(index: DataFrame) -> DataFrame:
    """(terms, postings, occurrences) of an index."""
    return index.groupBy("term").agg(F.count("*").alias("df"), F.sum("tf").alias("tf")).agg(F.count("*").alias("terms"), F.sum("df").alias("postings"), F.sum("tf").alias("occurrences"))


def search_lm(index: DataFrame, queries: DataFrame, k: int = 10, weight: float = 0.5) -> DataFrame:
    """Query likelihood: sum over query terms of ln(1 + weight p(term | doc) / ((1 - weight) p(term))), so documents without a term add nothing for it."""
    index = materialised(index, "index")
    lengths = index.groupBy("doc_id").agg(F.sum("tf").alias("len"))
    total = lengths.agg(F.sum("len").alias("total"))
    df = index.groupBy("term").agg(F.sum("tf").alias("cf"))
    asked = queries.select("term", "query_id", F.col("tf").alias("qtf"))
    hits = index.join(asked, "term").join(df, "term").join(lengths, "doc_id").crossJoin(total)
    value = F.col("qtf") * F.log(1 + weight * (F.col("tf") / F.col("len").cast("double")) / ((1 - weight) * F.col("cf") / F.col("total").cast("double")))
    scored = hits.groupBy("query_id", "doc_id").agg(F.sum(value).alias("score"))
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), "doc_id"))
    return scored.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")

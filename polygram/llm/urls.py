"""URL filters: host word segmentation and naive Bayes, under rules of the longest fit.

A rule names a host (all its subdomains too) and the start of a path; the longest rule that fits (host and path together)
decides. The URLs that a rule decides are the labelled rows: a multinomial naive Bayes model over words learns from all of
them what allowed and blocked URLs are made of, and judges the others. Other labels can be given as a column.

Names in URLs are words run together. The distinct runs of letters of all hosts (without the last label) and paths are split by
a unigram Viterbi pass, whose word counts come from all page texts. Dictionary and features are unbounded, so neither is
broadcast: a run meets the dictionary by a join on its substrings (those of up to PREFIX letters as they are; longer words
by their first PREFIX letters, then compared whole), features meet their weights by a join, and runs, which many URLs
share, meet the URLs under a salt.

Defined results: a null url, or one without `://`, has an empty host and path, fits no rule and gets the prior's verdict
(allow, where block isn't the larger class; allow as well without any labelled row); rows that repeat are counted and judged
one by one; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import lower_ascii, table, written

#: (host, path, verdict), fixed values of the contract.
RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))
#: Letters by which substrings are joined; costs of an unknown stretch (its first letter beyond the rarest word's, each more letter).
PREFIX, UNKNOWN, MORE = 16, 2.0, 6.0
SALTS = 8
BREAK = r"[^\p{L}\p{M}\p{N}]+"


def host_of(url: Column) -> Column:
    return F.coalesce(lower_ascii(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_name(host: str, path: str) -> str:
    return host + path


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """STRUCT(rule, verdict) of the longest rule that fits, else null; a CASE over the rules, longest first."""
    found = F.lit(None).cast("struct<rule:string,verdict:string>")
    for h, p, verdict in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), r)):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        found = F.when(fits, F.struct(F.lit(rule_name(h, p)).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(found)
    return found


def segment(run: str, words: dict[str, int], total: int) -> list[str]:
    """The likeliest words of a run: a word costs the log of its inverse share of `total`, a stretch of unknown letters by its length."""
    unknown = math.log(total + 1) + UNKNOWN
    # Costs up to each place, once where a word ends there and once where an unknown stretch does; the smaller is `best`.
    best, back = [0.0] + [math.inf] * len(run), [0] * (len(run) + 1)
    stretch, since = [math.inf] * (len(run) + 1), [0] * (len(run) + 1)
    at: dict[int, list[str]] = {}
    for word in words:
        i = run.find(word)
        while i >= 0:
            at.setdefault(i + len(word), []).append(word)
            i = run.find(word, i + 1)
    for end in range(1, len(run) + 1):
        opened, longer = best[end - 1] + unknown, stretch[end - 1] + MORE
        stretch[end], since[end] = (opened, end - 1) if opened <= longer else (longer, since[end - 1])
        best[end], back[end] = stretch[end], since[end]
        for word in sorted(at.get(end, ())):
            cost = best[end - len(word)] + math.log((total + 1) / words[word])
            if cost < best[end]:
                best[end], back[end] = cost, end - len(word)
    out, end = [], len(run)
    while end:
        out.append(run[back[end] : end])
        end = back[end]
    return out[::-1]


def word_counts(pages: DataFrame, text: Column) -> DataFrame:
    """(w, c) of the words of two letters and more of all texts; tags, scripts and styles left out."""
    plain = F.lower(F.regexp_replace(F.coalesce(text, F.lit("")), "(?s)<(script|style)\\b.*?</\\1>|<[^>]*>", " "))
    words = pages.select(F.explode(F.split(plain, r"[^\p{L}]+")).alias("w")).where("length(w) >= 2")
    return written(words.groupBy("w").agg(F.count("*").alias("c")), "url-words")


def split_runs(runs: DataFrame, words: DataFrame) -> DataFrame:
    """(run, words) of distinct runs: each meets the dictionary words in it, then takes its likeliest split."""
    total = int(words.agg(F.sum("c")).first()[0] or 0)
    letters = runs.where(r"run RLIKE '^\\p{L}+$'")
    places = letters.select("run", F.explode(F.sequence(F.lit(1), F.length("run"))).alias("i"))
    lengths = F.sequence(F.lit(2), F.least(F.lit(PREFIX), F.length("run") - F.col("i") + 1))
    # Substrings of two letters and more; a longer word has to follow where its first PREFIX letters are.
    parts = places.where("i < length(run)").select("run", "i", F.explode(lengths).alias("n")).select("run", F.substring("run", F.col("i"), F.col("n")).alias("key")).distinct()
    held = words.select(F.substring("w", 1, PREFIX).alias("key"), "w", "c")
    found = parts.join(held, "key").where("length(w) = length(key) OR contains(run, w)").where("length(key) = least(length(w), %d)" % PREFIX)
    met = found.groupBy("run").agg(F.collect_list(F.struct("w", "c")).alias("known"))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column(0).to_pylist()
            out = [segment(r, {k["w"]: k["c"] for k in known or ()}, total) for r, known in zip(names, batch.column(1).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.string()))], names=["run", "words"])

    split = letters.join(met, "run", "left").select("run", "known").mapInArrow(of, "run string, words array<string>")
    whole = runs.where(r"NOT run RLIKE '^\\p{L}+$'").select("run", F.array("run").alias("words"))
    return split.unionByName(whole)


def naive_bayes(pieces: DataFrame, split: DataFrame) -> DataFrame:
    """(kind, run, odds): log odds of block that a run of URLs adds, of a multinomial model with add-one smoothing.

    `pieces` has the distinct (kind, run) with how often allowed and blocked URLs have them; a feature is a kind with a word.
    """
    rows = written(pieces.join(split, "run").select("kind", "run", "allow", "block", F.explode("words").alias("word")), "url-features")
    counts = written(rows.groupBy("kind", "word").agg(F.sum("allow").alias("a"), F.sum("block").alias("b")).where("a + b > 0"), "url-counts")
    t = counts.agg(F.count("*").alias("v"), F.coalesce(F.sum("a"), F.lit(0)).alias("a"), F.coalesce(F.sum("b"), F.lit(0)).alias("b")).first()
    weight = F.log((F.col("b") + 1.0) / float(t.b + t.v + 1)) - F.log((F.col("a") + 1.0) / float(t.a + t.v + 1))
    weights = counts.select("kind", "word", weight.alias("weight"))
    return rows.join(weights, ["kind", "word"]).groupBy("kind", "run").agg(F.sum("weight").alias("odds"))


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str | None = "html", rules=RULES, label: Column | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict and the model's log odds of block for every row.

    `label` ('allow', 'block' or null of a row of `pages`) replaces the rules' verdicts as what the model learns from.
    """
    host, path = host_of(F.col(url_col)), path_of(F.col(url_col))
    urls = pages.select(F.col(id_col).cast("long").alias("page_id"), host.alias("host"), path.alias("path"), (F.lit(None).cast("string") if label is None else label).alias("given"))
    urls = urls.withColumn("ruled", rule_of(F.col("host"), F.col("path"), rules)).withColumn("uid", F.monotonically_increasing_id())
    urls = urls.withColumn("label", F.coalesce("given", "ruled.verdict") if label is None else F.col("given"))
    urls = written(urls, "urls")

    names = F.when(F.contains(F.col("host"), F.lit(".")), F.regexp_replace("host", r"\.[^.]*$", "")).otherwise(F.col("host"))
    runs = lambda kind, c: F.transform(F.filter(F.split(c, BREAK), lambda r: r != ""), lambda r: F.struct(F.lit(kind).alias("kind"), r.alias("run")))
    numbered = F.filter(runs("p", F.lower("path")), lambda r: ~r["run"].rlike(r"^\p{N}+$"))
    parts = urls.select("uid", "label", F.explode(F.concat(runs("h", names), numbered)).alias("r")).select("uid", "label", "r.kind", "r.run")
    of = lambda verdict: F.sum(F.when(F.col("label") == verdict, F.lit(1)).otherwise(F.lit(0)))
    pieces = written(parts.groupBy("kind", "run").agg(of("allow").alias("allow"), of("block").alias("block")), "url-pieces")
    seen = {r.label: r["count"] for r in urls.where("label IS NOT NULL").groupBy("label").count().collect()}
    allow, block = seen.get("allow", 0), seen.get("block", 0)

    words = word_counts(pages, F.col(html_col) if html_col is not None else F.regexp_replace(F.col(url_col), "(?s)^.*?://[^/?#]*", " "))
    split = written(split_runs(pieces.select("run").distinct(), words), "url-splits")
    odds = naive_bayes(pieces, split)
    spread = odds.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    met = parts.withColumn("salt", F.pmod(F.xxhash64("uid"), F.lit(SALTS)).cast("int")).join(spread, ["kind", "run", "salt"])
    added = met.groupBy("uid").agg(F.sum("odds").alias("odds"))
    scored = urls.join(added, "uid", "left").withColumn("block_odds", F.round(F.coalesce("odds", F.lit(0.0)) + math.log((block + 1) / (allow + 1)), 6))
    verdict = F.coalesce("ruled.verdict", F.when(F.col("block_odds") > 0, F.lit("block")).otherwise(F.lit("allow")))
    return scored.select("page_id", "host", "path", F.col("ruled.rule").alias("rule"), verdict.alias("verdict"), "block_odds")


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))

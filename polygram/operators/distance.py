"""Distances between ranked profiles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def reference_sizes(refs: DataFrame, penalty: str | int = "profile_size") -> DataFrame:
    """(ref, penalty) of each reference profile (columns key, gram, rnk)."""
    size = F.count("*").cast("long")
    if penalty == "profile_size":
        value: Column = size
    elif penalty == "profile_size_plus_one":
        value = size + 1
    else:
        value = F.lit(int(penalty)).cast("long")
    return refs.groupBy(F.col("key").alias("ref")).agg(value.alias("penalty"))


def out_of_place(docs: DataFrame, refs: DataFrame, penalty: str | int = "profile_size") -> DataFrame:
    """(doc_id, ref, dist, size, hits, norm) for every document profile (key, gram, rnk) and every reference.

    A gram of the document costs its difference of rank in the reference, or the penalty where it's missing there. Only hits
    are joined: dist = penalty * size + sum over hits of (difference - penalty). Pairs without a hit come from the
    list of documents and the list of references, a row each.
    """
    limits = reference_sizes(refs, penalty)
    sizes = docs.groupBy(F.col("key").alias("doc_id")).agg(F.count("*").cast("long").alias("size"))
    d = docs.select(F.col("key").alias("doc_id"), "gram", F.col("rnk").alias("r"))
    hits = d.join(refs.select(F.col("key").alias("ref"), "gram", F.col("rnk").alias("q")), "gram")
    hits = hits.groupBy("doc_id", "ref").agg(F.sum(F.abs(F.col("r") - F.col("q"))).alias("moved"), F.count("*").alias("hits"))
    pairs = sizes.crossJoin(limits).join(hits, ["doc_id", "ref"], "left")
    dist = F.col("penalty") * F.col("size") + F.coalesce("moved", F.lit(0)) - F.col("penalty") * F.coalesce("hits", F.lit(0))
    norm = dist / F.nullif((F.col("size") * F.col("penalty")).cast("double"), F.lit(0.0))
    return pairs.select("doc_id", "ref", dist.alias("dist"), "size", F.coalesce("hits", F.lit(0)).cast("long").alias("hits"), norm.alias("norm"))


def rank_distance(a: DataFrame, b: DataFrame, kind: str = "footrule") -> DataFrame:
    """(key_a, key_b, value) of all profile pairs: 'footrule' with both sides' misses, 'spearman' or 'kendall' on common grams."""
    x = a.select(F.col("key").alias("key_a"), "gram", F.col("rnk").alias("ra"))
    y = b.select(F.col("key").alias("key_b"), "gram", F.col("rnk").alias("rb"))
    common = x.join(y, "gram")
    if kind == "footrule":
        na = a.groupBy(F.col("key").alias("key_a")).agg(F.count("*").alias("na"))
        nb = b.groupBy(F.col("key").alias("key_b")).agg(F.count("*").alias("nb"))
        hits = common.groupBy("key_a", "key_b").agg(F.sum(F.abs(F.col("ra") - F.col("rb"))).alias("moved"), F.count("*").alias("n"))
        pairs = na.crossJoin(nb).join(hits, ["key_a", "key_b"], "left").na.fill(0, ["moved", "n"])
        return pairs.select("key_a", "key_b", (F.col("moved") + (F.col("na") - F.col("n")) * F.col("nb") + (F.col("nb") - F.col("n")) * F.col("na")).cast("double").alias("value"))
    if kind == "spearman":
        return common.groupBy("key_a", "key_b").agg(F.corr(F.col("ra").cast("double"), F.col("rb").cast("double")).alias("value"))
    if kind == "kendall":
        other = common.select(F.col("key_a").alias("ka"), F.col("key_b").alias("kb"), F.col("ra").alias("sa"), F.col("rb").alias("sb"))
        pairs = common.join(other, (F.col("key_a") == F.col("ka")) & (F.col("key_b") == F.col("kb")) & (F.col("ra") < F.col("sa")))
        agree = F.signum((F.col("sb") - F.col("rb")).cast("double"))
        return pairs.groupBy("key_a", "key_b").agg(F.avg(agree).alias("value"))
    raise ValueError(f"unknown kind {kind!r}")

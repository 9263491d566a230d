"""Distances between languages or categories and what they show."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .distance import out_of_place
from .stemming import single_link_tree


def distance_matrix(profile: DataFrame, k: int = 5000, scale: float | None = None) -> DataFrame:
    """(a, b, dist) of all ordered pairs of keys, each profile cut at `k` first; dist / scale to 2 places on request."""
    cut = profile.where(F.col("rnk") <= k)
    found = out_of_place(cut, cut).select(F.col("doc_id").alias("a"), F.col("ref").alias("b"), "dist")
    return found if scale is None else found.withColumn("dist", F.round(F.col("dist") / scale, 2))


def nearest(matrix: DataFrame) -> DataFrame:
    """(a, nearest, dist): the other key at the least distance, ties by name."""
    best = F.min(F.struct("dist", "b"))
    return matrix.where("a <> b").groupBy("a").agg(best.alias("m")).select("a", F.col("m.b").alias("nearest"), F.col("m.dist").alias("dist"))


def profile_overlap(profile: DataFrame, k: int | None = None) -> DataFrame:
    """(a, b, common): grams that two keys' profiles share, a < b."""
    cut = profile if k is None else profile.where(F.col("rnk") <= k)
    x, y = cut.select(F.col("key").alias("a"), "gram"), cut.select(F.col("key").alias("b"), "gram")
    return x.join(y, "gram").where("a < b").groupBy("a", "b").agg(F.count("*").alias("common"))


def family_check(matrix: DataFrame, families: DataFrame) -> DataFrame:
    """(a, nearest, dist, same_family) with families (name, family)."""
    own, other = families.select(F.col("name").alias("a"), F.col("family").alias("fa")), families.select(F.col("name").alias("nearest"), F.col("family").alias("fb"))
    return nearest(matrix).join(own, "a", "left").join(other, "nearest", "left").select("a", "nearest", "dist", (F.col("fa") == F.col("fb")).alias("same_family"))


def matrix_tree(matrix: DataFrame) -> DataFrame:
    """Single-link merges (a, b, height) of a symmetric matrix."""
    return single_link_tree(matrix.where("a < b").select("a", "b", F.col("dist").cast("double").alias("height")))

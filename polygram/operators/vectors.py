"""Documents as vectors of gram frequencies: similarity, sorting, retrieval by example, clustering."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import text_grams


def doc_vectors(docs: DataFrame, n: int = 5, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, gram, w, c): relative frequencies and counts of the raw n-grams of a text."""
    grams = docs.select(F.col(doc).alias("doc_id"), F.explode(text_grams(F.lower(F.col(text)), n)).alias("gram"))
    counts = grams.groupBy("doc_id", "gram").agg(F.count("*").alias("c"))
    return counts.withColumn("w", F.col("c") / F.sum("c").over(Window.partitionBy("doc_id")).cast("double")).select("doc_id", "gram", "w", "c")


def centred(vectors: DataFrame) -> DataFrame:
    """Weights minus the collection's mean weight of the gram, on the grams that a document has."""
    n = vectors.select("doc_id").distinct().agg(F.count("*").alias("n"))
    mean = vectors.groupBy("gram").agg(F.sum("w").alias("s")).crossJoin(n).select("gram", (F.col("s") / F.col("n")).alias("mean"))
    return vectors.join(mean, "gram").select("doc_id", "gram", (F.col("w") - F.col("mean")).alias("w"))


def vector_sim(a: DataFrame, b: DataFrame, kind: str = "cosine") -> DataFrame:
    """(a, b, sim) of the vectors of a query set against a collection, by a join on grams; pairs without a common gram have no row.

    Vectors with counts are compared on them: sums of whole numbers don't depend on the order of adding, and one division is left.
    """
    if "c" in a.columns and "c" in b.columns:
        return _count_sim(a, b, kind)
    x, y = a.select(F.col("doc_id").alias("a"), "gram", F.col("w").alias("wa")), b.select(F.col("doc_id").alias("b"), "gram", F.col("w").alias("wb"))
    dots = x.join(y, "gram").groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"))
    if kind == "scalar":
        return dots.select("a", "b", F.col("dot").alias("sim"))
    if kind != "cosine":
        raise ValueError(f"unknown kind {kind!r}")
    na = a.groupBy(F.col("doc_id").alias("a")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("na"))
    nb = b.groupBy(F.col("doc_id").alias("b")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("nb"))
    return dots.join(na, "a").join(nb, "b").select("a", "b", (F.col("dot") / F.nullif(F.col("na") * F.col("nb"), F.lit(0.0))).alias("sim"))


def _count_sim(a: DataFrame, b: DataFrame, kind: str) -> DataFrame:
    def sums(v: DataFrame, name: str) -> DataFrame:
        return v.groupBy(F.col("doc_id").alias(name)).agg(F.sum("c").cast("double").alias(f"t{name}"), F.sum(F.col("c") * F.col("c")).cast("double").alias(f"s{name}"))

    x, y = a.select(F.col("doc_id").alias("a"), "gram", F.col("c").alias("ca")), b.select(F.col("doc_id").alias("b"), "gram", F.col("c").alias("cb"))
    dots = x.join(y, "gram").groupBy("a", "b").agg(F.sum(F.col("ca") * F.col("cb")).cast("double").alias("dot")).join(sums(a, "a"), "a").join(sums(b, "b"), "b")
    below = {"scalar": F.col("ta") * F.col("tb"), "cosine": F.sqrt(F.col("sa") * F.col("sb"))}
    if kind not in below:
        raise ValueError(f"unknown kind {kind!r}")
    return dots.select("a", "b", (F.col("dot") / F.nullif(below[kind], F.lit(0.0))).alias("sim"))


def sort_by_similarity(vectors: DataFrame, ref_id: int) -> DataFrame:
    """(doc_id, sim) of a collection in falling similarity to one document; those without a common gram last, with 0."""
    sims = vector_sim(vectors.where(F.col("doc_id") == ref_id), vectors).select(F.col("b").alias("doc_id"), "sim")
    return vectors.select("doc_id").distinct().join(sims, "doc_id", "left").select("doc_id", F.coalesce("sim", F.lit(0.0)).alias("sim")).orderBy(F.desc(F.round("sim", 9)), "doc_id")


def nearest_documents(queries: DataFrame, vectors: DataFrame, k: int = 5) -> DataFrame:
    """(a, rank, b, sim): the k nearest other documents of each query document."""
    place = F.row_number().over(Window.partitionBy("a").orderBy(F.desc(F.round("sim", 9)), "b"))
    return vector_sim(queries, vectors).where("a <> b").withColumn("rank", place).where(F.col("rank") <= k).select("a", "rank", "b", "sim")


def _hashed(docs: DataFrame, n: int, features: int) -> DataFrame:
    from pyspark.ml.feature import HashingTF, Normalizer

    grams = docs.select("doc_id", text_grams(F.lower("text"), n).alias("grams"))
    counts = HashingTF(inputCol="grams", outputCol="tf", numFeatures=features).transform(grams)
    return Normalizer(inputCol="tf", outputCol="features").transform(counts).select("doc_id", "features")


def cluster_documents(docs: DataFrame, k: int = 4, n: int = 3, features: int = 4096, seed: int = 7) -> DataFrame:
    """(doc_id, cluster) by k-means over hashed gram vectors of unit length."""
    from pyspark.ml.clustering import KMeans

    vectors = _hashed(docs, n, features)
    return KMeans(k=k, seed=seed, featuresCol="features", predictionCol="cluster").fit(vectors).transform(vectors).select("doc_id", "cluster")


def approximate_neighbours(docs: DataFrame, queries: DataFrame, threshold: float = 0.5, n: int = 5, features: int = 1 << 18, tables: int = 8, seed: int = 7) -> DataFrame:
    """(a, b, jaccard distance) of query documents against a collection by MinHash buckets over gram sets."""
    from pyspark.ml.feature import HashingTF, MinHashLSH

    def sets(x: DataFrame) -> DataFrame:
        grams = x.select("doc_id", text_grams(F.lower("text"), n).alias("grams")).where(F.size("grams") > 0)
        return HashingTF(inputCol="grams", outputCol="features", numFeatures=features, binary=True).transform(grams).select("doc_id", "features")

    every = sets(docs)
    model = MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=tables, seed=seed).fit(every)
    pairs = model.approxSimilarityJoin(sets(queries), every, threshold, "distance")
    return pairs.select(F.col("datasetA.doc_id").alias("a"), F.col("datasetB.doc_id").alias("b"), "distance").where("a <> b")

"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .identify import UNDETERMINED


def confusion(preds: DataFrame, truth: str = "truth", pred: str = "label") -> DataFrame:
    return preds.groupBy(F.col(truth).alias("truth"), F.col(pred).alias("pred")).agg(F.count("*").alias("n"))


def accuracy(preds: DataFrame, by: list[str] | None = None, truth: str = "truth", pred: str = "label") -> DataFrame:
    """rows, right, undetermined, accuracy over all rows and over the decided ones."""
    right = F.sum((F.col(pred) == F.col(truth)).cast("long"))
    open_ = F.sum((F.col(pred) == UNDETERMINED).cast("long"))
    out = preds.groupBy(*(by or [])).agg(F.count("*").alias("n"), right.alias("n_right"), open_.alias("n_undetermined"))
    return out.withColumns({"accuracy": F.col("n_right") / F.col("n").cast("double"), "decided_accuracy": F.col("n_right") / F.nullif((F.col("n") - F.col("n_undetermined")).cast("double"), F.lit(0.0))})


def class_report(preds: DataFrame, truth: str = "truth", pred: str = "label") -> DataFrame:
    """(label, precision, recall, f1) of each true class."""
    pairs = confusion(preds, truth, pred)
    t = pairs.groupBy(F.col("truth").alias("label")).agg(F.sum("n").alias("n_true"), F.sum(F.when(F.col("truth") == F.col("pred"), F.col("n")).otherwise(F.lit(0))).alias("hit"))
    p = pairs.groupBy(F.col("pred").alias("label")).agg(F.sum("n").alias("n_pred"))
    out = t.join(p, "label", "left").withColumns({"precision": F.col("hit") / F.nullif(F.col("n_pred").cast("double"), F.lit(0.0)), "recall": F.col("hit") / F.col("n_true").cast("double")})
    return out.select("label", F.coalesce("precision", F.lit(0.0)).alias("precision"), "recall", F.coalesce(2 * F.col("precision") * F.col("recall") / F.nullif(F.col("precision") + F.col("recall"), F.lit(0.0)), F.lit(0.0)).alias("f1"))


def threshold_sweep(nearest: DataFrame, thresholds: list[float], truth: str = "truth") -> DataFrame:
    """(threshold, decided, n_right): coverage against accuracy of a rejection threshold on the normalised distance."""
    rows = nearest.withColumn("threshold", F.explode(F.array(*(F.lit(t) for t in thresholds))))
    decided = (F.col("norm") <= F.col("threshold")) & (F.col("label") != UNDETERMINED)
    return rows.groupBy("threshold").agg(F.sum(F.coalesce(decided, F.lit(False)).cast("long")).alias("decided"), F.sum(F.coalesce(decided & (F.col("label") == F.col(truth)), F.lit(False)).cast("long")).alias("n_right"))


def retrieval_measures(ranked: DataFrame, relevant: DataFrame, k: int = 10) -> DataFrame:
    """(queries, recall_at_k, reciprocal_rank, precision_at_k), means over the queries of relevant (query_id, doc_id)."""
    hits = relevant.join(ranked.where(F.col("rank") <= k), ["query_id", "doc_id"], "left")
    each = hits.groupBy("query_id").agg(F.count("*").alias("n"), F.count("rank").alias("found"), F.min("rank").alias("first"))
    return each.agg(F.count("*").alias("queries"), F.avg(F.col("found") / F.col("n").cast("double")).alias("recall_at_k"), F.avg(F.coalesce(1.0 / F.col("first"), F.lit(0.0))).alias("reciprocal_rank"), F.avg(F.col("found") / F.lit(float(k))).alias("precision_at_k"))


def purity(clusters: DataFrame, truth: str, cluster: str = "cluster") -> DataFrame:
    """(n, purity): share of rows of their cluster's largest class."""
    counts = clusters.groupBy(cluster, truth).agg(F.count("*").alias("n"))
    return counts.groupBy(cluster).agg(F.sum("n").alias("n"), F.max("n").alias("top")).agg(F.sum("n").alias("n"), (F.sum("top") / F.sum("n").cast("double")).alias("purity"))


def pair_measures(clusters: DataFrame, truth: str, cluster: str = "cluster") -> DataFrame:
    """(precision, recall) of pairs put together, from sums of squares: no pair is made."""
    pairs = lambda n: n * (n - 1) / 2
    both = clusters.groupBy(cluster, truth).agg(F.count("*").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("both"))
    one = clusters.groupBy(cluster).agg(F.count("*").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("made"))
    two = clusters.groupBy(truth).agg(F.count("*").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("meant"))
    return both.crossJoin(one).crossJoin(two).select((F.col("both") / F.nullif("made", F.lit(0.0))).alias("precision"), (F.col("both") / F.nullif("meant", F.lit(0.0))).alias("recall"))


def correction_rate(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """(n, top1, top5): shares of corrupted words whose true word (word, truth) is the first, or among the first five."""
    best = truth.join(candidates.withColumnRenamed("candidate", "truth"), ["word", "truth"], "left").groupBy("word", "truth").agg(F.min("rank").alias("rank"))
    return best.agg(F.count("*").alias("n"), F.avg(F.coalesce((F.col("rank") == 1).cast("double"), F.lit(0.0))).alias("top1"), F.avg(F.coalesce((F.col("rank") <= 5).cast("double"), F.lit(0.0))).alias("top5"))


def plan_cost(df: DataFrame) -> dict[str, int]:
    """Operators of a physical plan that cost: exchanges, broadcasts, sorts, Python steps, nested loops."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    names = {"exchanges": "Exchange hashpartitioning", "range_exchanges": "Exchange rangepartitioning", "broadcasts": "BroadcastExchange", "sorts": "Sort [", "python": "InPandas", "nested_loops": "NestedLoopJoin", "cartesian": "CartesianProduct", "group_limits": "WindowGroupLimit"}
    return {k: plan.count(v) for k, v in names.items()}

"""Mixing sources to target weights by nested hash thresholds.

Sizes are summed by source and hash bucket; a cumulated histogram finds the bucket in which a source's budget ends; only
that bucket is summed again by the next bits of the hash, until one hash value is left. A document is then taken when its
hash is below its source's threshold: a filter, without a sort of the documents. A target above the source's size takes
the source whole once or twice and the rest by the threshold. Budgets nest: a smaller target takes a subset.

The value at the threshold is taken when that ends nearer the target. Thresholds come from all rows, and the hash from
doc_id, source and size, so reruns agree.

Defined results: null text has size 0; null source is a source, ordered last; rows equal in doc_id, source and size
share a hash and are taken together; a table without words takes nothing and has targets 0; an empty table gives no rows.
"""

from __future__ import annotations

from math import lcm

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, words, written

WEIGHTS = (3, 1, 2)
#: The budget of all sources together, in hundredths of all sizes, and a source's limit in sizes.
BUDGET_PERCENT, REPEATS = 150, 2
#: A hash has BITS * LEVELS bits, the first HEX hexadecimal digits of an MD5 sum.
BITS, LEVELS, HEX = 12, 4, 12


def hash_of(doc_id: Column, source: Column, size: Column) -> Column:
    """48 bits that both Spark and DuckDB can make."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", doc_id.cast("string"), source, size.cast("string"))), 1, HEX), 16, 10).cast("long")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget_percent: int = BUDGET_PERCENT, repeats: int = REPEATS) -> DataFrame:
    """(source, source_size) -> with target: shares by weight, stopped at `repeats` sizes, the excess reshared by weight.

    Stopped sources are those with the least limit per weight, so one pass in that order finds the final share. The
    windows run over sources, a row each.
    """
    unit = lcm(*weights)
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weight = F.element_at(F.array(*(F.lit(w) for w in weights)), ((rank - 1) % len(weights) + 1).cast("int")).cast("long")
    out = sizes.withColumn("rank", rank).withColumn("weight", weight).withColumn("limit", repeats * F.col("source_size"))
    by_limit = Window.orderBy(F.expr(f"`limit` * ({unit}L div weight)"), "rank")
    everything = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    out = out.withColumns(
        {
            "total": F.sum("source_size").over(everything),
            "stopped": F.coalesce(F.sum("limit").over(by_limit.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
            "open_weight": F.sum("weight").over(by_limit.rowsBetween(0, Window.unboundedFollowing)),
            "place": F.row_number().over(by_limit),
        }
    )
    out = out.withColumn("left", budget_percent * F.col("total") - 100 * F.col("stopped"))
    out = out.withColumn("open", F.col("left") * F.col("weight") <= 100 * F.col("limit") * F.col("open_weight"))
    share = F.min(F.when(F.col("open"), F.struct("place", "left", "open_weight"))).over(everything)
    out = out.withColumn("share", share)
    shared = F.col("share.left") * F.col("weight") / (100.0 * F.col("share.open_weight"))
    return out.select("source", "source_size", F.when(F.coalesce(F.col("place") >= F.col("share.place"), F.lit(False)), shared).otherwise(F.col("limit").cast("double")).alias("target"))


def _bucket(level: int) -> Column:
    return F.shiftright("h", BITS * (LEVELS - 1 - level)).bitwiseAND((1 << BITS) - 1)


def thresholds(sized: DataFrame, aims: DataFrame) -> DataFrame:
    """(source, source_size, target) -> with whole (times all is taken), threshold and at_threshold (also taken at it)."""
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    plan = aims.withColumn("whole", whole).withColumn("rest", F.col("target") - F.col("whole") * F.col("source_size"))
    plan = plan.withColumns({"prefix": F.lit(0).cast("long"), "before": F.lit(0).cast("long"), "here": F.lit(0).cast("long")})
    for level in range(LEVELS):
        in_edge = F.shiftright("h", BITS * (LEVELS - level)) == F.col("p")
        inside = sized.join(plan.select(F.col("source").alias("s"), F.col("prefix").alias("p")), F.col("source").eqNullSafe(F.col("s")) & in_edge) if level else sized
        histogram = inside.groupBy("source", _bucket(level).alias("bucket")).agg(F.sum("size").alias("held")).where("held > 0")
        histogram = histogram.withColumn("reached", F.sum("held").over(Window.partitionBy("source").orderBy("bucket")))
        at = F.col("before") + F.col("reached")
        joined = plan.join(histogram.select(F.col("source").alias("s"), "bucket", "held", "reached"), F.col("source").eqNullSafe(F.col("s")), "left")
        joined = joined.withColumn("edge", F.when(at > F.col("rest"), F.struct("bucket", (at - F.col("held")).alias("before"), F.col("held").alias("here"))))
        keys = ["source", "source_size", "target", "whole", "rest"]
        plan = joined.groupBy(*keys).agg(F.min("edge").alias("edge"), F.first("prefix").alias("prefix"), F.first("before").alias("old"))
        plan = plan.select(*keys, (F.col("prefix") * (1 << BITS) + F.coalesce("edge.bucket", F.lit(0))).alias("prefix"), F.coalesce("edge.before", "old").alias("before"), F.coalesce("edge.here", F.lit(0)).alias("here"))
        plan = written(plan, "mixing-plan")
    nearer = (F.col("here") > 0) & (F.col("before") + F.col("here") - F.col("rest") < F.col("rest") - F.col("before"))
    threshold = F.when(F.col("rest") > 0, F.col("prefix")).otherwise(F.lit(-1))
    return plan.select("source", "source_size", "target", "whole", threshold.alias("threshold"), nearer.alias("at_threshold"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget_percent: int = BUDGET_PERCENT, repeats: int = REPEATS, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """`docs` with size, source_size, target and times (copies that the mix takes); columns of those names are replaced.

    `mixed_rows` gives the rows of `docs` themselves, as often as they are taken.
    """
    own = {"size", "source_size", "target", "times"}
    return _picked(docs, [c for c in docs.columns if c not in own], weights, budget_percent, repeats, id_col, text_col, source_col).select("_doc.*", "size", "source_size", "target", "times")


def mixed_rows(docs: DataFrame, **options) -> DataFrame:
    """The rows of `docs`, all columns as they are whatever their names, once for each time that the mix takes them."""
    taken = _picked(docs, docs.columns, **options).where("times > 0").select("_doc", F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))).alias("_copy"))
    return taken.select("_doc.*")


def _picked(docs: DataFrame, columns: list[str], weights: tuple[int, ...] = WEIGHTS, budget_percent: int = BUDGET_PERCENT, repeats: int = REPEATS, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(_doc, size, source_size, target, times) with `columns` of a row in _doc."""
    size = F.size(words(F.col(text_col))).cast("long")
    keyed = docs.select(F.struct(*(F.col(f"`{c}`") for c in columns)).alias("_doc"), F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), size.alias("size"))
    keyed = keyed.withColumn("h", hash_of(F.col("doc_id"), F.col("source"), F.col("size")))
    sized = written(keyed.select("doc_id", "source", "size", "h"), "mixing-sizes")
    aims = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, budget_percent, repeats)
    plan = thresholds(sized, aims).withColumnRenamed("source", "s")
    picked = keyed.join(plan, F.col("source").eqNullSafe(F.col("s")))
    extra = (F.col("h") < F.col("threshold")) | ((F.col("h") == F.col("threshold")) & F.col("at_threshold"))
    return picked.select("_doc", "size", "source_size", "target", (F.col("whole") + extra.cast("long")).alias("times"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))


def mixed_sql(docs: str, columns: str) -> str:
    """DuckDB SQL for the mix of table `docs`: the budget's end is found by a running sum in hash order."""
    cases = " ".join(f"WHEN {i} THEN {w}" for i, w in enumerate(WEIGHTS))
    unit = lcm(*WEIGHTS)
    return f"""
    sized AS (
      SELECT {columns}, len(list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> ''))::BIGINT AS size FROM {docs}),
    hashed AS (SELECT *, ('0x' || substr(md5(concat_ws(':', doc_id::VARCHAR, source, size::VARCHAR)), 1, {HEX}))::BIGINT AS h FROM sized),
    by_source AS (SELECT source, sum(size)::BIGINT AS source_size FROM hashed GROUP BY source),
    weighed AS (
      SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(WEIGHTS)} {cases} END AS weight,
        row_number() OVER (ORDER BY source NULLS LAST) AS rk, {REPEATS} * source_size AS lim, sum(source_size) OVER () AS total FROM by_source),
    ordered AS (
      SELECT *, row_number() OVER o AS place, coalesce(sum(lim) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS stopped,
        sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open_weight
      FROM weighed WINDOW o AS (ORDER BY lim * ({unit} // weight), rk)),
    opened AS (SELECT *, {BUDGET_PERCENT} * total - 100 * stopped AS rest FROM ordered),
    shared AS (SELECT rest, open_weight, place FROM opened WHERE rest * weight <= 100 * lim * open_weight ORDER BY place LIMIT 1),
    aims AS (
      SELECT o.source, o.source_size, CASE WHEN o.place >= s.place THEN (s.rest * o.weight)::DOUBLE / (100.0 * s.open_weight)::DOUBLE ELSE o.lim::DOUBLE END AS target
      FROM opened o LEFT JOIN shared s ON true),
    planned AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM aims),
    by_hash AS (SELECT source, h, sum(size) AS held FROM hashed GROUP BY source, h HAVING sum(size) > 0),
    reached AS (SELECT *, sum(held) OVER (PARTITION BY source ORDER BY h) AS upto FROM by_hash),
    edges AS (
      SELECT p.source, min(r.h) AS threshold, arg_min(r.held, r.h) AS here, arg_min(r.upto - r.held, r.h) AS before, any_value(p.target - p.whole * p.source_size) AS rest
      FROM planned p JOIN reached r ON p.source IS NOT DISTINCT FROM r.source WHERE r.upto > p.target - p.whole * p.source_size GROUP BY p.source),
    mixed AS (
      SELECT d.*, p.source_size, p.target,
        p.whole + CASE WHEN d.h < e.threshold OR (d.h = e.threshold AND e.before + e.here - e.rest < e.rest - e.before) THEN 1 ELSE 0 END AS times
      FROM hashed d JOIN planned p ON d.source IS NOT DISTINCT FROM p.source LEFT JOIN edges e ON d.source IS NOT DISTINCT FROM e.source)
    """


ORACLE_SQL = f"WITH {mixed_sql('documents', 'doc_id, source')} SELECT doc_id, size, source_size, target, (size * times)::BIGINT AS taken FROM mixed"

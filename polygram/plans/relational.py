"""The relational surface that users of the methods need: joins, set operations, windows, grouping sets, times."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators.identify import split_documents
from ..sources.io import load_table
from ..streaming import streams
from . import sql
from .identification import documents

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLE_SQL[name] = oracle
        return f

    return add


@query("docs_filtered", "SELECT doc_id, lang, n_chars FROM documents WHERE lang IN ('de', 'fr') AND n_chars BETWEEN 200 AND 2000 AND text LIKE '% de%'")
def docs_filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    return docs.where(F.col("lang").isin("de", "fr") & F.col("n_chars").between(200, 2000) & F.col("text").like("% de%")).select("doc_id", "lang", "n_chars")


@query("join_labels", "SELECT d.lang, l.quality, l.toxic, count(*) AS n, sum(d.n_chars)::BIGINT AS chars FROM documents d JOIN labels l USING (doc_id) GROUP BY ALL")
def join_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents", ["doc_id", "lang", "n_chars"])
    return docs.join(load_table(spark, sf_dir, "labels"), "doc_id").groupBy("lang", "quality", "toxic").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("oov_words", f"WITH t AS (SELECT lang, unnest({sql.tokens('text')}) AS w, doc_id % 2 AS half FROM documents), a AS (SELECT DISTINCT lang, w FROM t WHERE half = 0), b AS (SELECT DISTINCT lang, w FROM t WHERE half = 1) SELECT lang, count(*) AS n FROM b ANTI JOIN a USING (lang, w) GROUP BY lang")
def oov_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of one half of the documents that the other half lacks, by language."""
    words = documents(spark, sf_dir).select("lang", F.explode(tokens(F.col("text"))).alias("w"), (F.col("doc_id") % 2).alias("half"))
    a, b = (words.where(F.col("half") == i).select("lang", "w").distinct() for i in (0, 1))
    return b.join(a, ["lang", "w"], "left_anti").groupBy("lang").agg(F.count("*").alias("n"))


@query("vocab_setops", f"WITH t AS (SELECT DISTINCT lang, unnest({sql.tokens('text')}) AS w FROM documents), e AS (SELECT w FROM t WHERE lang = 'es'), f AS (SELECT w FROM t WHERE lang = 'fr') SELECT 'both' AS part, count(*) AS n FROM (SELECT * FROM e INTERSECT SELECT * FROM f) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM e UNION SELECT * FROM f) UNION ALL SELECT 'es_only', count(*) FROM (SELECT * FROM e EXCEPT SELECT * FROM f)")
def vocab_setops(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = documents(spark, sf_dir).select("lang", F.explode(tokens(F.col("text"))).alias("w")).distinct()
    e, f = (words.where(F.col("lang") == x).select("w") for x in ("es", "fr"))
    parts = [x.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n") for name, x in (("both", e.intersect(f)), ("either", e.union(f).distinct()), ("es_only", e.subtract(f)))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query("stats_rollup", "SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def stats_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "documents", ["lang", "source", "n_chars"]).rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("stats_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def stats_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "documents", ["lang", "source"]).cube("lang", "source").agg(F.count("*").alias("n"))


@query("split_docs", "SELECT doc_id, min(doc_id) OVER (PARTITION BY coalesce(text, '')) AS grp, min(doc_id) OVER (PARTITION BY coalesce(text, '')) % 5 = 0 AS is_test FROM documents")
def split_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return split_documents(documents(spark, sf_dir)).select("doc_id", "grp", "is_test")


@query("event_running", "SELECT event_id, user_id, round(sum(value) OVER w, 6) AS running, count(*) OVER w AS n, ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)")
def event_running(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    w = order.rowsBetween(-9, 0)
    events = load_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "value"])
    return events.select("event_id", "user_id", F.round(F.sum("value").over(w), 6).alias("running"), F.count("*").over(w).alias("n"), F.ntile(4).over(order).alias("quarter"))


@query("events_asof", "WITH p AS (SELECT * FROM events WHERE event_type = 'purchase'), o AS (SELECT * FROM events WHERE event_type <> 'purchase') SELECT p.event_id, max(o.ts) AS before_ts FROM p LEFT JOIN o ON o.user_id = p.user_id AND o.ts < p.ts GROUP BY p.event_id")
def events_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time of the last other event of the user before each purchase: one window over the union instead of a range join."""
    events = load_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"])
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(Window.unboundedPreceding, -1)
    stamped = events.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    other = F.max(F.when(F.col("event_type") != "purchase", F.col("ts"))).over(w)
    return stamped.withColumn("before_ts", other).where("event_type = 'purchase'").select("event_id", "before_ts")


@query("events_interval", "SELECT p.event_id, count(o.event_id) AS near FROM events p LEFT JOIN events o ON o.user_id = p.user_id AND o.event_id <> p.event_id AND abs(epoch_us(o.ts) - epoch_us(p.ts)) <= 3600000000 WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def events_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of the user within an hour of each purchase: an equi-join on hour buckets, three per purchase, then the exact band."""
    events = load_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"]).withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).withColumn("hour", F.floor(F.col("us") / 3_600_000_000))
    asked = events.where("event_type = 'purchase'").select("event_id", "user_id", "us", F.explode(F.array(F.col("hour") - 1, F.col("hour"), F.col("hour") + 1)).alias("hour"))
    other = events.select(F.col("event_id").alias("oid"), "user_id", F.col("us").alias("ous"), "hour")
    hits = asked.join(other, ["user_id", "hour"]).where((F.col("oid") != F.col("event_id")) & (F.abs(F.col("ous") - F.col("us")) <= 3_600_000_000))
    return asked.select("event_id").distinct().join(hits.groupBy("event_id").agg(F.count("*").alias("near")), "event_id", "left").select("event_id", F.coalesce("near", F.lit(0)).alias("near"))


@query("ev_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def ev_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.windowed(load_table(spark, sf_dir, "events"), "1 day").withColumn("total", F.round("total", 4))


@query("ev_sliding", "WITH s AS (SELECT *, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start FROM events) SELECT start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM s GROUP BY ALL")
def ev_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.windowed(load_table(spark, sf_dir, "events"), "1 day", "12 hours").withColumn("total", F.round("total", 4))


@query(
    "ev_session",
    "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER u < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k",
)
def ev_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.sessions(load_table(spark, sf_dir, "events"), "8 hours")


@query("json_props", "SELECT event_type, count(*) AS n, count(props) AS with_props, sum(length(props))::BIGINT AS chars FROM events GROUP BY event_type")
def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "events", ["event_type", "props"]).groupBy("event_type").agg(F.count("*").alias("n"), F.count("props").alias("with_props"), F.sum(F.length("props")).cast("long").alias("chars"))


@query("lineitem_summary", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY ALL")
def lineitem_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load_table(spark, sf_dir, "lineitem").where(F.col("l_shipdate") <= F.lit("1998-09-02").cast("timestamp_ntz"))
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))

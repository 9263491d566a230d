"""Retrieval, vectors, code streams and rules over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import codestream, idgrams, measures, retrieval, rules, vectors, wordblocks
from ..operators.profiles import stop_words
from ..operators.spelling import corrupt_text
from ..sources.io import load_table, materialised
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


def _terms_sql(name: str, source: str, key: str, text: str, kind: str) -> str:
    """CTE `name` (term, id, tf)."""
    words = f"SELECT {key} AS id, unnest({sql.tokens(text)}) AS w FROM {source}"
    terms = f"SELECT id, unnest({sql.char_grams('w', 4)}) AS term FROM ({words})" if kind == "char" else f"SELECT id, w AS term FROM ({words})"
    return f"{name} AS (SELECT term, id, count(*) AS tf FROM ({terms}) GROUP BY ALL)"


_COSINE = """
    nd AS (SELECT count(DISTINCT id) AS n FROM ix), idf AS (SELECT term, ln(any_value(n) / count(*)::DOUBLE) AS idf FROM ix, nd GROUP BY term),
    norms AS (SELECT id, sqrt(sum(pow((1 + ln(tf)) * idf, 2))) AS norm FROM ix JOIN idf USING (term) GROUP BY id),
    sc AS (SELECT q.id AS query_id, ix.id AS doc_id, sum((1 + ln(ix.tf)) * (1 + ln(q.tf)) * idf * idf) / any_value(norm) AS score FROM q JOIN ix USING (term) JOIN idf USING (term) JOIN norms ON norms.id = ix.id GROUP BY ALL),
    top AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, doc_id)::INT AS rank, doc_id, score FROM sc WHERE score > 0 QUALIFY rank <= 10)"""


def _items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "benchmark").select("item_id", "text")


def _search(name: str, kind: str) -> None:
    oracle = f"WITH {_terms_sql('ix', 'documents', 'doc_id', 'text', kind)}, {_terms_sql('q', 'benchmark', 'item_id', 'text', kind)}, {_COSINE} SELECT query_id, rank, doc_id, round(score, 5) AS score FROM top"

    @query(name, oracle)
    def _(spark: SparkSession, sf_dir: str) -> DataFrame:
        index = retrieval.build_index(documents(spark, sf_dir), kind)
        asked = retrieval.build_index(_items(spark, sf_dir), kind, doc="item_id").withColumnRenamed("doc_id", "query_id")
        return retrieval.search(index, asked).withColumn("score", F.round("score", 5))


_search("search_char", "char")
_search("search_word", "word")


@query(
    "search_bm25",
    f"""WITH {_terms_sql('ix', 'documents', 'doc_id', 'text', 'word')}, {_terms_sql('q', 'benchmark', 'item_id', 'text', 'word')}, ln_ AS (SELECT id, sum(tf) AS len FROM ix GROUP BY id), tt AS (SELECT count(*) AS n, avg(len) AS mean FROM ln_), df AS (SELECT term, count(*) AS df FROM ix GROUP BY term),
      sc AS (SELECT q.id AS query_id, ix.id AS doc_id, sum(q.tf * ln(1 + (n - df + 0.5) / (df + 0.5)) * ix.tf * 2.2 / (ix.tf + 1.2 * (0.25 + 0.75 * len / mean))) AS score FROM q JOIN ix USING (term) JOIN df USING (term) JOIN ln_ ON ln_.id = ix.id, tt GROUP BY ALL)
      SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, doc_id)::INT AS rank, doc_id, round(score, 5) AS score FROM sc QUALIFY rank <= 10""",
)
def search_bm25(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = retrieval.build_index(documents(spark, sf_dir), "word")
    asked = retrieval.build_index(_items(spark, sf_dir), "word", doc="item_id").withColumnRenamed("doc_id", "query_id")
    return retrieval.search(index, asked, weight="bm25").withColumn("score", F.round("score", 5))


@query(
    "search_lm",
    f"""WITH {_terms_sql('ix', 'documents', 'doc_id', 'text', 'word')}, {_terms_sql('q', 'benchmark', 'item_id', 'text', 'word')}, ln_ AS (SELECT id, sum(tf) AS len FROM ix GROUP BY id), cf AS (SELECT term, sum(tf) AS cf FROM ix GROUP BY term), tt AS (SELECT sum(tf) AS total FROM ix),
      sc AS (SELECT q.id AS query_id, ix.id AS doc_id, sum(q.tf * ln(1 + 0.5 * (ix.tf / len::DOUBLE) / (0.5 * cf / total::DOUBLE))) AS score FROM q JOIN ix USING (term) JOIN cf USING (term) JOIN ln_ ON ln_.id = ix.id, tt GROUP BY ALL)
      SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, doc_id)::INT AS rank, doc_id, round(score, 5) AS score FROM sc QUALIFY rank <= 10""",
)
def search_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = retrieval.build_index(documents(spark, sf_dir), "word")
    asked = retrieval.build_index(_items(spark, sf_dir), "word", doc="item_id").withColumnRenamed("doc_id", "query_id")
    return retrieval.search_lm(index, asked).withColumn("score", F.round("score", 5))


@query(
    "search_scalar",
    f"WITH {_terms_sql('ix', 'documents', 'doc_id', 'text', 'char')}, {_terms_sql('q', 'benchmark', 'item_id', 'text', 'char')}, sc AS (SELECT q.id AS query_id, ix.id AS doc_id, sum(q.tf * ix.tf)::DOUBLE AS score FROM q JOIN ix USING (term) GROUP BY ALL) "
    "SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id)::INT AS rank, doc_id, score FROM sc QUALIFY rank <= 10",
)
def search_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranking by the plain scalar product of gram counts."""
    asked = retrieval.build_index(_items(spark, sf_dir), "char", doc="item_id").withColumnRenamed("doc_id", "query_id")
    return retrieval.scalar_search(documents(spark, sf_dir), asked)


def _squeezed(text: str) -> str:
    return f"array_to_string({sql.tokens(text)}, ' ')"


_KNOWN = f"bodies AS (SELECT doc_id, {_squeezed('text')} AS body FROM documents), items AS (SELECT item_id, {_squeezed('text')} AS pattern FROM benchmark), known AS (SELECT item_id AS query_id, doc_id FROM items JOIN bodies ON contains(body, pattern) WHERE pattern <> '')"


@query("substring_search", f"WITH {_KNOWN} SELECT query_id AS item_id, doc_id FROM known")
def substring_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return retrieval.known_items(_items(spark, sf_dir), documents(spark, sf_dir))


def _resilience_sql() -> str:
    broken = f"broken AS (SELECT item_id, array_to_string(list_transform({sql.tokens('text')}, lambda w, i: {sql.corrupt_word('w', 'item_id * 7919 + (i - 1) * 31', 40)}), ' ') AS text FROM benchmark)"
    parts = [
        f"(WITH {_KNOWN}, {broken}, {_terms_sql('ix', 'documents', 'doc_id', 'text', kind)}, {_terms_sql('q', 'broken', 'item_id', 'text', kind)}, {_COSINE}, e AS (SELECT k.query_id, count(*) AS n, count(top.rank) AS found FROM known k LEFT JOIN top USING (query_id, doc_id) GROUP BY k.query_id) SELECT '{kind}' AS terms, count(*) AS queries, round(avg(found / n::DOUBLE), 6) AS recall FROM e)"
        for kind in ("char", "word")
    ]
    return " UNION ALL ".join(parts)


@query("search_resilience", _resilience_sql())
def search_resilience(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recall in the first ten for items of which four words in ten have an error: character terms against words."""
    docs, items = documents(spark, sf_dir), _items(spark, sf_dir)
    known = retrieval.known_items(items, docs).withColumnRenamed("item_id", "query_id")
    broken = items.select("item_id", corrupt_text(tokens(F.col("text")), F.col("item_id"), 40).alias("text"))
    parts = []
    for kind in ("char", "word"):
        asked = retrieval.build_index(broken, kind, doc="item_id").withColumnRenamed("doc_id", "query_id")
        ranked = retrieval.search(retrieval.build_index(docs, kind), asked)
        parts.append(measures.retrieval_measures(ranked, known).select(F.lit(kind).alias("terms"), "queries", F.round("recall_at_k", 6).alias("recall")))
    return parts[0].unionByName(parts[1])


@query("index_size", " UNION ALL ".join(f"(WITH {_terms_sql('ix', 'documents', 'doc_id', 'text', k)} SELECT '{k}' AS kind, count(DISTINCT term) AS terms, count(*) AS postings, sum(tf)::BIGINT AS occurrences FROM ix)" for k in ("char", "word")))
def index_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [retrieval.index_size(retrieval.build_index(documents(spark, sf_dir), k)).withColumn("kind", F.lit(k)) for k in ("char", "word")]
    return parts[0].unionByName(parts[1])


_VECTORS = r"""
    body AS (SELECT doc_id, trim(regexp_replace(lower(coalesce(text, '')), '\s+', ' ', 'g')) AS t FROM documents),
    g AS (SELECT doc_id, unnest(list_transform(range(1, greatest(length(t) - 3, 1)), lambda i: substr(t, i, 5))) AS gram FROM body),
    c AS (SELECT doc_id, gram, count(*) AS c FROM g GROUP BY ALL), v AS (SELECT doc_id, gram, c AS w FROM c),
    nm AS (SELECT doc_id, sum(w * w)::DOUBLE AS norm FROM v GROUP BY doc_id)"""


@query("vec_sort", f"WITH {_VECTORS}, d AS (SELECT y.doc_id, sum(x.w * y.w) AS dot FROM v x JOIN v y USING (gram) WHERE x.doc_id = 0 GROUP BY y.doc_id) SELECT n.doc_id, round(coalesce(dot, 0) / sqrt(n.norm * (SELECT norm FROM nm WHERE doc_id = 0)), 6) AS sim FROM nm n LEFT JOIN d USING (doc_id)")
def vec_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The collection by similarity to its first document."""
    return vectors.sort_by_similarity(vectors.doc_vectors(documents(spark, sf_dir)), 0).withColumn("sim", F.round("sim", 6))


_NEAR = f"WITH {_VECTORS}, s AS (SELECT x.doc_id AS a, y.doc_id AS b, sum(x.w * y.w) AS dot FROM v x JOIN v y USING (gram) WHERE x.doc_id % 100 = 0 AND x.doc_id <> y.doc_id GROUP BY ALL), r AS (SELECT a, b, dot / sqrt(p.norm * q.norm) AS sim FROM s JOIN nm p ON p.doc_id = a JOIN nm q ON q.doc_id = b)"


@query("vec_topk", _NEAR + " SELECT a, row_number() OVER (PARTITION BY a ORDER BY round(sim, 9) DESC, b)::INT AS rank, b, round(sim, 6) AS sim FROM r QUALIFY rank <= 5")
def vec_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours of the query set (ids divisible by 100) among all documents."""
    v = vectors.doc_vectors(documents(spark, sf_dir))
    return vectors.nearest_documents(v.where(F.col("doc_id") % 100 == 0), v).withColumn("sim", F.round("sim", 6))


@query("vec_pairs", _NEAR + " SELECT a, b, round(sim, 6) AS sim FROM r WHERE sim >= 0.5")
def vec_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = vectors.doc_vectors(documents(spark, sf_dir))
    return vectors.vector_sim(v.where(F.col("doc_id") % 100 == 0), v).where((F.col("a") != F.col("b")) & (F.col("sim") >= 0.5)).withColumn("sim", F.round("sim", 6))


@query("vec_cluster")
def vec_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return measures.purity(vectors.cluster_documents(docs).join(docs.select("doc_id", "lang"), "doc_id"), "lang")


@query(
    "code_similarity",
    """WITH s AS (SELECT user_id, event_type || ' ' || lead(event_type) OVER u || ' ' || lead(event_type, 2) OVER u AS gram FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)), c AS (SELECT user_id, gram, count(*) AS c FROM s WHERE gram IS NOT NULL GROUP BY ALL),
      v AS (SELECT user_id, gram, c, sum(c) OVER (PARTITION BY user_id) AS t FROM c) SELECT x.user_id AS a, y.user_id AS b, round(sum(x.c * y.c)::DOUBLE / (any_value(x.t) * any_value(y.t))::DOUBLE, 6) AS sim FROM v x JOIN v y USING (gram) WHERE x.user_id % 10 = 0 AND x.user_id <> y.user_id GROUP BY ALL""",
)
def code_similarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streams of event types of a query set of users (ids divisible by 10) against all."""
    events = load_table(spark, sf_dir, "events", ["user_id", "ts", "event_id", "event_type"])
    v = codestream.code_vectors(codestream.code_grams(events, "user_id", ["ts", "event_id"], "event_type"))
    return codestream.code_similarity(v.where(F.col("doc_id") % 10 == 0), v).withColumn("sim", F.round("sim", 6))


@query("code_classes")
def code_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.purity(codestream.assign_classes(load_table(spark, sf_dir, "embeddings")), "label", "code")


@query(
    "shape_similarity",
    f"WITH w AS (SELECT doc_id, unnest({sql.tokens('text')}) AS w FROM documents), c AS (SELECT doc_id, {sql.shape('w')} AS gram, count(*) AS c FROM w GROUP BY ALL), v AS (SELECT doc_id, gram, c, sum(c) OVER (PARTITION BY doc_id) AS t FROM c), "
    "s AS (SELECT x.doc_id AS a, y.doc_id AS b, sum(x.c * y.c)::DOUBLE / (any_value(x.t) * any_value(y.t))::DOUBLE AS sim FROM v x JOIN v y USING (gram) WHERE x.doc_id % 100 = 0 AND x.doc_id <> y.doc_id GROUP BY ALL) SELECT a, row_number() OVER (PARTITION BY a ORDER BY round(sim, 9) DESC, b)::INT AS rank, b, round(sim, 6) AS sim FROM s QUALIFY rank <= 5",
)
def shape_similarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents by the shapes of their words, as an image shows them, for the query set."""
    from pyspark.sql import Window

    docs = documents(spark, sf_dir)
    sims = codestream.nearest_shapes(docs, F.col("doc_id") % 100 == 0)
    if sims is None:
        words = docs.select("doc_id", F.explode(tokens(F.col("text"))).alias("w"))
        v = codestream.code_vectors(words.groupBy("doc_id", codestream.shape_code(F.col("w")).alias("gram")).agg(F.count("*").alias("c")))
        sims = codestream.code_similarity(v.where(F.col("doc_id") % 100 == 0), v)
    at = F.row_number().over(Window.partitionBy("a").orderBy(F.desc(F.round("sim", 9)), "b"))
    return sims.withColumn("rank", at).where("rank <= 5").select("a", "rank", "b", F.round("sim", 6).alias("sim"))


def without_stop_words(docs: DataFrame, stop: DataFrame) -> DataFrame:
    """Documents (doc_id, lang, text, ...) whose text is their words without the stop words (key, word) of their language."""
    lists = stop.groupBy(F.col("key").alias("lang")).agg(F.collect_set("word").alias("stop"))
    kept = F.filter(tokens(F.col("text")), lambda w: ~F.coalesce(F.array_contains("stop", w), F.lit(False)))
    return docs.join(F.broadcast(lists), "lang", "left").withColumn("text", F.array_join(kept, " ")).drop("stop")


_KEPT = f"""
    ws AS (SELECT doc_id, lang, unnest({sql.tokens('text')}) AS w, generate_subscripts({sql.tokens('text')}, 1) AS pos FROM documents),
    stop AS (SELECT lang, w FROM ws GROUP BY lang, w QUALIFY row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, w) <= 50),
    kept AS (SELECT doc_id, string_agg(w, ' ' ORDER BY pos) AS text FROM ws ANTI JOIN stop USING (lang, w) GROUP BY doc_id)"""


@query("wordgram_features", f"WITH {_KEPT}, {sql.wordgrams('p', 'kept', 'doc_id', '1, 6')} SELECT gram AS feature, count(*) AS df FROM p GROUP BY gram HAVING count(*) >= 2")
def wordgram_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word grams of length 1 to 5 after stop words go."""
    docs = documents(spark, sf_dir)
    found = wordblocks.document_frequencies(docs, 5)
    if found is not None:
        return found
    return rules.wordgram_features(without_stop_words(docs, stop_words(docs, "lang")), 5).groupBy("feature").agg(F.count("*").alias("df"))


def ablation(train: DataFrame, test: DataFrame, targets: dict[str, Column], longest: int = 5) -> list[tuple]:
    """(target, max_n, n_rules, n, n_right) of rules learned for each target by the longest word gram that they may use."""
    lengths, names = list(range(1, longest + 1)), list(targets)
    train, test = (x.select("doc_id", "text", *(label.alias(f"label {i}") for i, label in enumerate(targets.values()))) for x in (train, test))
    columns = [f"label {i}" for i in range(len(names))]
    found = rules.learn_rule_sets(rules.wordgram_postings(train, longest), train.select("doc_id", *columns), columns, lengths)
    # Only what rules ask of the held-out texts is looked for.
    sets = {f"{c} by {n}": found[c, n] for n in lengths for c in columns}
    preds = rules.apply_rule_sets(rules.wordgram_features(test, longest, 1), test.select("doc_id", *columns), sets)
    right = [F.sum((F.col(f"{c} by {n}") == F.col(c)).cast("long")).alias(f"right {c} by {n}") for n in lengths for c in columns]
    row = preds.agg(F.count("*").alias("n"), *right).first()
    return [(name, n, len(found[c, n]), row["n"], row[f"right {c} by {n}"]) for n in lengths for c, name in zip(columns, names, strict=True)]


@query("rule_ablation")
def rule_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of learned rules for quality, toxic and each language by the longest word gram that they may use."""
    labels = load_table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    rows = idgrams.flagged(documents(spark, sf_dir)).withColumnRenamed("words", "text")
    stop = stop_words(rows.where("NOT is_test"), "lang")
    kept = materialised(without_stop_words(rows.join(labels, "doc_id"), stop).select("doc_id", "lang", "is_test", "text", "quality", "toxic"), "labelled")
    train, test = kept.where("NOT is_test"), kept.where("is_test")
    langs = sorted(r.lang for r in train.select("lang").where("lang IS NOT NULL").distinct().collect())
    targets = {x: F.col(x).cast("int") for x in ("quality", "toxic")} | {f"lang {x}": F.coalesce(F.col("lang") == x, F.lit(False)).cast("int") for x in langs}
    return spark.createDataFrame(ablation(train, test, targets), "target string, max_n int, n_rules int, n long, n_right long")

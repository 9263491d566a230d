"""Language models over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.sets import dice_counts
from ..operators import decode as dec
from ..operators import idgrams, lm, spelling
from ..operators.profiles import word_counts
from ..sources.io import load_table, materialised
from . import sql
from .identification import documents, split

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
LAMBDAS = (0.1, 0.3, 0.4, 0.2)


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLE_SQL[name] = oracle
        return f

    return add


def _trained(spark: SparkSession, sf_dir: str, n: int = 3) -> tuple[DataFrame, DataFrame]:
    """Counts of the training part, written once, words seen once as <unk>, and the test part under the same vocabulary."""
    train, test = (lm.with_words(x).select("doc_id", "lang", "words") for x in split(spark, sf_dir))
    vocab = lm.vocabulary(train, "lang", min_vocab=2)
    return materialised(lm.count_ngrams(lm.with_unknown(train, vocab, "lang"), "key", n), "lm-counts"), lm.with_unknown(test, vocab, "lang")


def _numbered(spark: SparkSession, sf_dir: str, with_words: bool = False) -> tuple[DataFrame, idgrams.Held | None]:
    """The documents' words with their side of the split, and the training vocabulary of `_trained` as numbers, None where it is too large to hold."""
    rows = idgrams.flagged(documents(spark, sf_dir))
    return rows, idgrams.vocabulary(rows.where("NOT is_test AND lang IS NOT NULL").select("lang", "words"), with_words)


#: ctx: the predicted words of each text with the two before them; train and test parts under the training vocabulary.
_CTX = f"""
    {sql.SPLIT},
    tok AS (SELECT doc_id, lang AS key, is_test, w, pos FROM (SELECT doc_id, lang, is_test, unnest({sql.tokens('text')}) AS w, generate_subscripts({sql.tokens('text')}, 1) AS pos FROM split)),
    voc AS (SELECT key, w FROM tok WHERE NOT is_test GROUP BY key, w HAVING count(*) >= 2),
    seq AS (SELECT t.doc_id, t.key, t.is_test, t.pos, CASE WHEN v.w IS NULL THEN '<unk>' ELSE t.w END AS word FROM tok t LEFT JOIN voc v ON v.key = t.key AND v.w = t.w
      UNION ALL SELECT doc_id, lang, is_test, len({sql.tokens('text')}) + 1, '</s>' FROM split),
    ctx AS MATERIALIZED (SELECT *, coalesce(lag(word) OVER d, '<s>') AS h1, coalesce(lag(word, 2) OVER d, '<s>') AS h2 FROM seq WINDOW d AS (PARTITION BY doc_id ORDER BY pos)),
    tr AS (SELECT * FROM ctx WHERE NOT is_test),
    c1 AS MATERIALIZED (SELECT key, word, count(*) AS c FROM tr GROUP BY ALL), c2 AS MATERIALIZED (SELECT key, h1, word, count(*) AS c FROM tr GROUP BY ALL), c3 AS MATERIALIZED (SELECT key, h2, h1, word, count(*) AS c FROM tr GROUP BY ALL),
    n1 AS (SELECT key, sum(c) AS t, count(*) AS k FROM c1 GROUP BY key), n2 AS (SELECT key, h1, sum(c) AS t FROM c2 GROUP BY ALL), n3 AS (SELECT key, h2, h1, sum(c) AS t FROM c3 GROUP BY ALL),
    p1 AS (SELECT key, word, c / t::DOUBLE AS p FROM c1 JOIN n1 USING (key)),
    p2 AS (SELECT key, h1, word, c / t::DOUBLE AS p FROM c2 JOIN n2 USING (key, h1)),
    p3 AS (SELECT key, h2, h1, word, c / t::DOUBLE AS p FROM c3 JOIN n3 USING (key, h2, h1))"""

_BACK2 = """
    l2 AS MATERIALIZED (SELECT p2.key, p2.h1, p2.word, p2.p FROM p2 JOIN c2 USING (key, h1, word) WHERE c >= 2),
    s2 AS (SELECT l2.key, l2.h1, sum(l2.p) AS seen, sum(p1.p) AS low FROM l2 JOIN p1 USING (key, word) GROUP BY ALL),
    b2 AS MATERIALIZED (SELECT n2.key, n2.h1, CASE WHEN 1 - coalesce(seen, 0) <= 1e-9 OR 1 - coalesce(low, 0) <= 1e-9 THEN 0 ELSE (1 - coalesce(seen, 0)) / (1 - coalesce(low, 0)) END AS bow FROM n2 LEFT JOIN s2 USING (key, h1))"""

_BACK3 = """
    l3 AS MATERIALIZED (SELECT p3.key, p3.h2, p3.h1, p3.word, p3.p FROM p3 JOIN c3 USING (key, h2, h1, word) WHERE c >= 2),
    q3 AS MATERIALIZED (SELECT l3.*, coalesce(l2.p, coalesce(b2.bow, 1) * p1.p) AS low FROM l3 JOIN p1 USING (key, word) LEFT JOIN l2 USING (key, h1, word) LEFT JOIN b2 USING (key, h1)),
    s3 AS MATERIALIZED (SELECT key, h2, h1, sum(p) AS seen, sum(low) AS low FROM q3 GROUP BY ALL),
    b3 AS (SELECT n3.key, n3.h2, n3.h1, n3.t, CASE WHEN 1 - coalesce(seen, 0) <= 1e-9 OR 1 - coalesce(low, 0) <= 1e-9 THEN 0 ELSE (1 - coalesce(seen, 0)) / (1 - coalesce(low, 0)) END AS bow FROM n3 LEFT JOIN s3 USING (key, h2, h1))"""

_INTERPOLATED = f"""
    te AS (SELECT * FROM ctx WHERE is_test),
    sc AS (SELECT te.doc_id, te.key, {LAMBDAS[0]} / n1.k::DOUBLE + {LAMBDAS[1]} * coalesce(p1.p, 0) + {LAMBDAS[2]} * coalesce(p2.p, 0) + {LAMBDAS[3]} * coalesce(p3.p, 0) AS prob
      FROM te JOIN n1 USING (key) LEFT JOIN p1 ON p1.key = te.key AND p1.word = te.word LEFT JOIN p2 ON p2.key = te.key AND p2.h1 = te.h1 AND p2.word = te.word
      LEFT JOIN p3 ON p3.key = te.key AND p3.h2 = te.h2 AND p3.h1 = te.h1 AND p3.word = te.word)"""


@query("lm_counts", f"WITH {_CTX} SELECT key, 1 AS ord, '' AS hist, word, c AS cnt FROM c1 WHERE c >= 2 UNION ALL SELECT key, 2, h1, word, c FROM c2 WHERE c >= 2 UNION ALL SELECT key, 3, h2 || ' ' || h1, word, c FROM c3 WHERE c >= 2")
def lm_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trained(spark, sf_dir)[0].where("cnt >= 2")


@query("lm_ml_trigram", f"WITH {_CTX} SELECT key, h2 || ' ' || h1 AS hist, word, c AS cnt, round(p, 6) AS prob FROM c3 JOIN p3 USING (key, h2, h1, word) WHERE c >= 3")
def lm_ml_trigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.ml_probs(_trained(spark, sf_dir)[0]).where("ord = 3 AND cnt >= 3").select("key", "hist", "word", "cnt", F.round("prob", 6).alias("prob"))


@query("lm_backoff_bigram", f"WITH {_CTX}, {_BACK2} SELECT key, h1 AS hist, word, round(p, 6) AS prob FROM l2")
def lm_backoff_bigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    model, _ = lm.backoff_model(_trained(spark, sf_dir, 2)[0], 2)
    return model.where("ord = 2").select("key", "hist", "word", F.round("prob", 6).alias("prob"))


@query("lm_backoff_weights", f"WITH {_CTX}, {_BACK2} SELECT key, h1 AS hist, round(bow, 6) AS bow FROM b2")
def lm_backoff_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, weights = lm.backoff_model(_trained(spark, sf_dir, 2)[0], 2)
    return weights.select("key", "hist", F.round("bow", 6).alias("bow"))


@query("lm_backoff_trigram", f"WITH {_CTX}, {_BACK2}, {_BACK3} SELECT key, h2 || ' ' || h1 AS hist, round(round(bow, 12), 6) AS bow FROM b3 JOIN (SELECT key, h2, h1 FROM s3) USING (key, h2, h1)")
def lm_backoff_trigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weights of the histories that have a listed successor."""
    rows, held = _numbered(spark, sf_dir, with_words=True)
    if held is not None:
        found = idgrams.history_weights(rows.where("NOT is_test AND lang IS NOT NULL"), held)
        return found.select("key", "hist", F.round(F.round("bow", 12), 6).alias("bow"))
    model, weights = lm.backoff_model(_trained(spark, sf_dir)[0], 3)
    listed = model.where("ord = 3").select("key", "hist").distinct()
    # Rounded twice, so that the order of adding can't decide a half.
    return weights.where("ord = 3").join(listed, ["key", "hist"]).select("key", "hist", F.round(F.round("bow", 12), 6).alias("bow"))


@query("lm_interpolated", f"WITH {_CTX}, {_INTERPOLATED} SELECT doc_id, count(*) AS tokens, round(sum(ln(prob)), 4) AS logp FROM sc GROUP BY doc_id")
def lm_interpolated(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, held = _numbered(spark, sf_dir)
    if held is not None:
        return idgrams.document_scores(rows, held, LAMBDAS).select("doc_id", "tokens", F.round("logp", 4).alias("logp"))
    counts, test = _trained(spark, sf_dir)
    scored = lm.score_text(lm.interpolated_prob(lm.text_positions(test, 3), counts, LAMBDAS))
    return scored.select("doc_id", "tokens", F.round("logp", 4).alias("logp"))


@query(
    "lm_perplexity",
    f"""WITH {_CTX}, {_BACK2}, {_BACK3}, {_INTERPOLATED}, bo AS (SELECT te.key, coalesce(l3.p, coalesce(b3.bow, 1) * coalesce(l2.p, coalesce(b2.bow, 1) * coalesce(p1.p, 0))) AS prob FROM te
      LEFT JOIN p1 ON p1.key = te.key AND p1.word = te.word LEFT JOIN l2 ON l2.key = te.key AND l2.h1 = te.h1 AND l2.word = te.word LEFT JOIN b2 ON b2.key = te.key AND b2.h1 = te.h1
      LEFT JOIN l3 ON l3.key = te.key AND l3.h2 = te.h2 AND l3.h1 = te.h1 AND l3.word = te.word LEFT JOIN b3 ON b3.key = te.key AND b3.h2 = te.h2 AND b3.h1 = te.h1),
      every AS (SELECT 'interpolated' AS model, key, prob FROM sc UNION ALL SELECT 'backoff', key, prob FROM bo)
      SELECT model, key, count(*) AS tokens, sum((prob <= 0)::INT)::BIGINT AS impossible, round(exp(-avg(ln(prob)) FILTER (prob > 0)), 2) AS perplexity FROM every GROUP BY ALL""",
)
def lm_perplexity(spark: SparkSession, sf_dir: str) -> DataFrame:
    numbered, held = _numbered(spark, sf_dir)
    if held is not None:
        return idgrams.model_reports(numbered, held, LAMBDAS).select("model", "key", "tokens", "impossible", F.round("perplexity", 2).alias("perplexity"))
    counts, test = _trained(spark, sf_dir)
    rows = lm.text_positions(test, 3)
    scored = {"interpolated": lm.interpolated_prob(rows, counts, LAMBDAS), "backoff": lm.backoff_prob(rows, *lm.backoff_model(counts, 3), 3)}
    parts = [lm.lm_report(x).select(F.lit(name).alias("model"), "key", "tokens", F.col("impossible").cast("long").alias("impossible"), F.round("perplexity", 2).alias("perplexity")) for name, x in scored.items()]
    return parts[0].unionByName(parts[1])


@query(
    "lm_next_word",
    f"""WITH {_CTX}, {_BACK2}, hs AS (SELECT key, word AS h1 FROM c1 WHERE word NOT IN ('</s>', '<unk>')),
      listed AS (SELECT key, h1, l2.word, l2.p AS prob FROM hs JOIN l2 USING (key, h1)), n AS (SELECT key, h1, count(*) AS n FROM listed GROUP BY ALL),
      top AS (SELECT key, word, p, row_number() OVER (PARTITION BY key ORDER BY p DESC, word) AS place FROM p1),
      places AS (SELECT hs.key, hs.h1, coalesce(b2.bow, 1) AS bow, unnest(range(1, coalesce(n, 0) + 6)) AS place FROM hs LEFT JOIN b2 USING (key, h1) LEFT JOIN n USING (key, h1)),
      rest AS (SELECT key, h1, word, bow * p AS prob FROM places JOIN top USING (key, place) ANTI JOIN listed USING (key, h1, word)),
      every AS (SELECT * FROM listed UNION ALL SELECT * FROM rest)
      SELECT key, h1 AS hist, row_number() OVER (PARTITION BY key, h1 ORDER BY round(prob, 12) DESC, word)::INT AS rank, word, round(prob, 6) AS prob FROM every QUALIFY rank <= 5""",
)
def lm_next_word(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The likeliest words after every history of every language."""
    counts, _ = _trained(spark, sf_dir, 2)
    histories = counts.where("ord = 1").where(~F.col("word").isin(lm.EOS, lm.UNK)).select("key", F.col("word").alias("hist"))
    return lm.predict_next(*lm.backoff_model(counts, 2), histories).withColumn("prob", F.round("prob", 6))


def _priorities(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A customer's orders in time as a text over five words."""
    orders = load_table(spark, sf_dir, "orders", ["o_custkey", "o_orderkey", "o_orderdate", "o_orderpriority"])
    rows = F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey", F.replace("o_orderpriority", F.lit(" "), F.lit("_")).alias("w"))))
    return orders.groupBy(F.col("o_custkey").alias("doc_id")).agg(F.transform(rows, lambda x: x["w"]).alias("words")).withColumn("key", F.lit("all"))


_PRIORITY = """
    seq AS (SELECT o_custkey AS doc, o_orderdate AS d, o_orderkey AS k, replace(o_orderpriority, ' ', '_') AS word FROM orders UNION ALL SELECT DISTINCT o_custkey, TIMESTAMP '9999-01-01', 0, '</s>' FROM orders),
    ctx AS (SELECT *, coalesce(lag(word) OVER (PARTITION BY doc ORDER BY d, k), '<s>') AS h1 FROM seq),
    c1 AS (SELECT word, count(*) AS c FROM ctx GROUP BY ALL), c2 AS (SELECT h1, word, count(*) AS c FROM ctx GROUP BY ALL), n1 AS (SELECT sum(c) AS t FROM c1), n2 AS (SELECT h1, sum(c) AS t FROM c2 GROUP BY ALL),
    p1 AS (SELECT word, c / t::DOUBLE AS p FROM c1, n1), l2 AS (SELECT h1, word, c / t::DOUBLE AS p FROM c2 JOIN n2 USING (h1) WHERE c >= 400),
    s2 AS (SELECT h1, sum(l2.p) AS seen, sum(p1.p) AS low FROM l2 JOIN p1 USING (word) GROUP BY h1),
    b2 AS (SELECT h1, CASE WHEN 1 - coalesce(seen, 0) <= 1e-9 OR 1 - coalesce(low, 0) <= 1e-9 THEN 0 ELSE (1 - coalesce(seen, 0)) / (1 - coalesce(low, 0)) END AS bow FROM n2 LEFT JOIN s2 USING (h1)),
    every AS (SELECT b2.h1, p1.word, coalesce(l2.p, bow * p1.p) AS prob FROM b2 CROSS JOIN p1 LEFT JOIN l2 ON l2.h1 = b2.h1 AND l2.word = p1.word)"""


def _priority_probs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole back-off distribution: six histories by six words."""
    counts = lm.count_ngrams(_priorities(spark, sf_dir), "key", 2)
    model, weights = lm.backoff_model(counts, 2, min_count=400)
    rows = weights.select("key", "hist").crossJoin(model.where("ord = 1").select("word"))
    return lm.backoff_prob(rows, model, weights, 2)


@query("lm_priority_backoff", f"WITH {_PRIORITY} SELECT h1 AS hist, word, round(prob, 6) AS prob FROM every")
def lm_priority_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _priority_probs(spark, sf_dir).select("hist", "word", F.round("prob", 6).alias("prob"))


@query("lm_priority_sums", f"WITH {_PRIORITY} SELECT h1 AS hist, round(sum(prob), 6) AS total FROM every GROUP BY h1")
def lm_priority_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _priority_probs(spark, sf_dir).groupBy("hist").agg(F.round(F.sum("prob"), 6).alias("total"))


@query(
    "model_space",
    f"WITH {_CTX}, o AS (SELECT key, 1 AS ord, count(*) AS observed FROM c1 GROUP BY key UNION ALL SELECT key, 2, count(*) FROM c2 GROUP BY key UNION ALL SELECT key, 3, count(*) FROM c3 GROUP BY key) SELECT o.key, o.ord, o.observed, n1.k AS vocabulary, round(log10(o.observed / pow(n1.k, o.ord)), 6) AS log_share FROM o JOIN n1 USING (key)",
)
def model_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.observed_space(_trained(spark, sf_dir)[0]).select("key", "ord", "observed", "vocabulary", F.round(F.log10("share"), 6).alias("log_share"))


@query(
    "model_space_cases",
    f"WITH w AS (SELECT DISTINCT lang AS key, unnest({sql.tokens('text')}) AS word FROM documents WHERE lang IS NOT NULL), v AS (SELECT key, count(*) AS vocabulary FROM w GROUP BY key) "
    "SELECT key, vocabulary, n::INT AS ord, (vocabulary::HUGEINT * vocabulary * (CASE WHEN n > 2 THEN vocabulary ELSE 1 END) * (CASE WHEN n > 3 THEN vocabulary ELSE 1 END))::DECIMAL(38,0) AS possible FROM v CROSS JOIN (VALUES (2), (3), (4)) t(n)",
)
def model_space_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many sequences each language's vocabulary of whole words allows."""
    words = word_counts(load_table(spark, sf_dir, "documents", ["lang", "text"]), "lang", "text")
    return lm.possible_space(words.groupBy("key").agg(F.count("*").alias("vocabulary")), (2, 3, 4))


@query(
    "lm_classify",
    f"""WITH {sql.SPLIT}, tok AS (SELECT doc_id, lang AS key, is_test, unnest({sql.tokens('text')}) AS word, generate_subscripts({sql.tokens('text')}, 1) AS pos FROM split),
      seq AS (SELECT * FROM tok UNION ALL SELECT doc_id, lang, is_test, '</s>', len({sql.tokens('text')}) + 1 FROM split),
      ctx AS (SELECT *, coalesce(lag(word) OVER (PARTITION BY doc_id ORDER BY pos), '<s>') AS h1 FROM seq), tr AS (SELECT * FROM ctx WHERE NOT is_test), te AS (SELECT * FROM ctx WHERE is_test),
      c1 AS (SELECT key, word, count(*) AS c FROM tr GROUP BY ALL), c2 AS (SELECT key, h1, word, count(*) AS c FROM tr GROUP BY ALL), n1 AS (SELECT key, sum(c) AS t, count(*) AS k FROM c1 GROUP BY key), n2 AS (SELECT key, h1, sum(c) AS t FROM c2 GROUP BY ALL),
      pr AS (SELECT lang AS key, count(*) / (SELECT count(*) FROM train)::DOUBLE AS prior FROM train GROUP BY lang),
      sc AS (SELECT te.doc_id, n1.key, sum(ln(0.2 / n1.k::DOUBLE + 0.4 * coalesce(c1.c, 0) / n1.t::DOUBLE + 0.4 * coalesce(c2.c / n2.t::DOUBLE, 0))) AS logp FROM te CROSS JOIN n1
        LEFT JOIN c1 ON c1.key = n1.key AND c1.word = te.word LEFT JOIN c2 ON c2.key = n1.key AND c2.h1 = te.h1 AND c2.word = te.word LEFT JOIN n2 ON n2.key = n1.key AND n2.h1 = te.h1 GROUP BY ALL)
      SELECT doc_id, arg_max(key, logp + ln(prior)) AS label FROM sc JOIN pr USING (key) GROUP BY doc_id""",
)
def lm_classify(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = (lm.with_words(x).select("doc_id", "lang", "words") for x in split(spark, sf_dir))
    counts = lm.count_ngrams(train, "lang", 2)
    priors = train.groupBy(F.col("lang").alias("key")).agg(F.count("*").alias("n"))
    total = train.agg(F.count("*").alias("all"))
    priors = priors.crossJoin(total).select("key", (F.col("n") / F.col("all").cast("double")).alias("prior"))
    rows = lm.text_positions(test.crossJoin(priors.select("key")).select("doc_id", "key", "words"), 2)
    scores = lm.score_text(lm.interpolated_prob(rows, counts, (0.2, 0.4, 0.4)))
    return lm.lm_classify(scores, priors).select("doc_id", "label")


def _lattice(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """A lattice for each whole held-out text: four words in ten get an error, and a place has its true word and the
    neighbours of the word seen there in the training vocabulary of the text's language, with the log of their Dice."""
    train, test = (lm.with_words(x).select("doc_id", "lang", "words") for x in split(spark, sf_dir))
    vocab = lm.vocabulary(train, "lang", min_vocab=2)
    model, weights = lm.backoff_model(lm.count_ngrams(lm.with_unknown(train, vocab, "lang"), "key", 2), 2)
    rows = test.select(F.col("doc_id").alias("sent_id"), F.col("lang").alias("key"), F.posexplode("words").alias("pos", "raw"))
    seen = rows.withColumn("seen", spelling.corrupt_word(F.col("raw"), F.col("sent_id") * 7919 + F.col("pos") * 31, 40))
    near = spelling.correct(seen.select("key", F.col("seen").alias("word")), vocab.select("key", F.col("word").alias("term"), "cnt"), by=("key",))
    near = near.where("candidate IS NOT NULL").select("key", F.col("word").alias("seen"), F.col("candidate").alias("word"), "dice")
    common = dice_counts(F.col("seen"), F.col("raw"), 3)
    truth = seen.join(vocab.select("key", F.col("word").alias("raw"), F.lit(True).alias("known")), ["key", "raw"], "left")
    truth = truth.withColumn("c", common).select("sent_id", "key", "pos", F.when(F.col("known"), F.col("raw")).otherwise(F.lit(lm.UNK)).alias("word"), (2 * F.col("c.common") / (F.col("c.n_a") + F.col("c.n_b"))).alias("dice"))
    lattice = truth.unionByName(seen.join(near, ["key", "seen"]).select("sent_id", "key", "pos", "word", "dice"))
    return lattice.groupBy("sent_id", "key", "pos", "word").agg(F.log(F.greatest(F.max("dice"), F.lit(0.01))).alias("channel")), model, weights


@query("decode_bigram")
def decode_bigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best path through each text's lattice. Held against enumeration in tests."""
    lattice, model, weights = _lattice(spark, sf_dir)
    return dec.decode(lattice, model, weights).withColumn("score", F.round("score", 6))


@query("decode_greedy")
def decode_greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    lattice, model, weights = _lattice(spark, sf_dir)
    return dec.decode_greedy(lattice, model, weights).withColumn("score", F.round("score", 6))

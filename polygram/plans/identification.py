"""Profiles, distances, identification and categorization over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import html_lang, html_text, tokens
from ..operators import identify as ident
from ..operators import measures, nearness, profiles
from ..operators.distance import out_of_place, rank_distance
from ..operators.spelling import draw_errors, with_errors
from ..sources.io import load_table, materialised
from . import sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
LENGTHS = (1, 2, 3, 5, 10, 20)
THRESHOLDS = (0.1, 0.2, 0.25, 0.3, 0.35, 0.4, 0.45, 0.5, 0.6)
RATES = (10, 30, 60)
FAMILIES = (("de", "germanic"), ("en", "germanic"), ("es", "romance"), ("fr", "romance"))


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLE_SQL[name] = oracle
        return f

    return add


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source"])


def split(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(train, test) without equal texts on both sides."""
    rows = ident.split_documents(documents(spark, sf_dir))
    return rows.where(~F.col("is_test")), rows.where("is_test")


def _top(k: int) -> None:
    @query(f"profile_lang_top{k}", f"WITH {sql.profile('p', 'documents', 'lang', k)} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk FROM p")
    def _(spark: SparkSession, sf_dir: str) -> DataFrame:
        return profiles.build_profile(documents(spark, sf_dir), "lang", k=k)


_top(300)
_top(5000)


@query("profile_lang_whole", f"WITH {sql.profile('p', 'documents', 'lang')} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk FROM p")
def profile_lang_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.build_profile(documents(spark, sf_dir), "lang")


@query(
    "profile_ties",
    f"WITH {sql.counted('c', 'documents', 'lang')} SELECT key, gram, cnt, dense_rank() OVER (PARTITION BY key ORDER BY cnt DESC)::INT AS dense_rnk, rank() OVER (PARTITION BY key ORDER BY cnt DESC)::INT AS min_rnk, "
    "rank() OVER (PARTITION BY key ORDER BY cnt DESC) + (count(*) OVER (PARTITION BY key, cnt) - 1) / 2.0::DOUBLE AS mean_rnk FROM c QUALIFY row_number() OVER (PARTITION BY key ORDER BY cnt DESC, gram) <= 300",
)
def profile_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = profiles.gram_counts(profiles.word_counts(documents(spark, sf_dir), "lang", "text"))
    parts = [profiles.rank_profile(counts, 300, t).select("key", "gram", "cnt", F.col("rnk").alias(f"{t}_rnk")) for t in ("dense", "min", "mean")]
    return parts[0].join(parts[1], ["key", "gram", "cnt"]).join(parts[2], ["key", "gram", "cnt"])


@query("profile_word_top1000", f"WITH {sql.word_profile('p', 'documents', 'lang', 1000)} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk FROM p")
def profile_word_top1000(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.build_profile(documents(spark, sf_dir), "lang", k=1000, kind="word")


@query(
    "profile_composition",
    f"WITH {sql.profile('p', 'documents', 'lang', 300)}, {sql.profile('q', 'documents', 'lang', 300, pad=False)}, b AS (SELECT unnest([10, 50, 100, 300]) AS band) "
    "SELECT 'full' AS pad, key, band::INT AS band, ord::INT AS ord, count(*) AS n FROM p JOIN b ON rnk <= band GROUP BY ALL UNION ALL SELECT 'none', key, band::INT, ord::INT, count(*) FROM q JOIN b ON rnk <= band GROUP BY ALL",
)
def profile_composition(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    parts = [profiles.profile_composition(profiles.build_profile(docs, "lang", k=300, pad=pad)).withColumn("pad", F.lit(pad)) for pad in ("full", "none")]
    return parts[0].unionByName(parts[1])


@query(
    "profile_training100",
    f"WITH s AS (SELECT * FROM documents QUALIFY row_number() OVER (PARTITION BY lang ORDER BY doc_id) <= 100), {sql.profile('p', 's', 'lang', 1000)} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk FROM p",
)
def profile_training100(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.build_profile(profiles.training_sample(documents(spark, sf_dir), "lang", 100), "lang", k=1000)


@query("profile_relative", f"WITH {sql.profile('p', 'documents', 'lang', 300)} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk, round(cnt / (sum(cnt) OVER (PARTITION BY key))::DOUBLE, 6) AS rel FROM p")
def profile_relative(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.with_relative(profiles.build_profile(documents(spark, sf_dir), "lang", k=300)).withColumn("rel", F.round("rel", 6))


@query(
    "profile_merge",
    f"WITH {sql.profile('p', 'documents', 'lang')} SELECT key, gram, ord::INT AS ord, cnt, rnk::INT AS rnk FROM p WHERE rnk <= 2000",
)
def profile_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    halves = [profiles.build_profile(docs.where(F.col("doc_id") % 2 == i), "lang") for i in (0, 1)]
    return profiles.merge_profiles(*halves, k=2000)


@query("stop_words_top", f"WITH t AS (SELECT lang AS key, unnest({sql.tokens('text')}) AS word FROM documents) SELECT key, word FROM t GROUP BY key, word QUALIFY row_number() OVER (PARTITION BY key ORDER BY count(*) DESC, word) <= 50")
def stop_words_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiles.stop_words(documents(spark, sf_dir), "lang")


# ---- identification

_HELD = f"WITH {sql.SPLIT}, {sql.profile('r', 'train', 'lang', 5000)}, {sql.profile('d', 'test', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')}"


def _held(spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    train, test = split(spark, sf_dir)
    refs = profiles.build_profile(train, "lang", k=5000)
    return ident.identify(test.select("doc_id", "text"), refs, **how).join(test.select("doc_id", F.col("lang").alias("truth")), "doc_id")


@query(
    "identify_heldout",
    _HELD + " SELECT t.doc_id, t.lang AS truth, coalesce(n.label, 'undetermined') AS label, n.dist, round(n.norm, 6) AS norm, n.second, round(n.margin, 6) AS margin FROM test t LEFT JOIN n USING (doc_id)",
)
def identify_heldout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _held(spark, sf_dir).select("doc_id", "truth", "label", "dist", F.round("norm", 6).alias("norm"), "second", F.round("margin", 6).alias("margin"))


@query("identify_confusion", _HELD + " SELECT t.lang AS truth, coalesce(n.label, 'undetermined') AS pred, count(*) AS n FROM test t LEFT JOIN n USING (doc_id) GROUP BY ALL")
def identify_confusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.confusion(_held(spark, sf_dir))


@query(
    "identify_threshold",
    _HELD + " SELECT t.doc_id, CASE WHEN n.norm <= 0.3 THEN n.label ELSE 'undetermined' END AS by_norm, CASE WHEN n.dist <= 2000000 THEN n.label ELSE 'undetermined' END AS by_raw, "
    "CASE WHEN n.label IS NULL OR n.margin < 0.2 THEN 'undetermined' ELSE n.label END AS by_margin FROM test t LEFT JOIN n USING (doc_id)",
)
def identify_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = _held(spark, sf_dir)
    parts = [ident.reject(found, t, on).select("doc_id", F.col("label").alias(f"by_{on}")) for on, t in (("norm", 0.3), ("raw", 2_000_000), ("margin", 0.2))]
    return parts[0].join(parts[1], "doc_id").join(parts[2], "doc_id")


@query(
    "threshold_sweep",
    _HELD + f", s AS (SELECT unnest([{', '.join(f'{t}::DOUBLE' for t in THRESHOLDS)}]) AS threshold) SELECT threshold, coalesce(sum((n.norm <= threshold)::INT), 0)::BIGINT AS decided, coalesce(sum((n.norm <= threshold AND n.label = t.lang)::INT), 0)::BIGINT AS n_right FROM test t LEFT JOIN n USING (doc_id), s GROUP BY threshold",
)
def threshold_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.threshold_sweep(_held(spark, sf_dir), list(THRESHOLDS))


@query(
    "identify_accuracy",
    _HELD + " SELECT t.lang AS truth, count(*) AS n, sum((n.label = t.lang)::INT)::BIGINT AS n_right, sum((n.label IS NULL)::INT)::BIGINT AS n_undetermined, round(avg((coalesce(n.label, '') = t.lang)::INT), 6) AS accuracy FROM test t LEFT JOIN n USING (doc_id) GROUP BY t.lang",
)
def identify_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = measures.accuracy(_held(spark, sf_dir), ["truth"])
    return out.select("truth", "n", "n_right", "n_undetermined", F.round("accuracy", 6).alias("accuracy"))


@query(
    "identify_class_report",
    _HELD + ", p AS (SELECT t.lang AS truth, coalesce(n.label, 'undetermined') AS pred FROM test t LEFT JOIN n USING (doc_id)), l AS (SELECT DISTINCT truth AS label FROM p) "
    "SELECT label, round(sum((truth = label AND pred = label)::INT) / greatest(sum((pred = label)::INT), 1)::DOUBLE, 6) AS precision, round(sum((truth = label AND pred = label)::INT) / sum((truth = label)::INT)::DOUBLE, 6) AS recall, "
    "round(2.0 * sum((truth = label AND pred = label)::INT) / (sum((pred = label)::INT) + sum((truth = label)::INT))::DOUBLE, 6) AS f1 FROM p, l GROUP BY label",
)
def identify_class_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.class_report(_held(spark, sf_dir)).select("label", *(F.round(c, 6).alias(c) for c in ("precision", "recall", "f1")))


def _sample(name: str, k: int | None) -> None:
    pick = "s AS (SELECT * FROM test QUALIFY row_number() OVER (PARTITION BY lang ORDER BY doc_id) = 1)"
    cols = ", ".join(f"max(dist) FILTER (ref = '{x}') AS {x}" for x, _ in FAMILIES)
    oracle = f"WITH {sql.SPLIT}, {pick}, {sql.profile('r', 'train', 'lang', k)}, {sql.profile('d', 's', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')} SELECT doc_id, {cols}, min_by(ref, dist) AS conclusion FROM o GROUP BY doc_id"

    @query(name, oracle)
    def _(spark: SparkSession, sf_dir: str) -> DataFrame:
        train, test = split(spark, sf_dir)
        sample = profiles.training_sample(test, "lang", 1)
        found = out_of_place(ident.document_profiles(sample), profiles.build_profile(train, "lang", k=k))
        return ident.sample_table(found, [x for x, _ in FAMILIES])


_sample("identify_sample_full", None)
_sample("identify_sample_top5000", 5000)

_SHORT = f"cut AS (SELECT doc_id * 100 + n AS doc_id, n, lang, array_to_string(({sql.tokens('text')})[1:n], ' ') AS text FROM test, (SELECT unnest([{', '.join(map(str, LENGTHS))}]) AS n))"


@query(
    "identify_by_length",
    f"WITH {sql.SPLIT}, {_SHORT}, {sql.profile('r', 'train', 'lang', 5000)}, {sql.profile('d', 'cut', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} "
    "SELECT c.n::INT AS n_words, count(*) AS n, sum((coalesce(x.label, '') = c.lang)::INT)::BIGINT AS n_right FROM cut c LEFT JOIN n x USING (doc_id) GROUP BY c.n",
)
def identify_by_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = split(spark, sf_dir)
    cut = test.select("doc_id", "lang", tokens(F.col("text")).alias("ws"), F.explode(F.array(*map(F.lit, LENGTHS))).alias("n_words"))
    cut = materialised(cut.select((F.col("doc_id") * 100 + F.col("n_words")).alias("doc_id"), "n_words", F.col("lang").alias("truth"), F.array_join(F.slice("ws", F.lit(1), F.col("n_words")), " ").alias("text")), "short")
    found = ident.identify(cut.select("doc_id", "text"), profiles.build_profile(train, "lang", k=5000))
    return measures.accuracy(found.join(cut.drop("text"), "doc_id"), ["n_words"]).select("n_words", "n", "n_right")


def _noise_sql() -> str:
    parts = " UNION ALL ".join(
        f"SELECT doc_id * 100 + {r} AS doc_id, {r} AS rate, lang, array_to_string(list_transform({sql.tokens('text')}, lambda w, i: {sql.corrupt_word('w', 'doc_id * 7919 + (i - 1) * 31', r)}), ' ') AS text FROM test" for r in RATES
    )
    return f"WITH {sql.SPLIT}, noisy AS ({parts}), {sql.profile('r', 'train', 'lang', 5000)}, {sql.profile('d', 'noisy', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} SELECT c.rate::INT AS rate, count(*) AS n, sum((coalesce(x.label, '') = c.lang)::INT)::BIGINT AS n_right, sum(x.dist)::BIGINT AS total_dist FROM noisy c LEFT JOIN n x USING (doc_id) GROUP BY c.rate"


@query("identify_noise", _noise_sql())
def identify_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = split(spark, sf_dir)
    # The errors are drawn first and once for all rates: beside a renamed doc_id, they would be drawn by the new one.
    drawn = materialised(test.select("doc_id", F.col("lang").alias("truth"), draw_errors(tokens(F.col("text")), F.col("doc_id")).alias("drawn")), "noise")
    parts = [drawn.select("doc_id", F.lit(r).alias("rate"), "truth", with_errors(F.col("drawn"), r).alias("text")) for r in RATES]
    noisy = parts[0].unionByName(parts[1]).unionByName(parts[2])
    noisy = noisy.select((F.col("doc_id") * 100 + F.col("rate")).alias("doc_id"), "rate", "truth", "text")
    found = ident.identify(noisy.select("doc_id", "text"), profiles.build_profile(train, "lang", k=5000)).join(noisy.drop("text"), "doc_id")
    return found.groupBy("rate").agg(F.count("*").alias("n"), F.sum((F.col("label") == F.col("truth")).cast("long")).alias("n_right"), F.sum("dist").alias("total_dist"))


@query(
    "identify_turns",
    f"WITH {sql.profile('r', 'documents', 'lang', 5000)}, turns AS (SELECT conv_id * 1000 + turn AS doc_id, text FROM conversations), {sql.profile('d', 'turns', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} SELECT t.doc_id, coalesce(n.label, 'undetermined') AS label, n.dist FROM turns t LEFT JOIN n USING (doc_id)",
)
def identify_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = load_table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")
    return ident.identify(turns, profiles.build_profile(documents(spark, sf_dir), "lang", k=5000)).select("doc_id", "label", "dist")


@query(
    "identify_pages",
    f"WITH {sql.profile('r', 'documents', 'lang', 5000)}, body AS (SELECT page_id AS doc_id, {sql.html_text('html')} AS text, regexp_extract(html, '<html[^>]*\\blang=\"([^\"]*)\"', 1) AS truth FROM pages), {sql.profile('d', 'body', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} SELECT b.doc_id, b.truth, coalesce(n.label, 'undetermined') AS label, n.dist FROM body b LEFT JOIN n USING (doc_id)",
)
def identify_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load_table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), html_text(F.col("html")).alias("text"), html_lang(F.col("html")).alias("truth"))
    found = ident.identify(pages.select("doc_id", "text"), profiles.build_profile(documents(spark, sf_dir), "lang", k=5000))
    return found.join(pages.select("doc_id", "truth"), "doc_id").select("doc_id", "truth", "label", "dist")


@query(
    "identify_word",
    f"WITH {sql.SPLIT}, {sql.word_profile('r', 'train', 'lang', 5000)}, {sql.word_profile('d', 'test', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} SELECT t.doc_id, t.lang AS truth, coalesce(n.label, 'undetermined') AS label, n.dist FROM test t LEFT JOIN n USING (doc_id)",
)
def identify_word(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = split(spark, sf_dir)
    refs = profiles.build_profile(train, "lang", k=5000, kind="word")
    found = ident.identify(test.select("doc_id", "text"), refs, kind="word")
    return found.join(test.select("doc_id", F.col("lang").alias("truth")), "doc_id").select("doc_id", "truth", "label", "dist")


@query(
    "identify_both",
    f"WITH {sql.SPLIT}, {sql.profile('cr', 'train', 'lang', 5000)}, {sql.word_profile('wr', 'train', 'lang', 5000)}, {sql.profile('cd', 'test', 'doc_id')}, {sql.word_profile('wd', 'test', 'doc_id')}, {sql.out_of_place('co', 'cd', 'cr')}, {sql.out_of_place('wo', 'wd', 'wr')}, "
    "m AS (SELECT coalesce(c.doc_id, w.doc_id) AS doc_id, coalesce(c.ref, w.ref) AS ref, round(0.5 * coalesce(c.norm, 1) + 0.5 * coalesce(w.norm, 1), 9) AS v FROM co c FULL JOIN wo w ON c.doc_id = w.doc_id AND c.ref = w.ref) "
    "SELECT doc_id, arg_min(ref, (v, ref)) AS label, round(min(v), 6) AS norm FROM m GROUP BY doc_id",
)
def identify_both(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = split(spark, sf_dir)
    refs = [profiles.build_profile(train, "lang", k=5000, kind=kind) for kind in ("char", "word")]
    return ident.identify_both(test.select("doc_id", "text"), *refs).select("doc_id", "label", F.round("norm", 6).alias("norm"))


def _categorize(target: str) -> None:
    both = f"labelled AS (SELECT d.doc_id, d.text, l.{target}::VARCHAR AS lang, s.is_test FROM documents d JOIN labels l USING (doc_id) JOIN split s USING (doc_id)), ltrain AS (SELECT * FROM labelled WHERE NOT is_test), ltest AS (SELECT * FROM labelled WHERE is_test)"
    oracle = f"WITH {sql.SPLIT}, {both}, {sql.profile('r', 'ltrain', 'lang', 5000)}, {sql.profile('d', 'ltest', 'doc_id')}, {sql.out_of_place('o', 'd', 'r')}, {sql.nearest('n', 'o')} SELECT t.doc_id, t.lang AS truth, coalesce(n.label, 'undetermined') AS label, n.dist FROM ltest t LEFT JOIN n USING (doc_id)"

    @query(f"categorize_{target}", oracle)
    def _(spark: SparkSession, sf_dir: str) -> DataFrame:
        labels = load_table(spark, sf_dir, "labels").select("doc_id", F.col(target).cast("string").alias("truth"))
        train, test = (x.join(labels, "doc_id") for x in split(spark, sf_dir))
        found = ident.identify(test.select("doc_id", "text"), profiles.build_profile(train, "truth", k=5000))
        return found.join(test.select("doc_id", "truth"), "doc_id").select("doc_id", "truth", "label", "dist")


_categorize("quality")
_categorize("toxic")

# ---- distances between profiles


def _matrix(name: str, key: str) -> None:
    oracle = f"WITH {sql.profile('p', 'documents', key, 5000)}, {sql.out_of_place('o', 'p', 'p')} SELECT doc_id AS a, ref AS b, dist, round(dist / 1e6, 2) AS millions FROM o"

    @query(name, oracle)
    def _(spark: SparkSession, sf_dir: str) -> DataFrame:
        profile = profiles.build_profile(documents(spark, sf_dir), key, k=5000)
        return nearness.distance_matrix(profile).withColumn("millions", F.round(F.col("dist") / 1e6, 2))


_matrix("lang_matrix", "lang")
_matrix("source_matrix", "source")

_LANGS = f"WITH {sql.profile('p', 'documents', 'lang', 5000)}, {sql.out_of_place('o', 'p', 'p')}"


def _lang_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearness.distance_matrix(profiles.build_profile(documents(spark, sf_dir), "lang", k=5000))


@query("lang_nearest", _LANGS + " SELECT doc_id AS a, arg_min(ref, (dist, ref)) AS nearest, min(dist) AS dist FROM o WHERE doc_id <> ref GROUP BY doc_id")
def lang_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearness.nearest(_lang_matrix(spark, sf_dir))


@query("profile_overlap", f"WITH {sql.profile('p', 'documents', 'lang', 5000)} SELECT x.key AS a, y.key AS b, count(*) AS common FROM p x JOIN p y ON x.gram = y.gram AND x.key < y.key GROUP BY ALL")
def profile_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearness.profile_overlap(profiles.build_profile(documents(spark, sf_dir), "lang", k=5000))


@query(
    "family_nearest",
    _LANGS + f", f(name, family) AS (VALUES {', '.join(map(str, FAMILIES))}), m AS (SELECT doc_id AS a, arg_min(ref, (dist, ref)) AS nearest, min(dist) AS dist FROM o WHERE doc_id <> ref GROUP BY doc_id) SELECT a, nearest, dist, x.family = y.family AS same_family FROM m LEFT JOIN f x ON x.name = a LEFT JOIN f y ON y.name = nearest",
)
def family_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearness.family_check(_lang_matrix(spark, sf_dir), spark.createDataFrame(list(FAMILIES), "name string, family string"))


@query(
    "lang_tree",
    _LANGS.replace("WITH", "WITH RECURSIVE") + ", e AS (SELECT doc_id AS a, ref AS b, dist::DOUBLE AS height FROM o WHERE doc_id < ref), reach AS (SELECT a, b, height, a AS node FROM e UNION SELECT r.a, r.b, r.height, CASE WHEN f.a = r.node THEN f.b ELSE f.a END FROM reach r JOIN e f ON (f.height, f.a, f.b) < (r.height, r.a, r.b) AND (f.a = r.node OR f.b = r.node)) "
    "SELECT a, b, height FROM reach GROUP BY a, b, height HAVING NOT bool_or(node = b)",
)
def lang_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearness.matrix_tree(_lang_matrix(spark, sf_dir)).select("a", "b", "height")


@query(
    "rank_distances",
    f"WITH {sql.profile('p', 'documents', 'lang', 300)}, c AS (SELECT x.key AS a, y.key AS b, x.rnk AS r, y.rnk AS q FROM p x JOIN p y USING (gram)), s AS (SELECT a, b, sum(abs(r - q)) + (300 - count(*)) * 300 * 2 AS footrule, round(corr(r, q), 6) AS spearman FROM c GROUP BY a, b), "
    "k AS (SELECT x.a, x.b, round(avg(sign(y.q - x.q)), 6) AS kendall FROM c x JOIN c y ON x.a = y.a AND x.b = y.b AND x.r < y.r GROUP BY x.a, x.b) SELECT a, b, footrule::DOUBLE AS footrule, spearman, kendall FROM s JOIN k USING (a, b)",
)
def rank_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = profiles.build_profile(documents(spark, sf_dir), "lang", k=300)
    parts = [rank_distance(p, p, kind).select(F.col("key_a").alias("a"), F.col("key_b").alias("b"), F.round("value", 6).alias(kind)) for kind in ("footrule", "spearman", "kendall")]
    return parts[0].join(parts[1], ["a", "b"]).join(parts[2], ["a", "b"])

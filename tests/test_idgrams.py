import numpy as np
import pytest
from pyspark.sql import functions as F

from polygram.functions.text import tokens
from polygram.operators import idgrams, lm
from polygram.operators.identify import split_documents
from polygram.plans import catalog

from .oracle import compare

NAMES = ["lm_interpolated", "lm_perplexity", "lm_levels", "lm_code_length", "lm_backoff_trigram"]
LAMBDAS = (0.1, 0.3, 0.4, 0.2)
DOCS = [
    (0, "a b a b c a b a", "x"), (1, "a b a b a b d", "x"), (2, "b a b c c a b", "x"), (3, "A b, a b c a", "x"), (4, "c a b a b a", "x"), (5, "q a b a z", "x"), (6, None, "x"), (7, "a b a b c a b a", "x"),
    (8, "a b a", None), (10, "a b z", None), (15, "a b", "unseen"), (20, "", "x"), (25, "b a b a b", "y"), (26, "b a b a b a", "y"), (27, "b a a", "y"), (30, "b a b a b a", "x"),
]


def both(spark, docs):
    """(numbered texts and vocabulary), (counts, test rows) of the joins."""
    df = spark.createDataFrame(docs, "doc_id long, text string, lang string")
    rows = idgrams.flagged(df).cache()
    held = idgrams.vocabulary(rows.where("NOT is_test AND lang IS NOT NULL").select("lang", "words"), with_words=True)
    every = lm.with_words(split_documents(df)).select("doc_id", "lang", "words", "is_test")
    vocab = lm.vocabulary(every.where("NOT is_test"), "lang", min_vocab=2)
    counts = lm.count_ngrams(lm.with_unknown(every.where("NOT is_test"), vocab, "lang"), "key", 3).cache()
    return rows, held, counts, lm.text_positions(lm.with_unknown(every.where("is_test"), vocab, "lang"), 3).cache()


def found(df, *cols):
    return sorted((tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in df.select(*cols).collect()), key=repr)


def test_numbers_equal_joins(spark):
    rows, held, counts, test = both(spark, DOCS)
    cols = "doc_id", "tokens", "logp"
    assert found(idgrams.document_scores(rows, held, LAMBDAS), *cols) == found(lm.score_text(lm.interpolated_prob(test, counts, LAMBDAS)), *cols)
    cols = "key", "tokens", "unknown", "order1", "order2", "order3"
    assert found(idgrams.levels(rows, held), *cols) == found(lm.level_report(test, counts, 3), *cols)
    model, weights = lm.backoff_model(counts, 3)
    cols = "key", "tokens", "impossible", "perplexity", "bits_per_word", "code_bits"
    for name, scored in (("interpolated", lm.interpolated_prob(test, counts, LAMBDAS)), ("backoff", lm.backoff_prob(test, model, weights, 3))):
        assert found(idgrams.model_reports(rows, held, LAMBDAS, (name,)), *cols) == found(lm.lm_report(scored), *cols)
    listed = model.where("ord = 3").select("key", "hist").distinct()
    want = weights.where("ord = 3").join(listed, ["key", "hist"])
    assert found(idgrams.history_weights(rows.where("NOT is_test"), held), "key", "hist", "bow") == found(want, "key", "hist", "bow")


def test_split_moves_no_text(spark):
    df = spark.createDataFrame(DOCS, "doc_id long, text string, lang string")
    want = split_documents(df).select("doc_id", "is_test", F.array_join(tokens(F.col("text")), " ").alias("words"))
    got = idgrams.flagged(df)
    assert found(got, "doc_id", "is_test", "words") == found(want, "doc_id", "is_test", "words")
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString().replace("BroadcastExchange", "")


def test_no_rows(spark):
    df = spark.createDataFrame([], "doc_id long, text string, lang string")
    rows = idgrams.flagged(df)
    held = idgrams.vocabulary(rows.select("lang", "words"), with_words=True)
    assert not idgrams.levels(rows, held).collect() and not idgrams.document_scores(rows, held, LAMBDAS).collect()
    assert not idgrams.model_reports(rows, held, LAMBDAS).collect() and not idgrams.history_weights(rows, held).collect()


def test_wide_numbers_sum_alike():
    draw = np.random.default_rng(2)
    columns = [draw.integers(0, 3, 500).astype(np.uint32) for _ in range(3)]
    n = draw.integers(1, 9, 500)
    wide = [c + np.uint32(1 << 25) for c in columns]
    for narrow, far in ((idgrams._summed(*columns), idgrams._summed(*wide)), (idgrams._summed(*columns, n), idgrams._summed(*wide, n))):
        assert all((a == b - s).all() for a, b, s in zip(narrow, far, [1 << 25] * 3 + [0], strict=True))


@pytest.mark.parametrize("limit", [idgrams.HELD_WORDS, 0])
@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, small_dir, name, limit, monkeypatch):
    """By numbers, and by joins where the vocabulary can't be held."""
    if limit == 0 and name not in ("lm_levels", "lm_interpolated"):
        pytest.skip("joins: two queries are enough")
    monkeypatch.setattr(idgrams, "HELD_WORDS", limit)
    compare(spark, catalog.QUERIES[name], catalog.ORACLE_SQL[name], small_dir)

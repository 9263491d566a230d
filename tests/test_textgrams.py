import pytest
from pyspark.sql import functions as F

from polygram.operators import identify, profiles, retrieval, textgrams
from polygram.operators.distance import out_of_place

TEXTS = [(1, "The cat sat on the mat, the cat!"), (2, ""), (3, None), (4, "le chat noir"), (5, "12 34"), (None, "the cat"), (6, "ein Hund"), (6, "und ein Hund mehr"), (7, "ǅungla Straße 中文 हिन्दी")]
#: More letters than 64 bits hold for grams of five.
MANY = [(8, " ".join(chr(0x4E00 + i) + chr(0x4E00 + i + 1) + "a" for i in range(5000)))]


@pytest.mark.parametrize("rows", [TEXTS, TEXTS + MANY])
def test_distances_in_place_equal_the_join(spark, rows):
    refs = spark.createDataFrame([("en", "the cat sat on a mat"), ("de", "der Hund und die Straße"), ("zh", "中文 丁七a 万丈a")], "lang string, text string")
    refs = profiles.build_profile(refs, "lang", k=40)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for k in (None, 10):
        joined = identify.nearest_reference(out_of_place(identify.document_profiles(docs, k=k), refs))
        want = {r.doc_id: tuple(r) for r in joined.collect()}
        got = {r.doc_id: tuple(r) for r in identify.identify(docs, refs, k=k).collect()}
        assert set(got) == {r[0] for r in rows}
        for key, row in got.items():
            assert row == want.get(key, (key, identify.UNDETERMINED, None, None, None, None))


def test_no_grams_are_shuffled_to_identify(spark, small_dir):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet").select("doc_id", "text", "lang")
    plan = identify.identify(docs.select("doc_id", "text"), profiles.build_profile(docs.where(F.col("doc_id") < 20), "lang", k=50))._jdf.queryExecution().optimizedPlan().toString()
    assert "Generate" not in plan and "Join" not in plan


def test_errors_drawn_once_are_those_of_each_rate(spark):
    from polygram.functions.text import tokens
    from polygram.operators.spelling import corrupt_text, draw_errors, with_errors

    docs = spark.createDataFrame([(i, "a bc Straße und ein langes Wort mehr " * 3) for i in range(20)] + [(99, None)], "doc_id long, text string")
    words = tokens(F.col("text"))
    drawn = docs.select("doc_id", "text", draw_errors(words, F.col("doc_id")).alias("d"))
    for rate in (10, 60, 100):
        rows = drawn.select(with_errors(F.col("d"), rate).alias("x"), corrupt_text(words, F.col("doc_id"), rate).alias("y")).collect()
        assert [r.x for r in rows] == [r.y for r in rows] and rows[-1].x == ""


def test_index_sizes_equal_the_index(spark):
    docs = spark.createDataFrame([*TEXTS, (None, "the dog"), (6, "Hund")], "doc_id long, text string")
    got = {r.ord: (r.terms, r.postings, r.occurrences) for r in textgrams.index_sizes(docs, range(1, 6)).collect()}
    for n in range(1, 6):
        r = retrieval.index_size(retrieval.build_index(docs, "char", n)).first()
        assert got[n] == (r.terms, r.postings, r.occurrences)
    assert {tuple(r)[1:] for r in textgrams.index_sizes(docs.where("false"), range(1, 6)).collect()} == {(0, 0, None)}


def test_scalar_search_equals_the_index(spark, monkeypatch):
    docs = spark.createDataFrame([*TEXTS, *((i, "the cat") for i in range(100, 120))], "doc_id long, text string").where("doc_id IS NOT NULL")
    asked = spark.createDataFrame([(1, "the cat"), (2, "Hund 中文"), (3, "")], "item_id long, text string")
    queries = retrieval.build_index(asked, "char", doc="item_id").withColumnRenamed("doc_id", "query_id")
    want = sorted(map(tuple, retrieval.search(retrieval.build_index(docs, "char"), queries, weight="scalar").collect()))
    index = retrieval.build_index
    monkeypatch.setattr(retrieval, "build_index", None)
    assert sorted(map(tuple, retrieval.scalar_search(docs, queries).collect())) == want
    monkeypatch.setattr(retrieval, "build_index", index)
    monkeypatch.setattr(retrieval, "HELD_CELLS", 0)
    assert sorted(map(tuple, retrieval.scalar_search(docs, queries).collect())) == want

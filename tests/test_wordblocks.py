import random
from collections import Counter

import pytest

from polygram.operators import wordblocks
from polygram.operators.profiles import stop_words
from polygram.operators.rules import wordgram_features
from polygram.plans import catalog
from polygram.plans.search import without_stop_words

from .oracle import compare

SCHEMA = "doc_id long, lang string, text string"


def plain(docs, longest, top):
    """Document frequencies gram by gram."""
    by_lang, found = {}, Counter()
    for _, lang, text in docs:
        by_lang.setdefault(lang, Counter()).update((text or "").split())
    stop = {k: set(sorted(c, key=lambda w: (-c[w], w))[:top]) for k, c in by_lang.items() if k is not None}
    for _, lang, text in docs:
        words = [w for w in (text or "").split() if w not in stop.get(lang, ())]
        found.update({" ".join(words[i : i + n]) for n in range(1, longest + 1) for i in range(len(words) - n + 1)})
    return {(g, n) for g, n in found.items() if n >= 2}


def test_blocks_equal_counting_gram_by_gram(spark, monkeypatch):
    rng = random.Random(7)
    docs = [(i, rng.choice(["x", "y", None]), " ".join(rng.choice("aaabbcdefghijk") for _ in range(rng.randint(0, 40)))) for i in range(120)]
    docs += [(200, "x", None), (201, "y", ""), (202, None, "q r s t u"), (203, "x", "q r s t u"), (203, "x", "q r s t u"), (204, "y", "once only")]
    df = spark.createDataFrame(docs, SCHEMA).repartition(3)
    for pool, rows in ((1 << 24, 1 << 20), (60, 50)):
        monkeypatch.setattr(wordblocks, "POOL", pool)
        monkeypatch.setattr(wordblocks, "ROWS", rows)
        for longest in (1, 2, 5):
            assert {tuple(r) for r in wordblocks.document_frequencies(df, longest, top=2).collect()} == plain(docs, longest, 2)


def test_no_rows(spark):
    assert not wordblocks.document_frequencies(spark.createDataFrame([], SCHEMA), 5).collect()
    assert not wordblocks.document_frequencies(spark.createDataFrame([(1, "x", "a b"), (2, None, None)], SCHEMA), 5).collect()


@pytest.mark.parametrize("limit", [wordblocks.HELD_WORDS, 0])
def test_query_equals_sql(spark, small_dir, limit, monkeypatch):
    monkeypatch.setattr(wordblocks, "HELD_WORDS", limit)
    compare(spark, catalog.QUERIES["wordgram_features"], catalog.ORACLE_SQL["wordgram_features"], small_dir)


def test_rows_that_are_dealt_are_blocks(spark, monkeypatch):
    """What crosses the exchange is a row a part and pool of texts, not one a gram and text, and a few bytes a window."""
    words = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(400)]
    df = spark.createDataFrame([(i, "x", " ".join(words)) for i in range(50)], SCHEMA).coalesce(1)
    dealt, whole = [], wordblocks._blocks
    monkeypatch.setattr(wordblocks, "_blocks", lambda *args: dealt.append(whole(*args)) or dealt[0])
    found = wordblocks.document_frequencies(df, 5, top=0)
    assert {tuple(r) for r in found.collect()} == {(" ".join(words[i : i + n]), 50) for n in range(1, 6) for i in range(401 - n)}
    got = dealt[0].collect()
    assert len(got) <= 4 and sum(len(b) for r in got for b in r.bodies) < 50 * 399
    joined = wordgram_features(without_stop_words(df, stop_words(df, "lang", top=0)), 5).groupBy("feature").count()
    assert {tuple(r) for r in found.collect()} == {tuple(r) for r in joined.collect()}


def test_postings_hold_the_documents_of_each_gram(spark, monkeypatch):
    rng = random.Random(8)
    docs = [(i * 3 - 50, " ".join(rng.choice("aaabbcdefghijk") for _ in range(rng.randint(0, 30)))) for i in range(100)] + [(900, None), (901, "q r"), (902, "q r")]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    for pool, out in ((1 << 24, 50_000), (60, 5)):
        monkeypatch.setattr(wordblocks, "POOL", pool)
        monkeypatch.setattr(wordblocks, "OUT", out)
        for longest in (1, 2, 5):
            want = {}
            for i, t in docs:
                words = (t or "").split()
                for n in range(1, longest + 1):
                    for k in range(len(words) - n + 1):
                        want.setdefault(" ".join(words[k : k + n]), set()).add(i)
            got = {r.feature: r.docs for r in wordblocks.postings(df, longest).collect()}
            assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items() if len(v) >= 2}

"""Readers, writers, intermediate tables, and operators that no query with SQL covers."""

import math
import random

import pytest

from polygram.operators import lm, measures, profiles, retrieval, rules, vectors
from polygram.sources import io


def test_profile_round_trip(spark, tmp_path):
    docs = spark.createDataFrame([("en", "the cat and the hat"), ("de", "der hund und der hut")], "lang string, text string")
    profile = profiles.build_profile(docs, "lang")
    io.write_profile(profile, str(tmp_path / "p"))
    back = io.read_profile(spark, str(tmp_path / "p"))
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, profile.collect()))
    assert {r.key for r in back.where("key = 'de'").collect()} == {"de"}


def test_readers(spark, tmp_path):
    (tmp_path / "t" / "en").mkdir(parents=True)
    (tmp_path / "t" / "en" / "a.txt").write_text("one\ntwo")
    r = io.load_texts(spark, str(tmp_path / "t" / "*")).first()
    assert (r.key, r.text) == ("en", "one\ntwo") and r.file.endswith("a.txt")
    rows = spark.createDataFrame([(1, "a \u00e9", "en", None, 3)], io.DOCUMENTS)
    rows.write.json(str(tmp_path / "j"))
    rows.write.csv(str(tmp_path / "c"), header=True)
    assert io.load_json_lines(spark, str(tmp_path / "j")).collect() == io.load_csv(spark, str(tmp_path / "c"), io.DOCUMENTS).collect() == rows.collect()
    page = spark.createDataFrame([(1, "u", "<html lang=\"fr\"><script>x</script><p>l&amp;m</p>")], "page_id long, url string, html string")
    got = io.html_pages(page).first()
    assert got.lang == "fr" and got.text.split() == ["l&m"]


def test_bucketed_table_needs_no_exchange(spark):
    io.write_bucketed(spark.range(100).selectExpr("id", "id % 7 AS k"), "bucketed_rows", "k", 4)
    held = spark.table("bucketed_rows")
    assert held.count() == 100 and measures.plan_cost(held.groupBy("k").count())["exchanges"] == 0
    spark.sql("DROP TABLE bucketed_rows")


def test_scratch_keeps_only_the_result(spark):
    scratch = io.Scratch(spark, "test")
    a = scratch.table(spark.range(5))
    out = scratch.result(a.where("id > 2"))
    assert [r.id for r in out.orderBy("id").collect()] == [3, 4]
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        spark.read.parquet(scratch.paths[0]).count()


def test_cut_profile_is_the_head_of_the_whole(spark):
    draw = random.Random(3)
    counts = spark.createDataFrame([(f"k{draw.randint(0, 2)}", f"g{i:03d}", 1, draw.choice((1, 1, 1, 2, 5))) for i in range(400)], "key string, gram string, ord int, cnt long")
    rows = sorted(map(tuple, counts.collect()), key=lambda r: (r[0], -r[3], r[1]))
    for k in (1, 10, 100, 1000):
        want = {(key, r[1], i + 1) for key in ("k0", "k1", "k2") for i, r in enumerate([r for r in rows if r[0] == key][:k])}
        assert {(r.key, r.gram, r.rnk) for r in profiles.rank_profile(counts, k).collect()} == want


def test_prune(spark):
    counts = spark.createDataFrame([("a", 1, "", "x", 1), ("a", 2, "x", "y", 1), ("a", 2, "x", "z", 3), ("a", 2, "y", "z", 2)], "key string, ord int, hist string, word string, cnt long")
    assert {(r.ord, r.hist, r.word) for r in lm.prune(counts).collect()} == {(1, "", "x"), (2, "x", "z"), (2, "y", "z")}
    assert {(r.ord, r.hist, r.word) for r in lm.prune(counts, 1, top=1).collect()} == {(1, "", "x"), (2, "x", "z")}


def test_cluster_measures(spark):
    rows = [("a", 1), ("a", 1), ("b", 1), ("b", 2), ("b", 2), ("c", 3)]
    df = spark.createDataFrame(rows, "label string, cluster int")
    pairs = [(x, y) for i, x in enumerate(rows) for y in rows[:i]]
    both, made, meant = (sum(f(x, y) for x, y in pairs) for f in (lambda x, y: x == y, lambda x, y: x[1] == y[1], lambda x, y: x[0] == y[0]))
    got = measures.pair_measures(df, "label").first()
    assert math.isclose(got.precision, both / made) and math.isclose(got.recall, both / meant)
    assert math.isclose(measures.purity(df, "label").first().purity, 5 / 6)


def test_centred_vectors(spark):
    docs = spark.createDataFrame([(1, "abcabc"), (2, "abcxyz"), (3, "qqqqqq")], "doc_id long, text string")
    v = vectors.doc_vectors(docs, 3)
    mean = {}
    for r in v.collect():
        mean[r.gram] = mean.get(r.gram, 0) + r.w / 3
    assert all(math.isclose(r.w, next(x.w for x in v.collect() if (x.doc_id, x.gram) == (r.doc_id, r.gram)) - mean[r.gram], abs_tol=1e-12) for r in vectors.centred(v).collect())


def test_hashed_neighbours_reach_the_exact_ones(spark, small_dir):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet").select("doc_id", "text")
    got = {(r.a, r.b) for r in vectors.approximate_neighbours(docs.where("text IS NOT NULL"), docs.where("doc_id % 20 = 0 AND text IS NOT NULL"), 0.3, tables=16).collect()}
    sets = {}
    for r in docs.where("text IS NOT NULL").collect():
        t = " ".join(r.text.lower().split())
        sets[r.doc_id] = {t[i : i + 5] for i in range(len(t) - 4)}
    exact = {(a, b) for a in sets if a % 20 == 0 and sets[a] for b in sets if a != b and sets[b] and 1 - len(sets[a] & sets[b]) / len(sets[a] | sets[b]) <= 0.3}
    assert len(got & exact) >= 0.9 * len(exact)


def test_rules_are_those_of_a_plain_learner(spark):
    draw = random.Random(9)
    held = {i: {f for f in "abcdefg" if draw.random() < 0.4} for i in range(60)}
    labels = {i: int(("a" in x and "b" in x) or "c" in x and draw.random() < 0.8) for i, x in held.items()}
    features = spark.createDataFrame([(i, f) for i, x in held.items() for f in x], "doc_id long, feature string")
    got = rules.learn_rules(features, spark.createDataFrame(list(labels.items()), "doc_id long, label int"))
    want, left = [], set(held)
    for _ in range(5):
        scope, literals = set(left), []
        for _ in range(2):
            p = sum(labels[i] for i in scope)
            n = len(scope) - p
            if not p or not n:
                break
            gains = []
            for f in "abcdefg":
                on = [i for i in scope if f in held[i]]
                hit = sum(labels[i] for i in on)
                if hit and f not in literals:
                    gains.append((-round(hit * (math.log2(hit / len(on)) - math.log2(p / (p + n))), 9), f))
            if not gains or min(gains)[0] >= 0:
                break
            literals.append(min(gains)[1])
            scope = {i for i in scope if literals[-1] in held[i]}
        if not literals or not sum(labels[i] for i in scope):
            break
        want.append((literals, len(scope), sum(labels[i] for i in scope)))
        left -= {i for i in scope if labels[i]}
    assert [(r["literals"], r["covered"], r["correct"]) for r in got] == want and want


def test_letters_inside_words_are_found(spark):
    docs = spark.createDataFrame([(1, "the computation ends"), (2, "a computer"), (3, ""), (4, "put on")], "doc_id long, body string")
    patterns = spark.createDataFrame([(1, "mput"), (2, "omputation en"), (3, "t o"), (4, ""), (5, "zz"), (6, "e")], "item_id long, pattern string")
    want = {(i, d) for i, p in ((1, "mput"), (2, "omputation en"), (3, "t o"), (6, "e")) for d, t in ((1, "the computation ends"), (2, "a computer"), (4, "put on")) if p in t}
    assert {(r.item_id, r.doc_id) for r in retrieval.char_search(docs, patterns).collect()} == want

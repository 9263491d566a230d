import itertools
import math
import random

from pyspark.sql import functions as F

from polygram.operators import decode, lm
from polygram.plans import identification, models

from .oracle import compare


def frame(spark, text, key="k"):
    return spark.createDataFrame([(1, key, text.split())], "doc_id long, key string, words array<string>")


def test_hand_backoff(spark):
    counts = lm.count_ngrams(frame(spark, "a b a b a c"), "key", 2, bos=False, eos=False)
    model, weights = lm.backoff_model(counts, 2, min_count=2)
    bow = {r.hist: round(r.bow, 9) for r in weights.collect()}
    assert bow == {"a": 0.5, "b": 0.0}
    rows = spark.createDataFrame([("k", h, w) for h in "abc" for w in "abc"], "key string, hist string, word string")
    p = {(r.hist, r.word): r.prob for r in lm.backoff_prob(rows, model, weights, 2).collect()}
    assert [round(p["a", w], 9) for w in "abc"] == [0.25, round(2 / 3, 9), round(1 / 12, 9)]
    assert all(abs(sum(p[h, w] for w in "abc") - 1) < 1e-12 for h in "abc")


def test_trigram_sums_to_one(spark):
    rng = random.Random(3)
    counts = lm.count_ngrams(frame(spark, " ".join(rng.choice("abcd") for _ in range(300))), "key", 3)
    for discount in (0.0, 0.5):
        model, weights = lm.backoff_model(counts, 3, min_count=4, discount=discount)
        vocab = [r.word for r in counts.where("ord = 1").select("word").collect()]
        rows = spark.createDataFrame([("k", f"{a} {b}", w) for a in "abcd" for b in "abcd" for w in vocab], "key string, hist string, word string")
        sums = lm.backoff_prob(rows, model, weights, 3).groupBy("hist").agg(F.sum("prob").alias("s")).collect()
        assert len(sums) == 16 and all(abs(r.s - 1) < 1e-9 for r in sums)


def test_interpolation_and_em(spark):
    rng = random.Random(5)
    texts = [" ".join(rng.choice("aabbc") for _ in range(60)) for _ in range(2)]
    counts = lm.count_ngrams(frame(spark, texts[0]), "key", 2)
    rows = lm.text_positions(frame(spark, texts[1]), 2)
    every = spark.createDataFrame([("k", "a", w) for w in ("a", "b", "c", lm.EOS)], "key string, hist string, word string")
    assert abs(lm.interpolated_prob(every, counts, (0.1, 0.4, 0.5)).agg(F.sum("prob")).first()[0] - 1) < 1e-9
    lambdas, history = lm.fit_lambdas(rows, counts, 2, 6)
    assert abs(sum(lambdas) - 1) < 1e-9 and all(b >= a - 1e-9 for a, b in itertools.pairwise(history))


def test_full_history_and_spaces(spark):
    train = spark.createDataFrame([(1, "k", ["a", "b"]), (2, "k", ["a", "c"])], "doc_id long, key string, words array<string>")
    got = {r.doc_id: r.logp for r in lm.score_full_history(train, train).collect()}
    assert all(abs(v - math.log(0.5)) < 1e-12 for v in got.values())
    sizes = [int(r.possible) for r in lm.model_space(spark, [(40_000, 2), (20_000, 2), (20_000, 3), (20_000, 4)]).collect()]
    assert sizes == [1_600_000_000, 400_000_000, 8_000_000_000_000, 160_000_000_000_000_000]


def test_spaces_come_from_the_table(spark, small_dir):
    compare(spark, models.model_space_cases, models.ORACLE_SQL["model_space_cases"], small_dir)
    big = spark.createDataFrame([("k", 40_000)], "key string, vocabulary long")
    assert [int(r.possible) for r in lm.possible_space(big, (2, 4)).collect()] == [40_000**2, 40_000**4]


def test_decoding_against_enumeration(spark):
    rng = random.Random(9)
    counts = lm.count_ngrams(frame(spark, " ".join(rng.choice("abcd") for _ in range(200))), "key", 3)
    model, weights = lm.backoff_model(counts, 3)
    places = [("a", "b"), ("c", "d"), ("b", "d")]
    lattice = spark.createDataFrame([(1, "k", i, w, -0.1 * j) for i, p in enumerate(places) for j, w in enumerate(p)], "sent_id long, key string, pos int, word string, channel double")
    for order in (2, 3):
        steps = decode.backoff_prob(decode.arcs(lattice, order), model, weights, order).collect()
        p = {(r.hist, r.word): math.log(max(r.prob, 1e-12)) for r in steps}
        best = []
        for path in itertools.product(*places):
            words = ["<s>"] * (order - 1) + [*path, "</s>"]
            score = sum(p[" ".join(words[i - order + 1 : i]), words[i]] for i in range(order - 1, len(words)))
            best.append((-round(score + sum(-0.1 * pl.index(w) for pl, w in zip(places, path, strict=True)), 6), " ".join(path)))
        got = decode.decode(lattice, model, weights, order).first()
        assert (round(-got.score, 6), got.path) == min(best)
        assert decode.decode_greedy(lattice, model, weights, order).first().score <= got.score + 1e-9
        assert decode.decode(lattice, model, weights, order, beam=100).first().score == got.score


def test_lattices_hold_whole_texts_of_every_language(spark, small_dir):
    _, test = identification.split(spark, small_dir)
    want = {r.doc_id: (r.lang, len(r.words)) for r in lm.with_words(test).select("doc_id", "lang", "words").collect() if r.words}
    lattice = models._lattice(spark, small_dir)[0].persist()
    got = {r.sent_id: (r.key, r.n) for r in lattice.groupBy("sent_id", "key").agg(F.countDistinct("pos").alias("n")).collect()}
    assert got == want and len({k for k, _ in want.values()}) == 4
    assert lattice.groupBy("sent_id", "pos").count().agg(F.avg("count")).first()[0] > 4
    paths = {r.sent_id: len(r.path.split()) for r in models.decode_bigram(spark, small_dir).collect()}
    assert paths == {k: n for k, (_, n) in want.items()}


def test_long_lattice():
    rng = random.Random(1)
    p = {(a, b): -rng.random() for a in ["<s>", *"abc"] for b in [*"abc", "</s>"]}
    path, score = decode.viterbi([[(w, 0.0) for w in "abc"]] * 20_000, lambda h, w: p[h[0], w])
    assert len(path) == 20_000 and abs(sum(p[x] for x in itertools.pairwise(["<s>", *path, "</s>"])) - score) < 1e-3

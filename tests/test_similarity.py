import random

import numpy as np
from pyspark.sql import functions

from polygram.operators import editblocks, gramblocks, similarity, spelling, stemming
from polygram.plans.similarity import all_words, asked, vocabulary


def terms(spark, sf_dir, lang, least):
    return vocabulary(spark, sf_dir).where(f"lang = '{lang}' AND cnt >= {least}").select("term", "cnt")


def test_prefixes_lose_nothing(spark, small_dir):
    words = terms(spark, small_dir, "en", 3)
    for num, den, order in ((3, 5, 2), (7, 10, 3)):
        found, plain = ({(r.a, r.b, r.common) for r in similarity.dice_join(words, num, den, order, filters=f).collect()} for f in (True, False))
        assert found == plain and found


def test_chain_is_one_cluster(spark):
    terms_ = spark.createDataFrame([(t,) for t in "abcde"], "term string")
    edges = spark.createDataFrame([("a", "b"), ("b", "c"), ("d", "d")], "a string, b string")
    assert {r.term: r.cluster for r in stemming.single_link(terms_, edges).collect()} == {"a": "a", "b": "a", "c": "a", "d": "d", "e": "e"}
    assert {r.term: r.stem for r in stemming.stem_map(stemming.single_link(terms_, edges)).collect()}["c"] == "a"


def test_tree_cut_gives_the_clusters(spark, small_dir):
    words = terms(spark, small_dir, "es", 3)
    edges = similarity.dice_join(words, 3, 5)
    tree = stemming.single_link_tree(edges.selectExpr("a", "b", "round(1 - dice, 9) AS height"))
    cut = {r.term: r.cluster for r in stemming.single_link(words, tree.where("height <= 0.2")).collect()}
    assert cut == {r.term: r.cluster for r in stemming.single_link(words, edges.where("dice >= 0.8")).collect()}


def test_tree_is_that_of_plain_merging(spark, small_dir):
    edges = similarity.dice_join(terms(spark, small_dir, "es", 3), 3, 5).selectExpr("a", "b", "round(1 - dice, 9) AS height")
    at, want = {}, set()

    def root(x):
        while at.get(x, x) != x:
            x = at[x]
        return x

    for h, a, b in sorted((r.height, r.a, r.b) for r in edges.collect()):
        if root(a) != root(b):
            at[root(a)] = root(b)
            want.add((a, b, h))
    assert {(r.a, r.b, r.height) for r in stemming.single_link_tree(edges).collect()} == want and len(want) > 50


def test_correction(spark):
    lexicon = spark.createDataFrame([("language", 5), ("luggage", 3), ("model", 9)], "term string, cnt long")
    words = spark.createDataFrame([("langauge",), ("model",), ("zzz",)], "word string")
    got = {(r.word, r.rank): r.candidate for r in spelling.correct(words, lexicon).collect()}
    assert got["langauge", 1] == "language" and got["model", 1] == "model" and got["zzz", 1] is None
    edit = {r.word: r.candidate for r in spelling.correct_edit(words, lexicon).collect()}
    assert edit == {"langauge": "language", "model": "model", "zzz": None}


def test_whole_vocabulary_is_asked(spark, small_dir):
    words, lexicon = asked(spark, small_dir)
    assert words.count() == lexicon.count() > 1000 and {r.lang for r in words.select("lang").distinct().collect()} == {"de", "en", "es", "fr"}
    small = spark.createDataFrame([("en", "model", 9), ("de", "modell", 5)], "lang string, term string, cnt long")
    found = spark.createDataFrame([("en", "modell"), ("de", "model")], "lang string, word string")
    assert {(r.lang, r.candidate) for r in spelling.correct(found, small, by=("lang",)).collect()} == {("en", "model"), ("de", "modell")}
    assert {(r.lang, r.candidate, r.edits) for r in spelling.correct_edit(found, small, by=("lang",)).collect()} == {("en", "model", 1), ("de", "modell", 1)}


def test_steps_and_pieces_lose_nothing(spark, small_dir):
    """Candidates of words with an error, and of very short ones, against all pairs."""
    lexicon = terms(spark, small_dir, "es", 3)
    held = {r.term: r.cnt for r in lexicon.collect()} | {"a": 2, "xy": 1, "xz": 3}
    lexicon = spark.createDataFrame(list(held.items()), "term string, cnt long")
    words = lexicon.select(spelling.corrupt_word(lexicon.term, functions.crc32(lexicon.term)).alias("word")).distinct()

    def grams(w, n):
        padded = "*" * (n - 1) + w + "*" * (n - 1)
        return {padded[i : i + n] for i in range(len(padded) - n + 1)} if w else set()

    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row = row, [i]
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    asked_words = [r.word for r in words.collect()]
    sets, want, nearest = {t: grams(t, 3) for t in held}, set(), {}
    for w in asked_words:
        g = grams(w, 3)
        scored = sorted((-2 * len(g & s) / (len(g) + len(s)), -held[t], t) for t, s in sets.items() if g & s)[:5]
        want |= {(w, i + 1, t) for i, (_, _, t) in enumerate(scored)} or {(w, 1, None)}
        nearest[w] = min(((d, -held[t], t) for t in held if abs(len(t) - len(w)) <= 2 and (d := edits(w, t)) <= 2), default=(None, None, None))
    assert {(r.word, r["rank"], r.candidate) for r in spelling.correct(words, lexicon).collect()} == want
    assert {r.word: (r.edits, r.candidate) for r in spelling.correct_edit(words, lexicon).collect()} == {w: (d, t) for w, (d, _, t) in nearest.items()}


def test_words_are_joined_by_language(spark, small_dir):
    assert {r.lang for r in all_words(spark, small_dir).select("lang").distinct().collect()} == {"de", "en", "es", "fr", "part"}
    words = spark.createDataFrame([("en", "modelling"), ("en", "modellings"), ("de", "modelling"), ("part", "blue"), ("en", "")], "lang string, term string")
    assert [(r.lang, r.a, r.b) for r in similarity.dice_join(words, 4, 5, by=("lang",)).collect()] == [("en", "modelling", "modellings")]


def test_blocks_and_rounds_lose_nothing(spark, small_dir, monkeypatch):
    """Many small blocks, cells' forests and both ends of the contraction give what one block and all pairs give."""
    words = terms(spark, small_dir, "es", 2)
    pairs = {(r.a, r.b, r.common) for r in similarity.dice_join(words, 3, 5, filters=False).collect()}
    monkeypatch.setattr(gramblocks, "WORDS", 100)
    monkeypatch.setattr(gramblocks, "EDGES", 50)
    edges = similarity.dice_join(words, 3, 5)
    assert {(r.a, r.b, r.common) for r in edges.collect()} == pairs and words.count() > 300
    every = edges.selectExpr("a", "b", "round(1 - dice, 9) AS height")
    few = similarity.dice_join(words, 3, 5, trees=True).selectExpr("a", "b", "round(1 - dice, 9) AS height")
    assert few.count() < len(pairs)
    tree = {tuple(r) for r in stemming.single_link_tree(few).collect()}
    clusters = {tuple(r) for r in stemming.single_link(words, few).collect()}
    monkeypatch.setattr(stemming, "LOCAL", 20)
    assert {tuple(r) for r in stemming.single_link_tree(few.coalesce(1)).collect()} == tree
    monkeypatch.setattr(stemming, "LOCAL", 0)
    assert {tuple(r) for r in stemming.single_link_tree(every).collect()} == tree
    assert {tuple(r) for r in stemming.single_link(words, every).collect()} == clusters


def test_codes_of_grams():
    for order in (1, 2, 3, 4):
        found = gramblocks.gram_codes(["", "aaaa", "añb", "a\U0001f600"], order, "full")
        assert sum(len(at) for at, _ in found.values()) == 3 and all(codes.shape == (len(at), n) for n, (at, codes) in found.items())
    assert set(gramblocks.gram_codes(["aaaa"], 2, "full")) == {3}


def test_groups_lose_nothing_and_save_counting(monkeypatch):
    """Common grams of all pairs of words against sets; only few groups of words are looked into."""
    rng = random.Random(2)
    words = sorted({"".join(rng.choice(("an", "er", "tion", "qu", "sh", "ou", "li")) for _ in range(rng.randint(2, 6))) + rng.choice("abcdefgh") for _ in range(3000)})
    pieces, whole = 0, gramblocks.Counters.count

    def counted(self, rows, ids):
        nonlocal pieces
        if rows.ndim == 1:
            pieces += len(ids[0]) * rows.itemsize * 8
        return whole(self, rows, ids)

    monkeypatch.setattr(gramblocks.Counters, "count", counted)
    for order, num, den in ((2, 4, 5), (3, 7, 10)):
        sized, pieces = gramblocks.gram_codes(words, order, "full"), 0
        sets = [set() for _ in words]
        for at, codes in sized.values():
            for i, c in zip(at.tolist(), codes.tolist(), strict=True):
                sets[i] = set(c)
        found = {(int(a), int(b), int(k)) for x, y, _, _, common in gramblocks.near(sized, sized, num, den) for a, b, k in zip(x, y, common, strict=True)}
        some = range(0, len(words), 50)
        want = {(i, j, k) for i in some for j in range(len(words)) if 2 * den * (k := len(sets[i] & sets[j])) >= num * (len(sets[i]) + len(sets[j]))}
        assert {x for x in found if x[0] % 50 == 0} == want and 0 < pieces < len(words) ** 2 / 2


def test_search_by_falling_thresholds_in_small_steps(monkeypatch):
    rng = random.Random(4)
    words = sorted({"".join(rng.choice("abcde") for _ in range(rng.randint(1, 9))) for _ in range(400)})
    sized, every, ended = gramblocks.gram_codes(words, 3, "full"), np.arange(len(words)), []
    for found in (1 << 25, 1):
        monkeypatch.setattr(gramblocks, "FOUND", found)
        best = gramblocks.Best(len(words), 5)
        gramblocks.nearest(sized, sized, best, every % 7, every, 5, ((4, 5), (1, 2)))
        ended.append([x.tolist() for x in best.result()])
    assert ended[0] == ended[1] and len(ended[0][0]) == 5 * len(words)


def test_edit_codes_lose_nothing(monkeypatch):
    """Short and long words, and both sides of their border, against all pairs; few pairs are compared."""
    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row = row, [i]
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    rng, compared, whole = random.Random(6), 0, editblocks.distances

    def counted(x, y, distance):
        nonlocal compared
        compared += len(x)
        return whole(x, y, distance)

    def damaged(w):
        for _ in range(rng.randint(0, 3)):
            i = rng.randint(0, len(w))
            w = rng.choice([w[:i] + rng.choice("abcñ\U0001f600") + w[i:], w[:i] + w[i + 1 :], w[:i] + "z" + w[i + 1 :]])
        return w

    monkeypatch.setattr(editblocks, "distances", counted)
    monkeypatch.setattr(editblocks, "LONG", 8)
    terms = sorted({"".join(rng.choice("abcdefg") for _ in range(rng.randint(1, 14))) for _ in range(400)})
    asked_words = sorted({"", "a", *(damaged(t) for t in terms)})
    count = np.array([len(t) % 3 for t in terms])
    for distance in (1, 2, 3):
        compared, held = 0, editblocks.Nearest(asked_words, distance)
        for s in range(0, len(terms), 150):
            held.meet(terms[s : s + 150], count[s : s + 150], np.arange(s, s + len(terms[s : s + 150])))
        want = [min(((d, -int(c), t) for t, c in zip(terms, count, strict=True) if abs(len(t) - len(w)) <= distance and (d := edits(w, t)) <= distance), default=(distance + 1, 0, None)) for w in asked_words]
        assert [(int(e), t) for e, t in zip(held.edits, held.term, strict=True)] == [(d, t) for d, _, t in want]
        assert distance == 3 or compared < len(terms) * len(asked_words) / 5

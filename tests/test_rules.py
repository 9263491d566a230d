import math
import random

from pyspark.sql import functions as F

from polygram.operators import rules
from polygram.plans import search


def test_rules_grow_after_stop_words_go(spark):
    stop = spark.createDataFrame([("en", "the")], "key string, word string")
    texts = [("a the b", 1), ("a the b", 1), ("a x", 0), ("b y", 0), ("a x", 0), ("b y", 0)]
    docs = spark.createDataFrame([(i, "en", t, y) for i, (t, y) in enumerate(texts)], "doc_id long, lang string, text string, y int")
    clean = search.without_stop_words(docs, stop).persist()
    assert {r.text for r in clean.collect()} == {"a b", "a x", "b y"}
    got = search.ablation(clean, clean, {"y": F.col("y")}, 2)
    assert got == [("y", 1, 1, 6, 6), ("y", 2, 1, 6, 6)]


def plain_rules(docs, longest, max_rules=5, max_len=2):
    """Separate and conquer over sets of documents, literal by literal."""
    grams = {i: {" ".join(t.split()[k : k + n]) for n in range(1, longest + 1) for k in range(len(t.split()) - n + 1)} for i, t, _ in docs}
    held = {}
    for i, found in grams.items():
        for g in found:
            held.setdefault(g, set()).add(i)
    held, good, left, rules = {g: d for g, d in held.items() if len(d) >= 2}, {i for i, _, y in docs if y}, set(grams), []
    for _ in range(max_rules):
        scope, literals = left, []
        for _ in range(max_len):
            p, n = len(scope & good), len(scope)
            if not 0 < p < n:
                break
            gains = [(-round(len(k & good) * (math.log2(len(k & good) / len(k)) - math.log2(p / n)), 9), g) for g, d in held.items() if g not in literals and (k := d & scope) & good]
            best = min(gains, default=(0, ""))
            if best[0] >= 0:
                break
            literals.append(best[1])
            scope = scope & held[best[1]]
        if not literals or not scope & good:
            break
        rules.append({"rule_id": len(rules) + 1, "literals": literals, "covered": len(scope), "correct": len(scope & good)})
        left = left - (scope & good)
    return rules


def test_sets_learned_together_are_those_of_plain_learning(spark, monkeypatch):
    rng = random.Random(11)
    texts = [" ".join(rng.choice("aabbcdefghij") for _ in range(rng.randint(0, 12))) for _ in range(150)]
    docs = [(7 * i, t, int("a b" in t or "c" in t), int(i % 9 == 0), int(i == 5)) for i, t in enumerate(texts)]
    df = spark.createDataFrame(docs, "doc_id long, text string, x int, y int, z int")
    for first in (rules.FIRST, 1):
        monkeypatch.setattr(rules, "FIRST", first)
        jobs = []
        whole = rules._best
        monkeypatch.setattr(rules, "_best", lambda *args: jobs.append(len(args[1])) or whole(*args))
        found = rules.learn_rule_sets(rules.wordgram_postings(df, 3), df, ["x", "y", "z"], [1, 2, 3])
        monkeypatch.setattr(rules, "_best", whole)
        assert found == {(c, n): plain_rules([(r[0], r[1], r[2 + k]) for r in docs], n) for k, c in enumerate("xyz") for n in (1, 2, 3)}
        # All sets take a step together.
        assert len(jobs) <= 2 * 5 * 2 + 2 and max(jobs) == 9
    alone = rules.learn_rules(rules.wordgram_features(df, 2), df.select("doc_id", F.col("y").alias("label")))
    assert alone == found["y", 2] and alone
    pred = {r.doc_id: r.pred for r in rules.apply_rules(rules.wordgram_features(df, 2, 1), df, alone).collect()}
    grams = {i: {" ".join(t.split()[k : k + n]) for n in (1, 2) for k in range(len(t.split()) - n + 1)} for i, t, *_ in docs}
    assert pred == {i: int(any(g.issuperset(r["literals"]) for r in alone)) for i, g in grams.items()}
    assert rules.learn_rule_sets(rules.wordgram_postings(df.limit(0), 2), df.limit(0), ["x"], [1]) == {("x", 1): []}

"""Word n-gram language models: counts, relative frequencies, back-off, interpolation, scores."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.grams import let
from ..functions.text import tokens

BOS, EOS, UNK = "<s>", "</s>", "<unk>"
TINY = 1e-12


def vocabulary(df: DataFrame, by: str, words: str = "words", min_vocab: int = 1) -> DataFrame:
    """(key, word, cnt) of the words with at least `min_vocab` occurrences."""
    counts = df.select(F.col(by).alias("key"), F.explode(words).alias("word")).groupBy("key", "word").agg(F.count("*").alias("cnt"))
    return counts.where(F.col("cnt") >= min_vocab)


def with_unknown(df: DataFrame, vocab: DataFrame, by: str, doc: str = "doc_id", words: str = "words") -> DataFrame:
    """(doc, key, words) with words outside the key's vocabulary as <unk>; the arrays of a text are put together again."""
    at = df.select(F.col(doc).alias("doc_id"), F.col(by).alias("key"), F.posexplode_outer(words).alias("pos", "word"))
    known = vocab.select("key", "word", F.lit(True).alias("known"))
    mapped = at.join(known, ["key", "word"], "left").withColumn("word", F.when(F.col("known") | F.col("word").isNull(), F.col("word")).otherwise(F.lit(UNK)))
    ordered = F.array_sort(F.collect_list(F.struct("pos", "word")))
    return mapped.groupBy("doc_id", "key").agg(F.filter(F.transform(ordered, lambda x: x["word"]), lambda w: w.isNotNull()).alias("words"))


def positions(words: Column, n: int, bos: bool = True, eos: bool = True) -> Column:
    """ARRAY<STRUCT<ord, hist, word>>: each predicted word with its histories of 0..n-1 words. Begin markers are never predicted."""
    lead = n - 1 if bos else 0
    padded = F.concat(F.array_repeat(F.lit(BOS), lead), words, F.array(F.lit(EOS)) if eos else F.array().cast("array<string>"))

    def rows(p: Column) -> Column:
        def at(i: Column) -> Column:
            return F.array(*(F.struct(F.lit(o).alias("ord"), F.array_join(F.slice(p, F.greatest(i - o + 1, F.lit(1)), F.lit(o - 1)), " ").alias("hist"), F.get(p, i - 1).alias("word"), (i - o + 1 >= 1).alias("whole")) for o in range(1, n + 1)))

        return F.when(F.size(p) > lead, F.flatten(F.transform(F.sequence(F.lit(lead + 1), F.greatest(F.size(p), F.lit(lead + 1))), at)))

    return F.filter(let(padded, rows), lambda r: r["whole"])


def count_ngrams(df: DataFrame, by: str, n: int = 3, words: str = "words", bos: bool = True, eos: bool = True) -> DataFrame:
    """(key, ord, hist, word, cnt) for orders 1..n in one pass over arrays of words."""
    rows = df.select(F.col(by).alias("key"), F.explode(positions(F.col(words), n, bos, eos)).alias("g"))
    return rows.groupBy("key", F.col("g.ord").alias("ord"), F.col("g.hist").alias("hist"), F.col("g.word").alias("word")).agg(F.count("*").alias("cnt"))


def with_words(df: DataFrame, text: str = "text") -> DataFrame:
    return df.withColumn("words", tokens(F.col(text)))


def history_totals(counts: DataFrame) -> DataFrame:
    """(key, ord, hist, total): how often each history has a successor."""
    return counts.groupBy("key", "ord", "hist").agg(F.sum("cnt").alias("total"))


def ml_probs(counts: DataFrame, denominator: str = "continuation") -> DataFrame:
    """Relative frequencies (key, ord, hist, word, cnt, prob). 'literal' divides by the history's own count, text ends included."""
    totals = history_totals(counts)
    if denominator == "literal":
        own = counts.select("key", (F.col("ord") + 1).alias("ord"), F.when(F.col("hist") == "", F.col("word")).otherwise(F.concat_ws(" ", "hist", "word")).alias("hist"), F.col("cnt").alias("own"))
        totals = totals.join(own, ["key", "ord", "hist"], "left").select("key", "ord", "hist", F.coalesce("own", "total").alias("total"))
    elif denominator != "continuation":
        raise ValueError(f"unknown denominator {denominator!r}")
    return counts.join(totals, ["key", "ord", "hist"]).withColumn("prob", F.col("cnt") / F.col("total").cast("double")).drop("total")


def prune(counts: DataFrame, min_count: int = 2, top: int | None = None) -> DataFrame:
    """Only frequent sequences of order 2 and up; unigrams stay. `top` keeps the most frequent of each key and order."""
    kept = counts.where((F.col("ord") == 1) | (F.col("cnt") >= min_count))
    if top is None:
        return kept
    at = F.row_number().over(Window.partitionBy("key", "ord").orderBy(F.desc("cnt"), "hist", "word"))
    return kept.withColumn("at", at).where((F.col("ord") == 1) | (F.col("at") <= top)).drop("at")


def _last(hist: Column, n: int) -> Column:
    """The last n words of a history."""
    return F.substring_index(hist, " ", -n) if n else F.lit("")


def _with_lower(rows: DataFrame, model: DataFrame, weights: DataFrame, order: int) -> DataFrame:
    """Adds `lower`, the back-off probability of `word` after the last order-2 words of `hist`, from the models below."""
    short = _last(F.col("hist"), order - 2)
    out = rows.withColumn("h", short)
    for o in range(order - 1, 0, -1):
        m = model.where(F.col("ord") == o).select("key", F.col("hist").alias("h"), "word", F.col("prob").alias(f"p{o}"))
        out = out.join(m, ["key", "h", "word"], "left")
        if o > 1:
            w = weights.where(F.col("ord") == o).select("key", F.col("hist").alias("h"), F.col("bow").alias(f"b{o}"))
            out = out.join(w, ["key", "h"], "left").withColumn("h", _last(F.col("h"), o - 2))
    value = F.coalesce("p1", F.lit(0.0))
    for o in range(2, order):
        value = F.coalesce(F.col(f"p{o}"), F.coalesce(F.col(f"b{o}"), F.lit(1.0)) * value)
    return out.withColumn("lower", value).drop("h", *(f"p{o}" for o in range(1, order)), *(f"b{o}" for o in range(2, order)))


def backoff_model(counts: DataFrame, n: int = 2, min_count: int = 2, discount: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """(model, weights): model (key, ord, hist, word, prob) of the listed sequences, weights (key, ord, hist, bow).

    Totals come from all counts, listed ones are those of `min_count` and more: what the others had goes by the lower
    order, scaled so that a history's probabilities sum to one. 0/0 gives 0. A history that isn't in weights has 1.
    """
    totals = history_totals(counts)
    first = counts.where("ord = 1").join(totals, ["key", "ord", "hist"])
    model = first.select("key", "ord", "hist", "word", (F.col("cnt") / F.col("total").cast("double")).alias("prob"))
    weights = None
    for order in range(2, n + 1):
        level = counts.where(F.col("ord") == order)
        listed = level.where(F.col("cnt") >= min_count).join(totals, ["key", "ord", "hist"])
        listed = listed.withColumn("prob", (F.col("cnt") - discount) / F.col("total").cast("double"))
        lower = _with_lower(listed, model, weights, order)
        sums = lower.groupBy("key", "ord", "hist").agg(F.sum("cnt").alias("held"), F.count("*").alias("k"), F.sum("lower").alias("lower"))
        every = totals.where(F.col("ord") == order).join(sums, ["key", "ord", "hist"], "left").na.fill(0, ["held", "k"]).na.fill(0.0, ["lower"])
        mass = (F.col("total") - F.col("held") + discount * F.col("k")) / F.col("total").cast("double")
        bow = F.when((mass <= TINY) | (1 - F.col("lower") <= TINY), F.lit(0.0)).otherwise(mass / (1 - F.col("lower")))
        step = every.select("key", "ord", "hist", bow.alias("bow"))
        weights = step if weights is None else weights.unionByName(step)
        model = model.unionByName(listed.select("key", "ord", "hist", "word", "prob"))
    if weights is None:
        weights = model.where("false").select("key", "ord", "hist", F.col("prob").alias("bow"))
    return model, weights


def backoff_prob(rows: DataFrame, model: DataFrame, weights: DataFrame, n: int) -> DataFrame:
    """Rows (key, hist of n-1 words, word, ...) with `prob` of the back-off model of order n."""
    return _with_lower(rows, model, weights, n + 1).withColumnRenamed("lower", "prob")


def interpolated_prob(rows: DataFrame, counts: DataFrame, lambdas: tuple[float, ...], renormalise: bool = False) -> DataFrame:
    """Rows (key, hist of n-1 words, word) with `prob`: lambdas[0] for the uniform floor, then orders 1..n.

    A component whose history is unseen gives 0; `renormalise` divides by the weights of the seen ones. The vocabulary of
    the floor is every word that training counts have.
    """
    if abs(sum(lambdas) - 1) > 1e-9:
        raise ValueError("the weights must sum to one")
    n = len(lambdas) - 1
    probs, totals = ml_probs(counts), history_totals(counts)
    k = counts.where("ord = 1").groupBy("key").agg(F.count("*").alias("k"))
    out = rows.join(k, "key")
    value, seen = lambdas[0] / F.col("k").cast("double"), F.lit(lambdas[0])
    for o in range(1, n + 1):
        h = _last(F.col("hist"), o - 1) if o < n else F.col("hist")
        out = out.withColumn("h", F.lit("") if o == 1 else h)
        out = out.join(probs.where(F.col("ord") == o).select("key", F.col("hist").alias("h"), "word", F.col("prob").alias(f"p{o}")), ["key", "h", "word"], "left")
        value = value + lambdas[o] * F.coalesce(f"p{o}", F.lit(0.0))
        if renormalise:
            out = out.join(totals.where(F.col("ord") == o).select("key", F.col("hist").alias("h"), F.lit(1.0).alias(f"s{o}")), ["key", "h"], "left")
            seen = seen + lambdas[o] * F.coalesce(f"s{o}", F.lit(0.0))
    out = out.withColumn("prob", value / seen if renormalise else value)
    return out.drop("h", "k", *(f"p{o}" for o in range(1, n + 1)), *(f"s{o}" for o in range(1, n + 1)))


def text_positions(df: DataFrame, n: int, key: str = "key", doc: str = "doc_id", words: str = "words") -> DataFrame:
    """(doc_id, key, pos, hist, word) of the predicted words of each text, with histories of n-1 words."""
    rows = df.select(F.col(doc).alias("doc_id"), F.col(key).alias("key"), F.posexplode(F.filter(positions(F.col(words), n), lambda r: r["ord"] == n)).alias("pos", "g"))
    return rows.select("doc_id", "key", "pos", F.col("g.hist").alias("hist"), F.col("g.word").alias("word"))


def score_text(scored: DataFrame) -> DataFrame:
    """(doc_id, key, tokens, impossible, logp) from rows with `prob`: natural log, null where a word has probability 0."""
    impossible = F.sum(F.when(F.col("prob") > 0, F.lit(0)).otherwise(F.lit(1)))
    out = scored.groupBy("doc_id", "key").agg(F.count("*").alias("tokens"), impossible.alias("impossible"), F.sum(F.when(F.col("prob") > 0, F.log("prob"))).alias("logp"))
    return out.withColumn("logp", F.when(F.col("impossible") == 0, F.col("logp")))


def score_full_history(df: DataFrame, train: DataFrame, by: str = "key", words: str = "words") -> DataFrame:
    """(doc_id, logp) by the chain rule with whole histories: relative frequencies of text beginnings. For tiny data."""

    def beginnings(x: DataFrame, *cols: str) -> DataFrame:
        return x.select(*cols, F.explode(F.sequence(F.lit(1), F.greatest(F.size(words), F.lit(1)))).alias("pos"), F.col(words).alias("w")).where(F.size("w") > 0).select(*cols, "pos", F.array_join(F.slice("w", F.lit(1), F.col("pos") - 1), " ").alias("hist"), F.get("w", F.col("pos") - 1).alias("word"))

    seen = beginnings(train, by).groupBy(by, "pos", "hist", "word").agg(F.count("*").alias("c"))
    total = seen.groupBy(by, "pos", "hist").agg(F.sum("c").alias("t"))
    probs = seen.join(total, [by, "pos", "hist"]).select(by, "pos", "hist", "word", (F.col("c") / F.col("t").cast("double")).alias("prob"))
    rows = beginnings(df, "doc_id", by).join(probs, [by, "pos", "hist", "word"], "left")
    return score_text(rows.withColumnRenamed(by, "key") if by != "key" else rows).select("doc_id", "logp")


def fit_lambdas(rows: DataFrame, counts: DataFrame, n: int = 3, iterations: int = 10) -> tuple[tuple[float, ...], list[float]]:
    """Weights by expectation maximisation on held-out rows (key, hist, word), and the log-likelihood before each step.

    A round is one aggregate of n+1 numbers over the table of component probabilities, which is kept between rounds.
    """
    parts = rows
    for o in range(n + 1):
        alone = tuple(1.0 if i == o else 0.0 for i in range(n + 1))
        parts = interpolated_prob(parts, counts, alone).withColumnRenamed("prob", f"f{o}")
    parts = parts.select(*(f"f{o}" for o in range(n + 1))).persist()
    try:
        lambdas, history = (1.0 / (n + 1),) * (n + 1), []
        for _ in range(iterations):
            mixed = sum((w * F.col(f"f{o}") for o, w in enumerate(lambdas)), F.lit(0.0))
            row = parts.agg(F.sum(F.log(mixed)).alias("ll"), *(F.avg(w * F.col(f"f{o}") / mixed).alias(f"w{o}") for o, w in enumerate(lambdas))).first()
            history.append(row.ll)
            lambdas = tuple(row[f"w{o}"] for o in range(n + 1))
            lambdas = tuple(w / sum(lambdas) for w in lambdas)
        return lambdas, history
    finally:
        parts.unpersist()


def predict_next(model: DataFrame, weights: DataFrame, histories: DataFrame, k: int = 5) -> DataFrame:
    """(key, hist, rank, word, prob) of the k likeliest words after each history (key, hist of one word).

    Beside the listed successors only the k + listed most frequent unigrams can be among them, and are met by their place: the
    rows grow with the listed pairs, not with histories times words.
    """
    listed = histories.join(model.where("ord = 2"), ["key", "hist"]).select("key", "hist", "word", "prob")
    counts = listed.groupBy("key", "hist").agg(F.count("*").alias("n"))
    place = F.row_number().over(Window.partitionBy("key").orderBy(F.desc("prob"), "word"))
    top = model.where("ord = 1").withColumn("at", place).select("key", "word", F.col("prob").alias("p1"), "at")
    bow = histories.join(weights.where("ord = 2"), ["key", "hist"], "left").join(counts, ["key", "hist"], "left").select("key", "hist", F.coalesce("bow", F.lit(1.0)).alias("bow"), F.coalesce("n", F.lit(0)).alias("n"))
    rest = bow.select("*", F.explode(F.sequence(F.lit(1), (F.col("n") + k).cast("int"))).alias("at")).join(top, ["key", "at"]).join(listed.select("key", "hist", "word"), ["key", "hist", "word"], "left_anti").select("key", "hist", "word", (F.col("bow") * F.col("p1")).alias("prob"))
    ranked = F.row_number().over(Window.partitionBy("key", "hist").orderBy(F.desc(F.round("prob", 12)), "word"))
    return listed.unionByName(rest).withColumn("rank", ranked).where(F.col("rank") <= k).select("key", "hist", "rank", "word", "prob")


def model_space(spark: SparkSession, cases: list[tuple[int, int]]) -> DataFrame:
    """(vocabulary, ord, possible): how many sequences a vocabulary allows, exact up to 38 digits."""
    return spark.createDataFrame([(v, n, str(v**n)) for v, n in cases], "vocabulary long, ord int, digits string").select("vocabulary", "ord", F.col("digits").cast("decimal(38,0)").alias("possible"))


def possible_space(vocabularies: DataFrame, orders: tuple[int, ...]) -> DataFrame:
    """(key, vocabulary, ord, possible) of vocabularies (key, vocabulary): as `model_space`, from a table."""
    v = F.col("vocabulary").cast("decimal(38,0)")
    power = F.aggregate(F.sequence(F.lit(1), F.col("ord")), F.lit(1).cast("decimal(38,0)"), lambda x, _: (x * v).cast("decimal(38,0)"))
    return vocabularies.select("key", "vocabulary", F.explode(F.array(*map(F.lit, orders))).alias("ord")).withColumn("possible", power)


def observed_space(counts: DataFrame) -> DataFrame:
    """(key, ord, observed, vocabulary, share) of counts; share of the possible sequences."""
    seen = counts.groupBy("key", "ord").agg(F.count("*").alias("observed"))
    v = counts.where("ord = 1").groupBy("key").agg(F.count("*").alias("vocabulary"))
    return seen.join(v, "key").withColumn("share", F.col("observed") / F.pow(F.col("vocabulary").cast("double"), F.col("ord").cast("double")))


def lm_report(scored: DataFrame) -> DataFrame:
    """(key, tokens, impossible, perplexity, bits_per_word, code_bits) of rows with `prob`; impossible words are left out of the means."""
    possible = F.col("prob") > 0
    out = scored.groupBy("key").agg(F.count("*").alias("tokens"), F.sum(F.when(possible, F.lit(0)).otherwise(F.lit(1))).alias("impossible"), F.sum(F.when(possible, F.log("prob"))).alias("logp"))
    mean = F.col("logp") / (F.col("tokens") - F.col("impossible"))
    return out.select("key", "tokens", "impossible", F.exp(-mean).alias("perplexity"), (-mean / F.log(F.lit(2.0))).alias("bits_per_word"), (-F.col("logp") / F.log(F.lit(2.0))).alias("code_bits"))


def level_report(rows: DataFrame, counts: DataFrame, n: int) -> DataFrame:
    """(key, tokens, unknown, order1..n) of rows (key, hist of n-1 words, word): how many words are <unk>, and the longest order
    of the counts that has each word after its history."""
    out = rows.select("key", "hist", "word")
    for o in range(1, n + 1):
        seen = counts.where(F.col("ord") == o).select("key", F.col("hist").alias("h"), "word", F.lit(o).alias(f"s{o}"))
        out = out.withColumn("h", _last(F.col("hist"), o - 1)).join(seen, ["key", "h", "word"], "left").drop("h")
    level = F.coalesce(*(F.col(f"s{o}") for o in range(n, 0, -1)))
    hits = [F.sum((level == o).cast("long")).alias(f"order{o}") for o in range(1, n + 1)]
    out = out.groupBy("key").agg(F.count("*").alias("tokens"), F.sum((F.col("word") == UNK).cast("long")).alias("unknown"), *hits)
    return out.na.fill(0, [f"order{o}" for o in range(1, n + 1)])


def lm_classify(scores: DataFrame, priors: DataFrame) -> DataFrame:
    """(doc_id, label, score): the class of greatest log probability plus log prior; scores (doc_id, key, logp), priors (key, prior)."""
    total = scores.join(priors, "key").withColumn("score", F.round(F.col("logp") + F.log("prior"), 6))
    return total.groupBy("doc_id").agg(F.min(F.struct((-F.col("score")).alias("s"), "key")).alias("m")).select("doc_id", F.col("m.key").alias("label"), (-F.col("m.s")).alias("score"))

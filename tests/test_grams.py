from pyspark.sql import functions as F

from polygram.functions import grams, sets, sqlfuncs
from polygram.functions.text import tokens

BIGRAMS = "*C CO OM MP PU UT TE ER R*".split()
TRIGRAMS = "**C *CO COM OMP MPU PUT UTE TER ER* R**".split()


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first().x


def test_worked_grams(spark):
    word = F.upper(F.lit("computer"))
    assert one(spark, grams.char_grams(word, 2)) == BIGRAMS
    assert one(spark, grams.char_grams(word, 3)) == TRIGRAMS


def test_padding_and_lengths(spark):
    for n in range(1, 6):
        for pad, extra in (("full", n - 1), ("single", 3 - n if n > 1 else 0), ("none", 1 - n)):
            assert len(one(spark, grams.char_grams(F.lit("word"), n, pad))) == max(0, 4 + extra)
    assert one(spark, grams.char_grams(F.lit(""), 3)) == []


def test_worked_dice(spark):
    c = one(spark, sets.dice_counts(F.lit("computer"), F.lit("computation")))
    assert (c.n_a, c.n_b, c.common) == (9, 12, 6)
    assert abs(one(spark, sets.dice(F.lit("computer"), F.lit("computation"))) - 12 / 21) < 1e-12
    assert abs(one(spark, sets.dice(F.lit("computer"), F.lit("computation"), 3)) - 12 / 23) < 1e-12
    assert one(spark, sets.dice(F.lit(""), F.lit(""))) == 0 and one(spark, sets.dice(F.lit("a"), F.lit("a"))) == 1


def test_marks_stay_in_words(spark):
    text = F.lit("हिन्दी भाषा, x1y")
    assert one(spark, tokens(text)) == ["हिन्दी", "भाषा", "x", "y"]
    word = F.lit("हिन्दी")
    assert len(one(spark, grams.char_grams(word, 1, unit="grapheme"))) < len(one(spark, grams.char_grams(word, 1)))


def test_word_grams(spark):
    words = F.array(*map(F.lit, "a b c".split()))
    assert one(spark, grams.word_grams(words, 2)) == ["a b", "b c"]
    assert one(spark, grams.word_grams(words, 2, bos=1, eos=True)) == ["<s> a", "a b", "b c", "c </s>"]
    assert one(spark, grams.word_grams(words, 4)) == []
    assert one(spark, grams.text_grams(F.lit(" ab  c "), 2)) == ["ab", "b ", " c"]


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    row = spark.sql("SELECT char_grams('ab', 2) AS g, dice('computer', 'computation', 2) AS d, shape_code('Bag') AS s").first()
    assert row.g == ["*a", "ab", "b*"] and abs(row.d - 12 / 21) < 1e-12 and row.s == "AxD"
    assert spark.sql("SELECT count(*) AS n FROM ngrams('a b c', 2)").first().n == 5

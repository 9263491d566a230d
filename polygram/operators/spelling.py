"""Correction of words against a lexicon, and a maker of errors to test it with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import let
from ..sources.io import Scratch
from . import editblocks, gramblocks

LETTERS = "abcdefghijklmnopqrstuvwxyz"
MODULUS = 1_000_003


def draw(number: Column, salt: int) -> Column:
    """A portable draw in [0, MODULUS) from an integer: the same in every engine."""
    def step(a: int, b: int):
        return lambda x: F.pmod((x * a + b) * (x % 1009 + 1), F.lit(MODULUS))

    x = F.pmod(number, F.lit(MODULUS)).cast("long")
    for a, b in ((48271, 11 + salt), (16807, 7919), (69621, 104729)):
        x = let(x, step(a, b))
    return x


def drawn_error(word: Column, number: Column) -> Column:
    """STRUCT<made, chance>: `word` with one error, a substitution, deletion, insertion or transposition at a drawn place, and a
    draw from 0 to 99 for whether it has the error; a word of one letter has 100."""
    n = F.length(word)

    def changed(d: Column) -> Column:
        at = (d[0] % F.greatest(n, F.lit(1)) + 1).cast("int")
        letter, kind = F.substring(F.lit(LETTERS), (d[1] % 26 + 1).cast("int"), F.lit(1)), d[2] % 4
        head, tail = F.substring(word, F.lit(1), at - 1), F.substring(word, at + 1, n)
        own, second = F.substring(word, at, F.lit(1)), F.substring(word, at + 1, F.lit(1))
        made = F.when(kind == 0, F.concat(head, letter, tail)).when(kind == 1, F.concat(head, tail)).when(kind == 2, F.concat(head, letter, own, tail)).otherwise(F.concat(head, second, own, F.substring(word, at + 2, n)))
        return F.struct(made.alias("made"), F.when(n > 1, d[3] % 100).otherwise(F.lit(100)).cast("int").alias("chance"))

    return let(F.array(*(draw(number, i) for i in range(1, 5))), changed)


def corrupt_word(word: Column, number: Column, percent: int = 100) -> Column:
    """`word` with one error, where the draw says so."""
    return let(drawn_error(word, number), lambda e: F.when(e["chance"] < percent, e["made"]).otherwise(word))


def draw_errors(words: Column, doc_id: Column) -> Column:
    """ARRAY<STRUCT<word, error>>: what `corrupt_text` chooses from, for any rate."""
    return F.transform(words, lambda w, i: F.struct(w.alias("word"), drawn_error(w, doc_id * 7919 + i * 31).alias("error")))


def with_errors(drawn: Column, percent: int) -> Column:
    """The words of a text with the errors that a rate has, joined by blanks."""
    return F.array_join(F.transform(drawn, lambda x: F.when(x["error"]["chance"] < percent, x["error"]["made"]).otherwise(x["word"])), " ")


def corrupt_text(words: Column, doc_id: Column, percent: int) -> Column:
    """The words of a text, each corrupted or not by its place, joined by blanks."""
    return F.array_join(F.transform(words, lambda w, i: corrupt_word(w, doc_id * 7919 + i * 31, percent)), " ")


def correct(words: DataFrame, lexicon: DataFrame, order: int = 3, top: int = 5, by: tuple[str, ...] = (), steps: tuple[tuple[int, int], ...] = ((4, 5), (7, 10), (3, 5), (1, 2), (2, 5), (3, 10))) -> DataFrame:
    """(word, rank, candidate, dice): the best lexicon words (term, cnt) by Dice on unique padded grams, then count, then name.

    Chunks of words meet the whole lexicon as bit matrices (`gramblocks.py`), in falling thresholds: a word with `top` candidates
    at or above one is done with a block, as all others are below it. A word that shares no gram keeps a row of null.
    Columns `by`, in both tables and then in the result, keep the words of each language among its own lexicon.
    """
    word, scratch = [*by, "word"], Scratch(words.sparkSession, "correct")
    asked = scratch.table(words.select(*word).distinct())
    ranked = gramblocks.best_cells(asked, scratch.table(lexicon.select(*by, "term", "cnt")), order, "full", top, by, steps)
    ranked = ranked.withColumnRenamed("term", "candidate")
    return scratch.result(asked.join(ranked, word, "left").select(*word, F.coalesce("rank", F.lit(1)).alias("rank"), "candidate", "dice"))


def correct_edit(words: DataFrame, lexicon: DataFrame, distance: int = 2, by: tuple[str, ...] = ()) -> DataFrame:
    """(word, candidate, edits): the baseline by edit distance, least first, then count, then name; `by` as in `correct`.

    Chunks of words meet the whole lexicon, and only words that are alike after some deletions are compared (`editblocks.py`).
    """
    word, scratch = [*by, "word"], Scratch(words.sparkSession, "correct-edit")
    asked = scratch.table(words.select(*word).distinct())
    best = editblocks.nearest_cells(asked, scratch.table(lexicon.select(*by, "term", "cnt")), distance, by)
    return scratch.result(asked.join(best, word, "left").select(*word, "candidate", "edits"))


def rerank(candidates: DataFrame, scores: DataFrame, weight: float = 1.0) -> DataFrame:
    """Candidates (word, candidate, dice) in a new order by dice plus weight times a prior (candidate, prior)."""
    scored = candidates.join(scores, "candidate", "left").withColumn("score", F.col("dice") + weight * F.coalesce("prior", F.lit(0.0)))
    return scored.withColumn("rank", F.row_number().over(Window.partitionBy("word").orderBy(F.desc("score"), "candidate"))).select("word", "rank", "candidate", "score")

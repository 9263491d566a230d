"""Character grams, word grams and their sets."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PAD_CHAR = "*"


def let(value: Column, body) -> Column:
    """`body(value)` with `value` computed once: inside a lambda an expression would be computed for every element."""
    return F.transform(F.array(value), body)[0]


def _slices(units: Column, n: Column, take) -> Column:
    """`take(i)` for i = 1..n; empty where n < 1, for sequence() would run backwards."""
    return F.when(n >= 1, F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), take)).otherwise(F.array().cast("array<string>"))


def pad_width(order: int, pad: str) -> int:
    if pad not in ("full", "single", "none"):
        raise ValueError(f"unknown padding {pad!r}")
    return 0 if order == 1 or pad == "none" else order - 1 if pad == "full" else 1


def char_grams(word: Column, order: int, pad: str = "full", pad_char: str = PAD_CHAR, unit: str = "codepoint") -> Column:
    """Padded character grams of one order in reading order; `unit` may be whole grapheme clusters."""
    width = pad_width(order, pad)
    side = pad_char * width
    if unit == "grapheme":
        letters = F.regexp_extract_all(word, F.lit(r"\X"), F.lit(0))
        padded = F.concat(F.array_repeat(F.lit(pad_char), width), letters, F.array_repeat(F.lit(pad_char), width))
        n = F.when(F.size(letters) > 0, F.size(letters) + 2 * width - order + 1).otherwise(F.lit(0))
        return let(padded, lambda p: _slices(p, n, lambda i: F.array_join(F.slice(p, i, F.lit(order)), "")))
    if unit != "codepoint":
        raise ValueError(f"unknown unit {unit!r}")
    padded = F.concat(F.lit(side), word, F.lit(side)) if width else word
    n = F.when(F.length(word) > 0, F.length(word) + 2 * width - order + 1).otherwise(F.lit(0))
    return let(padded, lambda p: _slices(p, n, lambda i: F.substring(p, i, F.lit(order))))


def char_grams_upto(word: Column, orders=range(1, 6), pad: str = "full") -> Column:
    """ARRAY<STRUCT<ord, gram>> of several orders together."""
    return F.flatten(F.array(*(with_order(char_grams(word, n, pad), n) for n in orders)))


def with_order(grams: Column, n: int) -> Column:
    return F.transform(grams, lambda g: F.struct(F.lit(n).alias("ord"), g.alias("gram")))


def text_grams(col: Column, order: int) -> Column:
    """Raw grams over a whole text with runs of blanks as one, across word borders."""
    squeezed = F.trim(F.regexp_replace(F.coalesce(col, F.lit("")), r"\s+", " "))
    return let(squeezed, lambda text: _slices(text, F.length(text) - order + 1, lambda i: F.substring(text, i, F.lit(order))))


def word_grams(words: Column, order: int, sep: str = " ", bos: int = 0, eos: bool = False) -> Column:
    """Word grams of an ARRAY, with `bos` begin markers and an end marker on request."""
    if bos or eos:
        words = F.concat(F.array_repeat(F.lit("<s>"), bos), words, F.array(F.lit("</s>")) if eos else F.array().cast("array<string>"))
    return let(words, lambda ws: _slices(ws, F.size(ws) - order + 1, lambda i: F.array_join(F.slice(ws, i, F.lit(order)), sep)))


def gram_set(grams: Column) -> Column:
    return F.array_distinct(grams)

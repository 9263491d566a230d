"""Folding and tokens."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Everything but letters and marks parts words, so combining vowel signs stay inside.
WORD_BREAK = r"[^\p{L}\p{M}]+"


def fold_text(col: Column, fold: str = "lower") -> Column:
    if fold == "lower":
        return F.lower(col)
    if fold == "upper":
        return F.upper(col)
    if fold == "none":
        return col
    raise ValueError(f"unknown fold {fold!r}")


def normalise_nfc(col: Column) -> Column:
    """Canonical composition; Spark has no built-in, so it runs in Arrow batches and only on request."""
    import pandas as pd

    @F.pandas_udf("string")
    def nfc(s: pd.Series) -> pd.Series:
        return s.str.normalize("NFC")

    return nfc(col)


def tokens(col: Column, fold: str = "lower", pattern: str = WORD_BREAK) -> Column:
    """ARRAY of the words of a text; empty for null."""
    return F.filter(F.split(fold_text(F.coalesce(col, F.lit("")), fold), pattern), lambda w: w != "")


def squeezed(col: Column) -> Column:
    """Folded letters with single blanks between words: the form in which texts and items are compared."""
    return F.array_join(tokens(col), " ")


def html_text(col: Column) -> Column:
    """Text of a page without scripts, styles, comments and tags; the usual entities decoded."""
    out = F.regexp_replace(F.coalesce(col, F.lit("")), r"(?is)<script\b.*?</script>|<style\b.*?</style>|<!--.*?-->|<[^>]*>", " ")
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(char))
    return out


def html_lang(col: Column) -> Column:
    return F.regexp_extract(col, r'<html[^>]*\blang="([^"]*)"', 1)

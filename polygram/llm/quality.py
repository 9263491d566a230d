"""Quality rules: a table of thresholds compiled into one projection of built-in functions.

A measure is a Column over the text; a rule bounds one measure or ratio of two. All measures of a text come from its
words, its lines and its characters, so the whole table is one projection without shuffle or user function.

Defined results: null text is a text without words (base_failed, not kept); lines and windows are those of the
whole text, however long; rows that repeat and an empty table need no care; columns of the input whose name a
measure has are replaced by it.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SEPARATORS, let, table

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: Common words of the corpus languages (fixed values).
STOP_WORDS = (
    "the of and to in a is that for it with as was on be by this are from or an at not have he you they his her we "
    "der die das und in den von zu mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach "
    "le la les de des et un une du en à que qui dans pour par sur pas au plus ne se est avec ce il sont "
    "el los las y del que una por con para su se al lo como más pero sus no o este ha si"
).split()


class Rule(NamedTuple):
    """A text passes when low <= measure / per <= high; per None is 1."""

    name: str
    measure: str
    per: str | None
    low: float | None
    high: float | None


#: The thresholds of production runs.
RULES = (
    Rule("length", "n_words", None, 50, None),
    Rule("word_length", "word_chars", "n_words", 2.0, 15.0),
    Rule("symbols", "n_symbols", "n_words", None, 0.3),
    Rule("shouted_words", "n_upper_words", "n_words", None, 0.6),
    Rule("stop_words", "n_stop_words", "n_words", 0.02, None),
    Rule("repeated_lines", "n_dup_lines", "n_lines", None, 0.5),
    Rule("repeated_words", "n_repeat_words", "n_words", None, 0.5),
)


def _total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0), lambda a, x: a + x)


def repeated_window_words(words: Column, width: int = 3) -> Column:
    """How many words lie in a window of `width` words that the text has twice or more; `words` must be a lambda variable."""

    def covered(at: Column) -> Column:
        return _total(F.transform(at, lambda p, k: F.least(F.lit(width), F.coalesce(F.get(at, k + 1) - p, F.lit(width)))))

    def repeats(keyed: Column) -> Column:
        twice = F.filter(keyed, lambda x, k: F.coalesce(F.get(keyed, k - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(keyed, k + 1)["h"] == x["h"], F.lit(False)))
        return let(F.sort_array(F.transform(twice, lambda x: x["at"])), covered)

    def of(hashes: Column) -> Column:
        keyed = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("at"))))
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(let(keyed, repeats))

    starts = F.sequence(F.lit(0), F.size(words) - width)
    hashes = F.transform(starts, lambda i: F.xxhash64(*(F.get(words, i + j) for j in range(width))))
    return F.when(F.size(words) < width, F.lit(0)).otherwise(let(hashes, of))


def measures(text: Column) -> Column:
    """STRUCT of the measures of a text."""
    text = F.coalesce(text, F.lit(""))
    trimmed = F.btrim(text, F.lit(SPACES))
    word_list = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SEPARATORS))
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(SPACES)) != "")

    def of_words(ws: Column) -> Column:
        # Symbols are no spaces, so the words joined have them all; translate() would look up each character.
        joined = F.array_join(ws, "")
        return F.struct(
            F.size(ws).cast("long").alias("n_words"),
            F.length(joined).cast("long").alias("word_chars"),
            F.regexp_count(joined, F.lit(f"[{SYMBOLS}]")).cast("long").alias("n_symbols"),
            repeated_window_words(ws).cast("long").alias("n_repeat_words"),
            F.size(F.filter(ws, lambda w: F.lower(w).isin(*STOP_WORDS))).cast("long").alias("n_stop_words"),
            F.size(F.filter(ws, lambda w: (F.upper(w) == w) & (F.lower(w) != w) & (F.length(w) > 1))).cast("long").alias("n_upper_words"),
        )

    def of_lines(ls: Column) -> Column:
        return F.struct(F.size(ls).cast("long").alias("n_lines"), (F.size(ls) - F.size(F.array_distinct(ls))).cast("long").alias("n_dup_lines"))

    return F.struct(
        let(word_list, of_words).alias("w"),
        let(lines, of_lines).alias("l"),
    )


NAMES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_stop_words", "n_upper_words")


def passes(rule: Rule, m: Column) -> Column:
    """True when measures `m` pass; a ratio to nothing passes."""
    value = m[rule.measure] if rule.per is None else m[rule.measure] / F.nullif(m[rule.per], F.lit(0))
    held = F.lit(True)
    if rule.low is not None:
        held = held & F.coalesce(value >= F.lit(float(rule.low)), F.lit(True))
    if rule.high is not None:
        held = held & F.coalesce(value <= F.lit(float(rule.high)), F.lit(True))
    return held


def verdict(text: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """STRUCT of the measures, base_failed, failed_rules and kept. It's one expression, so a filter on it costs it once."""

    def flat(m: Column) -> Column:
        return F.struct(*(m["l" if n in ("n_lines", "n_dup_lines") else "w"][n].alias(n) for n in NAMES))

    def judged(m: Column) -> Column:
        failed = F.array_compact(F.array(*(F.when(~passes(r, m), F.lit(r.name)) for r in rules))) if rules else F.array().cast("array<string>")
        base = (m["n_words"] < 50) | (100 * m["n_repeat_words"] > 50 * m["n_words"])
        return let(F.struct(base.alias("base"), failed.alias("failed")), lambda v: F.struct(*(m[n].alias(n) for n in NAMES), v["base"].alias("base_failed"), v["failed"].alias("failed_rules"), (~v["base"] & (F.size(v["failed"]) == 0)).alias("kept")))

    return let(let(measures(text), flat), judged)


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """`docs` with the measures, base_failed, failed_rules (names) and kept."""
    own = {*NAMES, "base_failed", "failed_rules", "kept"}
    rest = [F.col(f"`{c}`") for c in docs.columns if c not in own]
    return docs.select(*rest, verdict(F.col(text_col), rules).alias("_verdict")).select(*rest, "_verdict.*")


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """The rows of `docs` that pass, with their columns."""
    return docs.where(verdict(F.col(text_col), rules)["kept"])


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def _sql_bound(rule: Rule) -> str:
    value = rule.measure if rule.per is None else f"{rule.measure} / nullif({rule.per}, 0)::DOUBLE"
    parts = [f"coalesce({value} >= {rule.low}, true)"] * (rule.low is not None) + [f"coalesce({value} <= {rule.high}, true)"] * (rule.high is not None)
    return " AND ".join(parts)


def measured_sql(columns: str = "doc_id") -> str:
    """DuckDB SQL for the measures of `documents`, from lists of words, windows and lines."""
    stop = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))
    return f"""
    WITH split AS (
      SELECT {columns}, coalesce(text, '') AS body,
        list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> '') AS ws,
        list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls
      FROM documents),
    windowed AS (
      SELECT *, list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) AS gs FROM split),
    grams AS (SELECT {columns}, unnest(gs) AS g, generate_subscripts(gs, 1) AS pos FROM windowed),
    twice AS (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS n FROM grams),
    covered AS (
      SELECT doc_id, count(DISTINCT pos + k) AS n_repeat_words FROM twice, range(0, 3) AS r(k) WHERE n > 1 GROUP BY doc_id),
    measured AS (
      SELECT s.*, len(ws) AS n_words, coalesce(n_repeat_words, 0) AS n_repeat_words,
        length(regexp_replace(body, '[\\x20\\x09-\\x0D]', '', 'g')) AS word_chars,
        length(body) - length(regexp_replace(body, '[#*$%&|<>]', '', 'g')) AS n_symbols,
        len(ls) AS n_lines, len(ls) - len(list_distinct(ls)) AS n_dup_lines,
        len(list_filter(ws, lambda w: lower(w) IN ({stop}))) AS n_stop_words,
        len(list_filter(ws, lambda w: upper(w) = w AND lower(w) <> w AND length(w) > 1)) AS n_upper_words
      FROM split s LEFT JOIN covered c ON s.doc_id = c.doc_id),
    judged AS (
      SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
        {' AND '.join(_sql_bound(r) for r in RULES)} AS passed FROM measured)
    """


ORACLE_SQL = measured_sql() + """
    SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
      n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND passed AS kept FROM judged
"""

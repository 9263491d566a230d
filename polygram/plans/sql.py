"""DuckDB SQL parts. They follow the definitions, token by token and pair by pair, not the plans of the operators."""

from __future__ import annotations

from ..operators.codestream import SHAPE_CODES, SHAPE_LETTERS
from ..operators.spelling import LETTERS, MODULUS

ALL_TEXT = "SELECT doc_id, text, lang, source FROM documents"


def tokens(text: str) -> str:
    return f"list_filter(string_split_regex(lower(coalesce({text}, '')), '[^\\p{{L}}\\p{{M}}]+'), lambda w: w <> '')"


def char_grams(word: str, order: int, pad: bool = True) -> str:
    side = f"repeat('*', {order - 1})" if pad else "''"
    n = f"length({word}) + {order}" if pad else f"greatest(length({word}) - {order} + 2, 1)"
    return f"list_transform(range(1, {n}), lambda i: substr({side} || {word} || {side}, i, {order}))"


def counted(name: str, source: str, key: str, text: str = "text", pad: bool = True) -> str:
    """CTE `name` (key, gram, ord, cnt) of character grams of orders 1 to 5, each token taken apart."""
    width = "ord - 1" if pad else "0"
    n = "length(w) + o.n" if pad else "greatest(length(w) - o.n + 2, 1)"
    return f"""
    {name}_t AS (SELECT {key} AS key, unnest({tokens(text)}) AS w FROM {source} WHERE {key} IS NOT NULL),
    {name}_g AS (SELECT key, o.n AS ord, w, unnest(range(1, {n})) AS i FROM {name}_t, range(1, 6) AS o(n)),
    {name} AS (SELECT key, substr(repeat('*', ({width})::INT) || w || repeat('*', ({width})::INT), i::INT, ord::INT) AS gram, ord, count(*) AS cnt FROM {name}_g GROUP BY ALL)"""


def wordgrams(name: str, source: str, key: str, orders: str = "1, 4", text: str = "text") -> str:
    return f"""
    {name}_t AS (SELECT {key} AS key, {tokens(text)} AS ws FROM {source}),
    {name}_g AS (SELECT key, o.n AS ord, ws, unnest(range(1, greatest(len(ws) - o.n + 2, 1))) AS i FROM {name}_t, range({orders}) AS o(n)),
    {name} AS (SELECT key, array_to_string(ws[i : i + ord - 1], ' ') AS gram, ord, count(*) AS cnt FROM {name}_g GROUP BY ALL)"""


def ranked(name: str, counts: str, k: int | None = None) -> str:
    cut = f" QUALIFY rnk <= {k}" if k else ""
    return f"{name} AS (SELECT *, row_number() OVER (PARTITION BY key ORDER BY cnt DESC, gram) AS rnk FROM {counts}{cut})"


def profile(name: str, source: str, key: str, k: int | None = None, text: str = "text", pad: bool = True) -> str:
    return f"{counted(name + '_c', source, key, text, pad)}, {ranked(name, name + '_c', k)}"


def word_profile(name: str, source: str, key: str, k: int | None = None, text: str = "text") -> str:
    return f"{wordgrams(name + '_c', source, key, text=text)}, {ranked(name, name + '_c', k)}"


def out_of_place(name: str, docs: str, refs: str) -> str:
    """CTE `name` (doc_id, ref, dist, size, norm): every gram of the document against every reference, misses included."""
    return f"""
    {name}_p AS (SELECT key AS ref, count(*) AS penalty FROM {refs} GROUP BY key),
    {name} AS (
      SELECT d.key AS doc_id, p.ref, sum(coalesce(abs(d.rnk - r.rnk), p.penalty))::BIGINT AS dist, count(*) AS size,
        sum(coalesce(abs(d.rnk - r.rnk), p.penalty)) / (count(*) * any_value(p.penalty))::DOUBLE AS norm
      FROM {docs} d CROSS JOIN {name}_p p LEFT JOIN {refs} r ON r.key = p.ref AND r.gram = d.gram GROUP BY d.key, p.ref)"""


def nearest(name: str, distances: str, value: str = "dist") -> str:
    return f"""
    {name}_o AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY {value}, ref) AS place, lead({value}) OVER (PARTITION BY doc_id ORDER BY {value}, ref) AS second FROM {distances}),
    {name} AS (SELECT doc_id, ref AS label, dist, norm, second, (second - dist) / nullif(dist, 0)::DOUBLE AS margin FROM {name}_o WHERE place = 1)"""


SPLIT = """
    split AS (SELECT *, min(doc_id) OVER (PARTITION BY coalesce(text, '')) % 5 = 0 AS is_test FROM documents),
    train AS (SELECT * FROM split WHERE NOT is_test), test AS (SELECT * FROM split WHERE is_test)"""


def draw(number: str, salt: int) -> str:
    x = f"((({number}) % {MODULUS} + {MODULUS}) % {MODULUS})"
    for a, b in ((48271, 11 + salt), (16807, 7919), (69621, 104729)):
        x = f"((({x} * {a} + {b}) * ({x} % 1009 + 1)) % {MODULUS})"
    return x


def corrupt_word(word: str, number: str, percent: int = 100) -> str:
    at = f"({draw(number, 1)} % greatest(length({word}), 1) + 1)"
    letter = f"substr('{LETTERS}', ({draw(number, 2)} % 26 + 1)::INT, 1)"
    head, own, tail = f"substr({word}, 1, ({at} - 1)::INT)", f"substr({word}, {at}::INT, 1)", f"substr({word}, ({at} + 1)::INT)"
    return f"""CASE WHEN length({word}) > 1 AND {draw(number, 4)} % 100 < {percent} THEN CASE {draw(number, 3)} % 4
      WHEN 0 THEN {head} || {letter} || {tail} WHEN 1 THEN {head} || {tail} WHEN 2 THEN {head} || {letter} || {own} || {tail}
      ELSE {head} || substr({tail}, 1, 1) || {own} || substr({tail}, 2) END ELSE {word} END"""


def shape(text: str) -> str:
    return f"translate(lower({text}), '{SHAPE_LETTERS}', '{SHAPE_CODES}')"


def html_text(html: str) -> str:
    out = f"regexp_replace(coalesce({html}, ''), '<script\\b.*?</script>|<style\\b.*?</style>|<!--.*?-->|<[^>]*>', ' ', 'gis')"
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        out = f"replace({out}, '{name}', '{char}')"
    return out

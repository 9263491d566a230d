"""SQL names for the column functions, a grouped aggregate and a table function, for users of spark.sql."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

#: Body of each SQL function over built-in functions only, so plans keep their whole-stage code.
SQL_BODIES = {
    "char_grams": (
        "word STRING, n INT",
        "ARRAY<STRING>",
        "CASE WHEN length(word) > 0 THEN transform(sequence(1, length(word) + n - 1), i -> substring(concat(repeat('*', n - 1), word, repeat('*', n - 1)), i, n)) ELSE array() END",
    ),
    "dice": (
        "a STRING, b STRING, n INT",
        "DOUBLE",
        "coalesce(2.0D * size(array_intersect(array_distinct(char_grams(a, n)), array_distinct(char_grams(b, n)))) / nullif(size(array_distinct(char_grams(a, n))) + size(array_distinct(char_grams(b, n))), 0), 0.0D)",
    ),
    "shape_code": ("s STRING", "STRING", "translate(lower(s), 'bdfhkltßgjpqyçacemnorsuvwxziéèêëáàâäíìîïóòôöúùûüñ', 'AAAAAAAADDDDDDxxxxxxxxxxxxxiiiiiiiiiiiiiiiiiiiiiii')"),
}


def register(spark: SparkSession) -> list[str]:
    """Registers temporary SQL functions, `rank_overlap` (grouped pandas aggregate) and the table function `ngrams`."""
    for name, (args, kind, body) in SQL_BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")

    @F.pandas_udf("double")
    def rank_overlap(a: pd.Series, b: pd.Series) -> float:
        """Mean share of common items in the first 1, 2, ... places of two rankings of the rows."""
        x, y = a.rank(method="first").astype(int), b.rank(method="first").astype(int)
        n = len(x)
        return float(sum(((x <= d) & (y <= d)).sum() / d for d in range(1, n + 1)) / n) if n else 0.0

    @udtf(returnType="n: int, gram: string")
    class NGrams:
        """Word grams of orders 1..n of a text."""

        def eval(self, text: str, n: int):
            words = (text or "").split()
            for order in range(1, n + 1):
                for i in range(len(words) - order + 1):
                    yield order, " ".join(words[i : i + order])

    spark.udf.register("rank_overlap", rank_overlap)
    spark.udtf.register("ngrams", NGrams)
    return [*SQL_BODIES, "rank_overlap", "ngrams"]

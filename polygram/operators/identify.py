"""Nearest reference profile with rejection: language identification and categorization."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.io import materialised
from . import textgrams
from .distance import out_of_place, reference_sizes
from .profiles import ORDERS, build_profile

UNDETERMINED = "undetermined"
#: Rows of reference profiles that are held by every task at most; larger ones are joined.
HELD_ROWS = 200_000


def duplicate_groups(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, grp): the smallest id of equal texts, so that copies never fall on both sides of a split."""
    keyed = docs.select(doc, F.sha2(F.coalesce(F.col(text), F.lit("")), 256).alias("h"))
    return keyed.join(keyed.groupBy("h").agg(F.min(doc).alias("grp")), "h").select(doc, "grp")


def split_documents(docs: DataFrame, parts: int = 5) -> DataFrame:
    """`docs` with grp and is_test (a fifth of the groups)."""
    return docs.join(duplicate_groups(docs), "doc_id").withColumn("is_test", F.col("grp") % parts == 0)


def document_profiles(docs: DataFrame, text: str = "text", orders=ORDERS, k: int | None = None, pad: str = "full", kind: str = "char") -> DataFrame:
    """Profiles by document. Texts are dealt by doc_id once; every later grouping and ranking starts with doc_id and stays there."""
    return build_profile(docs.select("doc_id", text).repartition("doc_id"), "doc_id", text, orders, k, pad, "lexical", kind, small=True)


def nearest_reference(distances: DataFrame, value: str = "dist") -> DataFrame:
    """(doc_id, label, dist, norm, second, margin) from rows (doc_id, ref, dist, norm): references are few, so a document's
    rows are gathered and sorted; ties go to the smallest name, and a document without a hit anywhere is a tie of all."""
    rows = F.array_sort(F.collect_list(F.struct(F.col(value).alias("v"), F.col("ref").alias("ref"), F.col("norm").alias("norm"), F.col("size").alias("size"))))
    found = distances.groupBy("doc_id").agg(rows.alias("r"))
    if "hits" in distances.columns:
        by_name = F.array_sort(F.collect_list(F.struct("ref", F.col(value).alias("v"), "norm", "size")))
        named = F.transform(by_name, lambda x: F.struct(x["v"].alias("v"), x["ref"].alias("ref"), x["norm"].alias("norm"), x["size"].alias("size")))
        found = distances.groupBy("doc_id").agg(F.when(F.max("hits") > 0, rows).otherwise(named).alias("r"))
    best, second = F.get("r", F.lit(0)), F.get("r", F.lit(1))["v"]
    margin = (second - best["v"]) / F.nullif(best["v"].cast("double"), F.lit(0.0))
    return found.select("doc_id", F.when(best["size"] > 0, best["ref"]).otherwise(F.lit(UNDETERMINED)).alias("label"), best["v"].alias("dist"), best["norm"].alias("norm"), second.alias("second"), margin.alias("margin"))


def reject(nearest: DataFrame, threshold: float, on: str = "norm") -> DataFrame:
    """Undetermined where the value is strictly above the threshold ('raw', 'norm') or the margin strictly below it."""
    value = {"raw": F.col("dist"), "norm": F.col("norm"), "margin": F.col("margin")}[on]
    out = value < threshold if on == "margin" else value > threshold
    return nearest.withColumn("label", F.when(F.coalesce(out, F.lit(False)), F.lit(UNDETERMINED)).otherwise(F.col("label")))


def reference_penalty(penalties: dict[str, int]) -> Column:
    """The penalty of column `ref`."""
    return F.coalesce(*(F.when(F.col("ref") == r, F.lit(p)) for r, p in sorted(penalties.items())), F.lit(None).cast("long"))


def identify(docs: DataFrame, refs: DataFrame, text: str = "text", k: int | None = None, threshold: float | None = None, on: str = "norm", kind: str = "char", penalty: str | int = "profile_size", pad: str = "full") -> DataFrame:
    """A row for every document of `docs` (doc_id, text): texts without a gram are undetermined.

    Against references of a bounded size, character profiles are made, ranked and compared where their text is (`textgrams.py`).
    """
    refs = materialised(refs.select("key", "gram", "rnk"), "references")
    if kind == "char" and refs.count() <= HELD_ROWS:
        penalties = {r.ref: r.penalty for r in reference_sizes(refs, penalty).collect()}
        held = [(r.key, r.gram, r.rnk) for r in refs.collect()]
        far = textgrams.distances(docs, held, penalties, tuple(ORDERS), k, pad, text)
        norm = F.col("dist") / F.nullif((F.col("size") * reference_penalty(penalties)).cast("double"), F.lit(0.0))
        found = nearest_reference(far.withColumn("norm", norm))
        return found if threshold is None else reject(found, threshold, on)
    profiles = document_profiles(docs, text, k=k, kind=kind, pad=pad)
    found = nearest_reference(out_of_place(profiles, refs, penalty))
    if threshold is not None:
        found = reject(found, threshold, on)
    every = docs.select("doc_id").distinct().join(found, "doc_id", "left")
    return every.withColumn("label", F.coalesce("label", F.lit(UNDETERMINED)))


def identify_both(docs: DataFrame, char_refs: DataFrame, word_refs: DataFrame, k: int | None = None, alpha: float = 0.5) -> DataFrame:
    """By the weighted sum of normalised distances of character and word profiles; a missing side counts 1."""
    c = out_of_place(document_profiles(docs, k=k), char_refs).select("doc_id", "ref", "size", F.col("norm").alias("c"))
    w = out_of_place(document_profiles(docs, k=k, kind="word"), word_refs).select("doc_id", "ref", F.col("norm").alias("w"))
    both = c.join(w, ["doc_id", "ref"], "full")
    norm = F.round(alpha * F.coalesce("c", F.lit(1.0)) + (1 - alpha) * F.coalesce("w", F.lit(1.0)), 9)
    return nearest_reference(both.select("doc_id", "ref", F.coalesce("size", F.lit(1)).alias("size"), norm.alias("norm"), norm.alias("dist")))


def sample_table(distances: DataFrame, refs: list[str]) -> DataFrame:
    """A column of distances for each reference, and the conclusion."""
    wide = distances.groupBy("doc_id").pivot("ref", refs).agg(F.first("dist"))
    return wide.join(nearest_reference(distances).select("doc_id", F.col("label").alias("conclusion")), "doc_id")

import pytest

from polygram.operators import codestream
from polygram.plans import catalog

from .oracle import compare


@pytest.mark.parametrize("limits", [(4_000_000, 1024), (4_000_000, 3), (0, 1024)])
def test_shape_similarity_equals_sql(spark, small_dir, limits, monkeypatch):
    """By held codes, as a matrix and one by one, and by joins where they can't be held."""
    monkeypatch.setattr(codestream, "HELD_CODES", limits[0])
    monkeypatch.setattr(codestream, "FULL_CODES", limits[1])
    compare(spark, catalog.QUERIES["shape_similarity"], catalog.ORACLE_SQL["shape_similarity"], small_dir)


def test_pairs_stay_in_their_task(spark, small_dir):
    """Pairs of the query set and all texts are no rows: each task has k of each query at most."""
    docs = spark.read.parquet(f"{small_dir}/documents.parquet").repartition(1)
    assert codestream.nearest_shapes(docs, docs.doc_id % 100 == 0, 2).groupBy("a").count().where("count > 2 * 4").count() == 0

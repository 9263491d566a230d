import pytest

from polygram.plans import catalog

from .oracle import compare

QUICK = [
    "profile_lang_top300", "profile_lang_whole", "profile_ties", "profile_merge", "identify_heldout", "identify_threshold", "lang_matrix", "lang_tree", "char_bigrams", "stem_prefix", "lm_next_word", "wordgram_features", "lm_counts", "lm_backoff_weights",
    "lm_priority_sums", "search_word", "substring_search", "vec_topk", "code_similarity", "events_asof", "events_interval", "ev_session", "ev_sliding", "stats_cube", "oov_words",
]


def test_catalog():
    assert set(catalog.ORACLE_SQL) <= set(catalog.QUERIES)


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, small_dir, name):
    compare(spark, catalog.QUERIES[name], catalog.ORACLE_SQL[name], small_dir)

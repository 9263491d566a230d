"""Registered queries of this subpackage and their SQL."""

from __future__ import annotations

from . import mixing, quality, warc
from .html_text import op10_site_style_tree
from .lmscore import op1_lm_scores
from .media import op9_media_columns
from .mixing import op5_mix_sources
from .neardup import op2_minhash_groups
from .packing import op4_harmonic_packing
from .quality import op7_quality_rules
from .tokenfile import op3_token_files
from .urls import op8_url_filter
from .warc import op6_warc_index

QUERIES = {
    "op1_lm_scores": op1_lm_scores,
    "op2_minhash_groups": op2_minhash_groups,
    "op3_token_files": op3_token_files,
    "op4_harmonic_packing": op4_harmonic_packing,
    "op5_mix_sources": op5_mix_sources,
    "op6_warc_index": op6_warc_index,
    "op7_quality_rules": op7_quality_rules,
    "op8_url_filter": op8_url_filter,
    "op9_media_columns": op9_media_columns,
    "op10_site_style_tree": op10_site_style_tree,
}
ORACLE_SQL = {
    "op5_mix_sources": mixing.ORACLE_SQL,
    "op6_warc_index": warc.ORACLE_SQL,
    "op7_quality_rules": quality.ORACLE_SQL,
}

"""Registered queries of the operators and their SQL."""
from .ann import op5_ivfpq_search
from .html import op4_tag_path_extract
from .language import op2_language_id
from .mixing import op9_pivotal_mixing
from .neardup import op10_lsh_forest
from .packing import op8_genetic_packing
from .pii import op3_pii_pseudonyms
from .quality import op6_llr_quality
from .sharding import op1_kd_shards
from .substrings import op7_suffix_dedup

QUERIES = {f.__name__: f for f in (
    op1_kd_shards, op2_language_id, op3_pii_pseudonyms, op4_tag_path_extract, op5_ivfpq_search, op6_llr_quality,
    op7_suffix_dedup, op8_genetic_packing, op9_pivotal_mixing, op10_lsh_forest)}

SQL: dict[str, str] = {}  # medians, trades, models and candidates are beyond SQL; each is tested by brute force

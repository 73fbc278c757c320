"""Queries of this subpackage and their SQL."""
from __future__ import annotations

from .exact_topk import OP3_SQL, op3_exact_top_k
from .graph_search import op10_nearest_neighbours
from .language_id import op2_language_id
from .mixing import op4_source_mixing, op4_sql
from .near_duplicates import OP8_SQL, op8_near_duplicates
from .packing import op6_best_fit_packing
from .quality import op1_quality_classifier
from .token_counts import op7_token_counts
from .toxicity import op9_toxicity
from .url_filters import op5_url_filters

QUERIES = {
    "op1_quality_classifier": op1_quality_classifier,
    "op2_language_id": op2_language_id,
    "op3_exact_top_k": op3_exact_top_k,
    "op4_source_mixing": op4_source_mixing,
    "op5_url_filters": op5_url_filters,
    "op6_best_fit_packing": op6_best_fit_packing,
    "op7_token_counts": op7_token_counts,
    "op8_near_duplicates": op8_near_duplicates,
    "op9_toxicity": op9_toxicity,
    "op10_nearest_neighbours": op10_nearest_neighbours,
}
SQL = {"op3_exact_top_k": OP3_SQL, "op4_source_mixing": op4_sql(), "op8_near_duplicates": OP8_SQL}

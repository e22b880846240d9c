"""Queries of this subpackage, by name, and their SQL where SQL can express them."""

from __future__ import annotations

from bagview.llm import topk_search
from bagview.llm.additive_quantisation import op8_additive_quantisation
from bagview.llm.bpe_automaton import op3_bpe_codec
from bagview.llm.lm_scoring import op1_lm_scoring
from bagview.llm.near_duplicates import op5_near_duplicates
from bagview.llm.packing import op6_packing
from bagview.llm.pii import op7_pii
from bagview.llm.token_counts import op10_token_counts
from bagview.llm.topk_search import op2_exact_topk
from bagview.llm.toxicity import op9_toxicity
from bagview.llm.url_filters import op4_url_filters

QUERIES = {
    "op1_lm_scoring": op1_lm_scoring,
    "op2_exact_topk": op2_exact_topk,
    "op3_bpe_codec": op3_bpe_codec,
    "op4_url_filters": op4_url_filters,
    "op5_near_duplicates": op5_near_duplicates,
    "op6_packing": op6_packing,
    "op7_pii": op7_pii,
    "op8_additive_quantisation": op8_additive_quantisation,
    "op9_toxicity": op9_toxicity,
    "op10_token_counts": op10_token_counts,
}
ORACLES: dict[str, str] = {"op2_exact_topk": topk_search.ORACLE}

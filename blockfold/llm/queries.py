"""The corpus operators' queries, and the SQL that states their results where SQL can."""

from __future__ import annotations

import importlib

from . import oracle

#: Module of each operator's query, in the order of the list.
_WHERE = {
    "op1_reply_tree_chat": "chat",
    "op2_hyperminhash_near_duplicates": "neardup",
    "op3_bit_sliced_top_k": "topk",
    "op4_token_length_histogram": "token_counts",
    "op5_quadratic_discriminant_quality": "quality",
    "op6_nearest_centroid_language": "langid",
    "op7_context_tree_weighting": "lm",
    "op8_hierarchical_packing": "packing",
    "op9_benchmark_decontamination": "decontam",
    "op10_nearest_url_differencing": "html",
}


def queries() -> dict:
    return {name: getattr(importlib.import_module(f"{__package__}.{module}"), name) for name, module in _WHERE.items()}


def oracle_sql() -> dict[str, str]:
    return dict(oracle.SQL)

"""The queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from importlib import import_module

#: (module, query, whether the module has its SQL)
OPERATORS = (
    ("quality_rules", "op1_quality_rules", True),
    ("chat_format", "op2_chat_format", True),
    ("warc_fixity", "op3_warc_fixity", True),
    ("suffix_dedup", "op4_suffix_dedup", False),
    ("url_filters", "op5_url_filters", True),
    ("source_mixing", "op6_source_mixing", False),
    ("toxicity", "op7_toxicity", False),
    ("vector_forest", "op8_vector_forest", False),
    ("jaccard_join", "op9_jaccard_join", True),
    ("best_fit_packing", "op10_best_fit_packing", False),
)


def queries() -> dict:
    return {query: getattr(import_module(f"{__package__}.{module}"), query) for module, query, _ in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return {query: import_module(f"{__package__}.{module}").SQL for module, query, has in OPERATORS if has}

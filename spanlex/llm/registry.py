"""The queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from .bpe import op10_bpe
from .decontaminate import op8_decontaminate
from .perplexity import op3_quality
from .pii import op2_pii
from .quality import op9_classifier
from .secrets import op1_secrets, op1_sql
from .simhash import op4_simhash
from .substrings import op7_substrings
from .token_counts import op6_token_counts
from .urls import op5_sql, op5_urls


def queries() -> dict:
    ops = (op1_secrets, op2_pii, op3_quality, op4_simhash, op5_urls, op6_token_counts, op7_substrings, op8_decontaminate, op9_classifier, op10_bpe)
    return {f.__name__: f for f in ops}


def oracle_sql() -> dict[str, str]:
    return {"op1_secrets": op1_sql(), "op5_urls": op5_sql()}

"""The queries of this subpackage and the SQL that says the same."""

from __future__ import annotations

from . import decontam, extract, lm, neardup, packing, pii, quality, substring, tokencount, toxicity

QUERIES = {
    "op1_near_duplicates": neardup.query,
    "op2_token_counts": tokencount.query,
    "op3_best_fit_packing": packing.query,
    "op4_language_model": lm.query,
    "op5_html_text": extract.query,
    "op6_personal_data": pii.query,
    "op7_toxicity": toxicity.query,
    "op8_repeated_passages": substring.query,
    "op9_quality_rules": quality.query,
    "op10_decontamination": decontam.query,
}
ORACLES = {
    "op1_near_duplicates": neardup.SQL,
    "op8_repeated_passages": substring.SQL,
    "op9_quality_rules": quality.SQL,
    "op10_decontamination": decontam.SQL,
}

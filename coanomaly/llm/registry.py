"""Queries and SQL of the training-data operators."""

from __future__ import annotations

from . import decontaminate, html_text, language_id, license_scan, ngram_join, packing, pii, repeats, top_k, toxicity

QUERIES = {
    "op1_ngram_join": ngram_join.op1_ngram_join,
    "op2_decontamination": decontaminate.op2_decontamination,
    "op3_language_id": language_id.op3_language_id,
    "op4_pii": pii.op4_pii,
    "op5_suffix_dedup": repeats.op5_suffix_dedup,
    "op6_toxicity": toxicity.op6_toxicity,
    "op7_packing": packing.op7_packing,
    "op8_license_scan": license_scan.op8_license_scan,
    "op9_html_text": html_text.op9_html_text,
    "op10_top_k": top_k.op10_top_k,
}
ORACLES = {
    "op1_ngram_join": ngram_join.oracle(),
    "op2_decontamination": decontaminate.oracle(),
    "op8_license_scan": license_scan.oracle(),
    "op10_top_k": top_k.oracle(),
}

"""The queries opN_* and their SQL, added to __spark_entry__.py where this subpackage is present."""

from __future__ import annotations

from layoutpilot.llm import exact_topk, html_text, mixing, ngram_join, packing, quality, secrets, suffix_dedup, toxicity, url_rules


def queries():
    return {
        "op1_best_two_fit_packing": packing.op1,
        "op2_ngram_jaccard_join": ngram_join.op2,
        "op3_html_block_labeller": html_text.op3,
        "op4_source_mixing": mixing.op4,
        "op5_suffix_dedup": suffix_dedup.op5,
        "op6_url_rules": url_rules.op6,
        "op7_secret_scan": secrets.op7,
        "op8_quality_rules": quality.op8,
        "op9_toxicity": toxicity.op9,
        "op10_exact_topk": exact_topk.op10,
    }


def oracle_sql():
    return {
        "op4_source_mixing": mixing.ORACLE,
        "op6_url_rules": url_rules.ORACLE,
        "op8_quality_rules": quality.ORACLE,
        "op10_exact_topk": exact_topk.ORACLE,
    }

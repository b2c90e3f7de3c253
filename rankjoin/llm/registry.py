"""The queries and SQL of this subpackage, for the driver's contract."""

from __future__ import annotations

from rankjoin.llm import chat_collapse, decontam, exact_topk, html_text, jaccard_join, mixing, pii, quality, suffix_dedup, toxicity

QUERIES = {
    "op1_suffix_dedup": suffix_dedup.query,
    "op2_toxicity": toxicity.query,
    "op3_main_text": html_text.query,
    "op4_jaccard_join": jaccard_join.query,
    "op5_decontaminate": decontam.query,
    "op6_pii": pii.query,
    "op7_quality": quality.query,
    "op8_exact_topk": exact_topk.query,
    "op9_chat_collapse": chat_collapse.query,
    "op10_mixing": mixing.query,
}

ORACLES = {
    "op4_jaccard_join": jaccard_join.ORACLE,
    "op5_decontaminate": decontam.ORACLE,
    "op8_exact_topk": exact_topk.ORACLE,
    "op9_chat_collapse": chat_collapse.ORACLE,
    "op10_mixing": mixing.ORACLE,
}

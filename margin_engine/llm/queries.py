"""Queries of the subpackage, by the names under which they are registered."""

from __future__ import annotations

from margin_engine.llm.bpe import op10_byte_bpe
from margin_engine.llm.chat import op6_quote_threads
from margin_engine.llm.fingerprint import op2_fingerprints
from margin_engine.llm.html import op3_main_text
from margin_engine.llm.linedup import op7_dedup_lines
from margin_engine.llm.mixing import op1_mix_sources
from margin_engine.llm.neardup import op4_near_duplicates
from margin_engine.llm.quality import op5_site_quality
from margin_engine.llm.rules import op9_quality_rules
from margin_engine.llm.toxicity import op8_toxicity

QUERIES = {
    "op1_mix_sources": op1_mix_sources,
    "op2_fingerprints": op2_fingerprints,
    "op3_main_text": op3_main_text,
    "op4_near_duplicates": op4_near_duplicates,
    "op5_site_quality": op5_site_quality,
    "op6_quote_threads": op6_quote_threads,
    "op7_dedup_lines": op7_dedup_lines,
    "op8_toxicity": op8_toxicity,
    "op9_quality_rules": op9_quality_rules,
    "op10_byte_bpe": op10_byte_bpe,
}

ORACLES: dict[str, str] = {}

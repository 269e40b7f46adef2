"""Registered queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from basketlab.llm import backoff_lm, bpe, chat, decontamination, jaccard_join, line_templates, quality, seed_extend, suffix_dedup, warc

QUERIES = {
    "op1_chat_rotation": chat.op1_chat_rotation,
    "op2_line_templates": line_templates.op2_line_templates,
    "op3_warc_round_trip": warc.op3_warc_round_trip,
    "op4_jaccard_join": jaccard_join.op4_jaccard_join,
    "op5_suffix_dedup": suffix_dedup.op5_suffix_dedup,
    "op6_substring_dedup": seed_extend.op6_substring_dedup,
    "op7_backoff_scores": backoff_lm.op7_backoff_scores,
    "op8_quality_rules": quality.op8_quality_rules,
    "op9_bpe_tokens": bpe.op9_bpe_tokens,
    "op10_decontamination": decontamination.op10_decontamination,
}

SQL = {
    "op1_chat_rotation": chat.SQL,
    "op2_line_templates": line_templates.SQL,
    "op3_warc_round_trip": warc.SQL,
    "op4_jaccard_join": jaccard_join.SQL,
    "op5_suffix_dedup": suffix_dedup.SQL,
    "op6_substring_dedup": seed_extend.SQL,
    "op7_backoff_scores": backoff_lm.SQL,
    "op10_decontamination": decontamination.SQL,
}

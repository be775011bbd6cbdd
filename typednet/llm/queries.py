"""The queries of this subpackage and, where SQL can express one, its DuckDB form."""

from __future__ import annotations

from . import chat_format, decontaminate, jaccard_join, language_model, line_dedup, packing, quality_classifier, quality_rules, sharding, warc

QUERIES = {
    "op1_quality_rules": quality_rules.query,
    "op2_ngram_trie": language_model.query,
    "op3_jump_sharding": sharding.query,
    "op4_warc_archives": warc.query,
    "op5_line_dedup": line_dedup.query,
    "op6_decontamination": decontaminate.query,
    "op7_chat_format": chat_format.query,
    "op8_jaccard_groups": jaccard_join.query,
    "op9_quality_classifier": quality_classifier.query,
    "op10_packing": packing.query,
}

SQL = {
    "op1_quality_rules": quality_rules.SQL,
    "op5_line_dedup": line_dedup.SQL,
    "op6_decontamination": decontaminate.SQL,
    "op7_chat_format": chat_format.SQL,
}

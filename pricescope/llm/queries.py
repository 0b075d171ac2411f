"""The subpackage's queries and their SQL, for __spark_entry__.py."""

from __future__ import annotations

from . import embedding_dedup, html_main_text, line_dedup, minhash_dedup, mixing, packing, quality_classifier, quality_rules, substring_dedup, token_files

QUERIES = {
    "op1_substring_dedup": substring_dedup.op1_substring_dedup,
    "op2_embedding_dedup": embedding_dedup.op2_embedding_dedup,
    "op3_html_main_text": html_main_text.op3_html_main_text,
    "op4_mixing": mixing.op4_mixing,
    "op5_quality_rules": quality_rules.op5_quality_rules,
    "op6_packing": packing.op6_packing,
    "op7_token_files": token_files.op7_token_files,
    "op8_minhash_dedup": minhash_dedup.op8_minhash_dedup,
    "op9_quality_classifier": quality_classifier.op9_quality_classifier,
    "op10_line_dedup": line_dedup.op10_line_dedup,
}

#: op1 to op3 and op6 to op10 have none: no SQL says the method's result on whole tables; tests/llm hold them against brute force.
ORACLES = {"op4_mixing": mixing.SQL, "op5_quality_rules": quality_rules.SQL}

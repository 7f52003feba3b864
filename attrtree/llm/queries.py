"""Queries of the corpus operators, and their SQL where SQL can say the same."""

from . import decontaminate, licence_scan, line_rules, near_dup, packing, quality_model, separator_scan, substrings, token_files, toxicity

QUERIES = {
    "op1_decontamination": decontaminate.op1_decontamination,
    "op2_token_files": token_files.op2_token_files,
    "op3_repeated_passages": substrings.op3_repeated_passages,
    "op4_near_duplicates": near_dup.op4_near_duplicates,
    "op5_licence_scan": licence_scan.op5_licence_scan,
    "op6_quality_rules": line_rules.op6_quality_rules,
    "op7_packing": packing.op7_packing,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_token_counts": separator_scan.op9_token_counts,
    "op10_quality_model": quality_model.op10_quality_model,
}
ORACLE_SQL = {"op6_quality_rules": line_rules.OP6_SQL}

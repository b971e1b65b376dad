"""The queries of this subpackage and their SQL."""

from __future__ import annotations

import corpus_pipeline

from . import byte_bpe, decontaminate, language_id, license_scan, near_dedup, quality_classifier, quality_rules, secrets_scan, suffix_dedup, token_output

QUERIES = {
    "pipeline": corpus_pipeline.run,
    "op1_suffix_dedup": suffix_dedup.op1_suffix_dedup,
    "op2_language_id": language_id.op2_language_id,
    "op3_secret_scan": secrets_scan.op3_secret_scan,
    "op4_quality_rules": quality_rules.op4_quality_rules,
    "op5_quality_classifier": quality_classifier.op5_quality_classifier,
    "op6_license_scan": license_scan.op6_license_scan,
    "op7_near_dedup": near_dedup.op7_near_dedup,
    "op8_byte_bpe": byte_bpe.op8_byte_bpe,
    "op9_decontamination": decontaminate.op9_decontamination,
    "op10_token_output": token_output.op10_token_output,
}

ORACLE_SQL = {
    "op4_quality_rules": quality_rules.OP4_SQL,
}

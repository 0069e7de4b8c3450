"""The queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from . import decontaminate, langid, licences, neardup, packing, passages, pii, quality, tokencount, urlfilter

QUERIES = {
    "op1_licence_scan": licences.op1_licence_scan,
    "op2_personal_data": pii.op2_personal_data,
    "op3_token_counts": tokencount.op3_token_counts,
    "op4_decontamination": decontaminate.op4_decontamination,
    "op5_quality_rules": quality.op5_quality_rules,
    "op6_repeated_passages": passages.op6_repeated_passages,
    "op7_packing": packing.op7_packing,
    "op8_near_duplicates": neardup.op8_near_duplicates,
    "op9_url_filter": urlfilter.op9_url_filter,
    "op10_language_id": langid.op10_language_id,
}
ORACLES = {
    "op5_quality_rules": quality.OP5_SQL,
    "op9_url_filter": urlfilter.OP9_SQL,
}

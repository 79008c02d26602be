"""Queries of this subpackage for the driver, and their SQL."""

from rolegraph.llm import decontamination, language, mixing, near_duplicates, quality, repetition, secrets, sharding, substrings, warc

QUERIES = {
    "op1_quality_classifier": quality.op1_quality_classifier,
    "op2_near_duplicates": near_duplicates.op2_near_duplicates,
    "op3_quality_rules": repetition.op3_quality_rules,
    "op4_secret_scan": secrets.op4_secret_scan,
    "op5_mixing": mixing.op5_mixing,
    "op6_sharding": sharding.op6_sharding,
    "op7_decontamination": decontamination.op7_decontamination,
    "op8_language_id": language.op8_language_id,
    "op9_warc": warc.op9_warc,
    "op10_substring_dedup": substrings.op10_substring_dedup,
}
ORACLES = {
    "op2_near_duplicates": near_duplicates.ORACLE,
    "op5_mixing": mixing.ORACLE,
    "op9_warc": warc.ORACLE,
    "op10_substring_dedup": substrings.ORACLE,
}

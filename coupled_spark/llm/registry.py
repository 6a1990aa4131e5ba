"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from coupled_spark.llm import byte_bpe, exact_dedup, jaccard, language, packing, preference, quality, substring, toxicity, warc

QUERIES = {
    "op1_preference_format": preference.op1_preference_format,
    "op2_quality_rules": quality.op2_quality_rules,
    "op3_language_id": language.op3_language_id,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_byte_bpe": byte_bpe.op5_byte_bpe,
    "op6_suffix_array_dedup": substring.op6_suffix_array_dedup,
    "op7_pack_power_of_two": packing.op7_pack_power_of_two,
    "op8_jaccard_join": jaccard.op8_jaccard_join,
    "op9_warc_chunks": warc.op9_warc_chunks,
    "op10_exact_dedup": exact_dedup.op10_exact_dedup,
}

ORACLES = {
    "op1_preference_format": preference.ORACLE,
    "op6_suffix_array_dedup": substring.ORACLE,
    "op8_jaccard_join": jaccard.ORACLE,
    "op9_warc_chunks": warc.ORACLE,
    "op10_exact_dedup": exact_dedup.ORACLE,
}

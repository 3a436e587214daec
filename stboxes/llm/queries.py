"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from . import byte_bpe, context_mixing, decontaminate, language, private_data, quality, simhash, token_files, warc, winnowing

QUERIES = {
    "op1_winnowing_fingerprints": winnowing.op1,
    "op2_warc_normaliser": warc.op2,
    "op3_context_mixing_scores": context_mixing.op3,
    "op4_hierarchical_language": language.op4,
    "op5_suffix_array_decontamination": decontaminate.op5,
    "op6_simhash_near_duplicates": simhash.op6,
    "op7_offset_preserving_pii": private_data.op7,
    "op8_zstd_token_files": token_files.op8,
    "op9_boosted_quality": quality.op9,
    "op10_duckdb_byte_bpe": byte_bpe.op10,
}
ORACLE_SQL = {
    "op2_warc_normaliser": warc.OP2_SQL,
    "op5_suffix_array_decontamination": decontaminate.OP5_SQL,
}

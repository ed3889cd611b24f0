"""The queries of this subpackage and, where SQL can express them, their SQL."""

from gapfill.llm import language, lines, mixing, neighbours, packing, pii, preferences, repeats, simhash, webp

QUERIES = {
    "op1_line_dedup": lines.op1_line_dedup,
    "op2_suffix_radix_dedup": repeats.op2_suffix_radix_dedup,
    "op3_pii_sanitisation": pii.op3_pii_sanitisation,
    "op4_simhash_ball": simhash.op4_simhash_ball,
    "op5_block_matrix_ann": neighbours.op5_block_matrix_ann,
    "op8_mix_sources": mixing.op8_mix_sources,
    "op6_preference_formatting": preferences.op6_preference_formatting,
    "op7_lossless_webp": webp.op7_lossless_webp,
    "op9_language_id": language.op9_language_id,
    "op10_best_fit_packing": packing.op10_best_fit_packing,
}

SQL = {
    "op1_line_dedup": lines.OP1_SQL,
    "op2_suffix_radix_dedup": repeats.OP2_SQL,
    "op5_block_matrix_ann": neighbours.OP5_SQL,
    "op6_preference_formatting": preferences.OP6_SQL,
    "op8_mix_sources": mixing.OP8_SQL,
}

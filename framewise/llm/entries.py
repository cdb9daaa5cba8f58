"""Queries of the training-data operators and, where SQL can express them, their oracles."""

from framewise.llm import langid, lattice, licenses, lines, mixing, packing, quality, simhash, suffixes, warc

QUERIES = {
    "op5_suffix_dedup": suffixes.op5_suffix_dedup,
    "op7_embedding_near_dedup": lattice.op7_embedding_near_dedup,
    "op1_license_scan": licenses.op1_license_scan,
    "op4_warc": warc.op4_warc,
    "op8_line_dedup": lines.op8_line_dedup,
    "op2_language_id": langid.op2_language_id,
    "op9_simhash_near_dedup": simhash.op9_simhash_near_dedup,
    "op3_quality_rules": quality.op3_quality_rules,
    "op6_mixing": mixing.op6_mixing,
    "op10_best_fit_packing": packing.op10_best_fit_packing,
}

ORACLES = {
    "op1_license_scan": licenses.ORACLE,
    "op4_warc": warc.ORACLE,
    "op8_line_dedup": lines.ORACLE,
    "op3_quality_rules": quality.ORACLE,
    "op6_mixing": mixing.ORACLE,
}

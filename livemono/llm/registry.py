"""Queries of this subpackage and their SQL, as __spark_entry__ registers them."""

from __future__ import annotations

from livemono.llm import bpe, chat, linededup, media, neardup, packing, quality, rans, substrings, toxicity

QUERIES = {
    "op1_lsh_forest": neardup.op1_lsh_forest,
    "op2_super_kmers": substrings.op2_super_kmers,
    "op3_archive_media": media.op3_archive_media,
    "op4_repetition_coverage": quality.op4_repetition_coverage,
    "op5_schema_fingerprint": chat.op5_schema_fingerprint,
    "op6_rans_token_files": rans.op6_rans_token_files,
    "op7_nb_char_ngrams": toxicity.op7_nb_char_ngrams,
    "op8_backtracking_bpe": bpe.op8_backtracking_bpe,
    "op9_pattern_packing": packing.op9_pattern_packing,
    "op10_site_relative_lines": linededup.op10_site_relative_lines,
}
SQL = {"op5_schema_fingerprint": chat.SQL, "op10_site_relative_lines": linededup.SQL}

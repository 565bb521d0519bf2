"""Registered queries of the training-data operators, and the SQL twins of those that SQL can express."""

from __future__ import annotations

from treestore.llm import bpe, langid, licenses, line_dedup, media, mixing, near_dup, quality_knn, quality_rules, unigram_count

QUERIES = {
    "op1_quality_knn": quality_knn.query,
    "op2_license_scan": licenses.query,
    "op3_unigram_count": unigram_count.query,
    "op4_avi_mjpeg": media.query,
    "op5_source_mixing": mixing.query,
    "op6_line_dedup": line_dedup.query,
    "op7_language_cnn": langid.query,
    "op8_simhash_ball": near_dup.query,
    "op9_bpe_replay": bpe.query,
    "op10_host_rules": quality_rules.query,
}

ORACLES = {
    "op6_line_dedup": line_dedup.ORACLE,
    "op10_host_rules": quality_rules.ORACLE,
}

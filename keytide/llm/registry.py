"""The corpus queries that __spark_entry__ adds, and their SQL where SQL can express them."""

from __future__ import annotations

from . import licenses, lines, mixing, neardup, pieces, privacy, quality, secrets, tokens, topk

QUERIES = {
    "op1_mix_sources": mixing.query,
    "op2_line_dedup": lines.query,
    "op3_sentencepiece": pieces.query,
    "op4_exact_top_k": topk.query,
    "op5_quality_rules": quality.query,
    "op6_token_counts": tokens.query,
    "op7_near_duplicates": neardup.query,
    "op8_secret_scan": secrets.query,
    "op9_license_scan": licenses.query,
    "op10_pseudonyms": privacy.query,
    "best_path_pieces": pieces.best_paths,
}
ORACLES = {
    "op1_mix_sources": mixing.SQL,
    "op4_exact_top_k": topk.SQL,
}

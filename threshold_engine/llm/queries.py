"""The queries of this subpackage, and DuckDB SQL where SQL can express them in full."""

from __future__ import annotations

from . import bpe, chat_format, html_blocks, line_dedup, line_quality, ordinal_toxicity, secret_scan, simhash, sparse_suffix, template_decontamination

QUERIES = {
    "op1_simhash_pigeonring": simhash.query,
    "op2_line_frequency_quality": line_quality.query,
    "op3_ordinal_toxicity": ordinal_toxicity.query,
    "op4_template_decontamination": template_decontamination.query,
    "op5_line_dedup": line_dedup.query,
    "op5_line_dedup_every_line": line_dedup.every_line,
    "op6_recurrent_block_labeller": html_blocks.query,
    "op7_sparse_suffix_dedup": sparse_suffix.query,
    "op8_bpe_round_trip": bpe.query,
    "op9_chat_schema_format": chat_format.query,
    "op10_novelty_secret_scan": secret_scan.query,
}

ORACLES = {"op5_line_dedup": line_dedup.ORACLE, "op5_line_dedup_every_line": line_dedup.ORACLE_EVERY_LINE, "op9_chat_schema_format": chat_format.ORACLE}

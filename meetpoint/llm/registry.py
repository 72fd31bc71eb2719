"""Queries of this subpackage by name, and their SQL where SQL can express them."""

from __future__ import annotations

from . import ann, bpe, exact, lines, packing, passages, quality, secrets, simhash, toxicity

QUERIES = {
    "op1_line_dedup": lines.op1_line_dedup,
    "op2_simhash_near_dedup": simhash.op2_simhash_near_dedup,
    "op3_ann": ann.op3_ann,
    "op4_byte_bpe": bpe.op4_byte_bpe,
    "op5_exact_dedup": exact.op5_exact_dedup,
    "op6_secret_scan": secrets.op6_secret_scan,
    "op7_quality": quality.op7_quality,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_passage_dedup": passages.op9_passage_dedup,
    "op10_packing": packing.op10_packing,
}

ORACLES = {
    "op1_line_dedup": lines.OP1_SQL,
    "op5_exact_dedup": exact.OP5_SQL,
}

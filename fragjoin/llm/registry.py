"""The queries of the corpus operators and their SQL."""

from __future__ import annotations

from fragjoin.llm import ann, bpe, exactdedup, linededup, mixing, neardup, pii, sharding, tokencount, toxicity

QUERIES = {
    "op1_mixing": mixing.op1_mixing,
    "op2_sharding": sharding.op2_sharding,
    "op3_near_dedup": neardup.op3_near_dedup,
    "op4_line_dedup": linededup.op4_line_dedup,
    "op5_exact_dedup": exactdedup.op5_exact_dedup,
    "op6_bpe": bpe.op6_bpe,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_ann": ann.op8_ann,
    "op9_pii": pii.op9_pii,
    "op10_token_counts": tokencount.op10_token_counts,
}

SQL = {
    "op1_mixing": mixing.OP1_SQL,
    "op4_line_dedup": linededup.OP4_SQL,
    "op5_exact_dedup": exactdedup.OP5_SQL,
}

"""Queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from . import decontaminate, embeddings, linechunks, packing, quality, sharding, simhash, tokens, toxicity, warc

QUERIES = {
    "op1_quality": quality.op1_quality,
    "op10_decontamination": decontaminate.op10_decontamination,
    "op2_sharding": sharding.op2_sharding,
    "op3_line_dedup": linechunks.op3_line_dedup,
    "op4_packing": packing.op4_packing,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_warc": warc.op6_warc,
    "op7_embedding_dedup": embeddings.op7_embedding_dedup,
    "op8_simhash": simhash.op8_simhash,
    "op9_token_counts": tokens.op9_token_counts,
}
ORACLES: dict[str, str] = {"op6_warc": warc.ORACLE, "op7_embedding_dedup": embeddings.ORACLE}

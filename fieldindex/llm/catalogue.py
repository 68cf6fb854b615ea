"""Queries of the operators over the given tables, with DuckDB oracles where SQL can express them."""

from __future__ import annotations

import corpus_pipeline

from . import conversations, exact_topk, nn_descent, packing, quality, simhash, speculative_bpe, token_files, toxicity, warc

QUERIES = {
    "op1_exact_topk": exact_topk.op1_exact_topk,
    "op2_nn_descent": nn_descent.op2_nn_descent,
    "op3_warc": warc.op3_warc,
    "op4_simhash": simhash.op4_simhash,
    "op5_token_files": token_files.op5_token_files,
    "op6_quality": quality.op6_quality,
    "op7_packing": packing.op7_packing,
    "op8_speculative_bpe": speculative_bpe.op8_speculative_bpe,
    "op9_toxicity": toxicity.op9_toxicity,
    "op10_conversations": conversations.op10_conversations,
    "pipeline": corpus_pipeline.run,
}
ORACLES = {"op1_exact_topk": exact_topk.ORACLE, "op3_warc": warc.ORACLE, "op10_conversations": conversations.ORACLE}

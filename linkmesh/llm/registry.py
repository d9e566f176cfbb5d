"""Queries of the training-text operators and their DuckDB twins."""

from __future__ import annotations

import corpus_pipeline
from linkmesh.llm import decontaminate, embeddings, lines, minhash, mixing, ngram, passages, pii, secrets, toxicity

QUERIES = {
    "op1_minhash": minhash.op1_minhash,
    "op2_mixing": mixing.op2_mixing,
    "op3_decontamination": decontaminate.op3_decontamination,
    "op4_ngram": ngram.op4_ngram,
    "op5_embeddings": embeddings.op5_embeddings,
    "op6_passages": passages.op6_passages,
    "op7_pii": pii.op7_pii,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_secrets": secrets.op9_secrets,
    "op10_lines": lines.op10_lines,
    "pipeline": corpus_pipeline.run,
}
ORACLES = {
    "op2_mixing": mixing.OP2_SQL,
    "op10_lines": lines.OP10_SQL,
}

"""The queries of the training-data operators, and the SQL that gives the same rows where there is one."""

from __future__ import annotations

from paircorr.llm import bpe, ctw, decontam, html_extract, lang_id, line_dedup, near_dup, secrets, toxicity, vector_dup

QUERIES = {
    "op1_toxicity": toxicity.query,
    "op2_line_dedup": line_dedup.query,
    "op3_html_extraction": html_extract.query,
    "op4_minhash_near_dedup": near_dup.query,
    "op5_context_tree": ctw.query,
    "op6_language_id": lang_id.query,
    "op7_embedding_near_dedup": vector_dup.query,
    "op8_decontamination": decontam.query,
    "op9_byte_bpe": bpe.query,
    "op10_secrets": secrets.query,
}

ORACLES = {
    "op2_line_dedup": line_dedup.ORACLE,
    "op7_embedding_near_dedup": vector_dup.ORACLE,
}

"""Queries of the operators of this subpackage, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import decontaminate, embeddings, html_text, minhash, packing, quality, secrets, substrings, token_counts, toxicity

QUERIES = {
    "op1_wu_manber_decontamination": decontaminate.query,
    "op2_sorted_projections": embeddings.query,
    "op3_whole_token_counts": token_counts.query,
    "op4_lstm_main_text": html_text.query,
    "op5_bucket_pointer_substrings": substrings.query,
    "op6_cost_balanced_packing": packing.query,
    "op7_nnpu_toxicity": toxicity.query,
    "op8_circulant_minhash": minhash.query,
    "op9_char_cnn_secrets": secrets.query,
    "op10_nbsvm_quality": quality.query,
}

ORACLES = {
    "op1_wu_manber_decontamination": decontaminate.ORACLE,
    "op2_sorted_projections": embeddings.ORACLE,
    "op8_circulant_minhash": minhash.ORACLE,
}

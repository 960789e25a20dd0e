"""Queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from nnscope.llm import bpe_codec, embedding_dedup, fingerprints, language_id, minhash_dedup, mixing, pii, secret_scan, token_counts, toxicity


def queries():
    return {
        "op1_mix_sources": mixing.op1_mix_sources,
        "op2_secret_scan": secret_scan.op2_secret_scan,
        "op3_toxicity": toxicity.op3_toxicity,
        "op4_personal_data": pii.op4_personal_data,
        "op5_language_id": language_id.op5_language_id,
        "op6_embedding_near_duplicates": embedding_dedup.op6_embedding_near_duplicates,
        "op7_near_duplicates": minhash_dedup.op7_near_duplicates,
        "op8_fingerprints": fingerprints.op8_fingerprints,
        "op9_bpe_codec": bpe_codec.op9_bpe_codec,
        "op10_token_counts": token_counts.op10_token_counts,
    }


def oracle_sql():
    return {"op1_mix_sources": mixing.OP1_SQL, "op6_embedding_near_duplicates": embedding_dedup.OP6_SQL, "op7_near_duplicates": minhash_dedup.OP7_SQL}

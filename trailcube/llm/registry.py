"""Queries of the corpus operators and their SQL twins."""

from __future__ import annotations

from trailcube.llm import additive_ann, bpe, embedding_dedup, line_dedup, ngram_join, packing, pii, quality, sharding, toxicity


def queries() -> dict:
    return {
        "op1_embedding_dedup": embedding_dedup.op1_embedding_dedup,
        "op2_ngram_join": ngram_join.op2_ngram_join,
        "op3_pii_surrogates": pii.op3_pii_surrogates,
        "op4_sharding": sharding.op4_sharding,
        "op5_toxicity": toxicity.op5_toxicity,
        "op6_line_dedup": line_dedup.op6_line_dedup,
        "op7_additive_ann": additive_ann.op7_additive_ann,
        "op8_quality": quality.op8_quality,
        "op9_bpe_automaton": bpe.op9_bpe_automaton,
        "op10_best_fit_packing": packing.op10_best_fit_packing,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_embedding_dedup": embedding_dedup.OP1_SQL, "op2_ngram_join": ngram_join.OP2_SQL, "op6_line_dedup": line_dedup.OP6_SQL}

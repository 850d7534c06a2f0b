"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from leakscope.llm import decontaminate, htmltext, langmodel, licenses, mixing, near, pii, quality, revisits, sharding

QUERIES = {
    "op1_hashed_maxent_lm": langmodel.op1_hashed_maxent_lm,
    "op2_line_block_extraction": htmltext.op2_line_block_extraction,
    "op3_partition_pigeonhole_join": near.op3_partition_pigeonhole_join,
    "op4_latent_semantic_decontamination": decontaminate.op4_latent_semantic_decontamination,
    "op5_hash_tree_sharding": sharding.op5_hash_tree_sharding,
    "op6_multinomial_block_mixing": mixing.op6_multinomial_block_mixing,
    "op7_dictionary_license_scan": licenses.op7_dictionary_license_scan,
    "op8_crf_personal_data": pii.op8_crf_personal_data,
    "op9_ngram_perplexity_rules": quality.op9_ngram_perplexity_rules,
    "op10_not_modified_revisits": revisits.op10_not_modified_revisits,
}
ORACLE = {"op5_hash_tree_sharding": sharding.OP5_SQL, "op10_not_modified_revisits": revisits.OP10_SQL}

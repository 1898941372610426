"""The queries of this subpackage."""

from modelsweep.llm import decontamination, exact_dedup, kneser_ney, language_id, near_dup, packing, secret_grammar, suffix_dedup, token_store, warc

QUERIES = {
    "op1_token_store": token_store.op1_token_store,
    "op2_language_id": language_id.op2_language_id,
    "op3_suffix_dedup": suffix_dedup.op3_suffix_dedup,
    "op4_harmonic_packing": packing.op4_harmonic_packing,
    "op5_secret_scan": secret_grammar.op5_secret_scan,
    "op6_decontamination": decontamination.op6_decontamination,
    "op7_lm_scores": kneser_ney.op7_lm_scores,
    "op8_exact_dedup": exact_dedup.op8_exact_dedup,
    "op9_merkle_audit": warc.op9_merkle_audit,
    "op10_near_dup": near_dup.op10_near_dup,
}
ORACLES = {"op8_exact_dedup": exact_dedup.ORACLE, "op9_merkle_audit": warc.ORACLE}

"""The queries of this subpackage and, where SQL can say the same, their SQL."""

from __future__ import annotations

from loopframe.llm import hamming_index, language, licences, mixing, packing, quality, secrets, simhash, toxicity, winnowing

QUERIES = {
    "op6_multi_index_hashing": hamming_index.op6_multi_index_hashing,
    "op8_bayesian_language": language.op8_bayesian_language,
    "op4_secret_findings": secrets.op4_secret_findings,
    "op9_ordinal_toxicity": toxicity.op9_ordinal_toxicity,
    "op2_naive_bayes_support_vectors": quality.op2_naive_bayes_support_vectors,
    "op1_licence_sentences": licences.op1_licence_sentences,
    "op5_winnowing_fingerprints": winnowing.op5_winnowing_fingerprints,
    "op3_pattern_packing": packing.op3_pattern_packing,
    "op7_pareto_mixing": mixing.op7_pareto_mixing,
    "op10_simhash_near_duplicates": simhash.op10_simhash_near_duplicates,
}
ORACLES: dict[str, str] = {
    "op1_licence_sentences": licences.ORACLE_SQL,
    "op7_pareto_mixing": mixing.ORACLE_SQL,
}

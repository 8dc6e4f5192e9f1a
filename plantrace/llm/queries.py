"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from plantrace.llm import bpe, decontaminate, gru, quality, quotes, sharding, simhash, substrings, surrogates, toxicity

QUERIES = {
    "op1_prefix_windows": decontaminate.op1,
    "op2_classifier_chain": toxicity.op2,
    "op3_isolation_forest": quality.op3,
    "op4_gru_scores": gru.op4,
    "op5_covering_simhash": simhash.op5,
    "op6_debruijn_spans": substrings.op6,
    "op7_jump_shards": sharding.op7,
    "op10_surrogates": surrogates.op10,
    "op8_quotation_links": quotes.op8,
    "op9_merge_automaton": bpe.op9,
}
ORACLES: dict[str, str] = {"op1_prefix_windows": decontaminate.OP1_SQL, "op6_debruijn_spans": substrings.OP6_SQL}

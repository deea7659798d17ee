"""The queries of the text operators and the SQL of those that SQL can express."""

from __future__ import annotations

from contmatch.llm import ledger, linededup, maxent, mixing, phrases, pieces, private, quality, simhash, tokenfiles

QUERIES = {
    "op1_private_spans": private.op1_private_spans,
    "op2_rule_ledger": ledger.op2_rule_ledger,
    "op3_piece_backtracking": pieces.op3_piece_backtracking,
    "op4_maxent_scores": maxent.op4_maxent_scores,
    "op5_phrase_fingerprints": phrases.op5_phrase_fingerprints,
    "op6_curriculum_mix": mixing.op6_curriculum_mix,
    "op7_token_files": tokenfiles.op7_token_files,
    "op8_simhash_trie": simhash.op8_simhash_trie,
    "op9_line_dedup": linededup.op9_line_dedup,
    "op10_quality_ftrl": quality.op10_quality_ftrl,
    # Further queries of the operators.
    "ledger_ablation": ledger.ledger_ablation,
    "line_store_reversal": linededup.line_store_reversal,
}

ORACLES = {"op2_rule_ledger": ledger.ORACLE, "op6_curriculum_mix": mixing.ORACLE, "op9_line_dedup": linededup.ORACLE, "ledger_ablation": ledger.ABLATION_ORACLE, "line_store_reversal": linededup.REVERSAL_ORACLE}

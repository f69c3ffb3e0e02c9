"""The registered query of each operator of this subpackage, and DuckDB SQL where SQL can express it."""

from graphsieve.llm import chat_format, jaccard_join, language_id, line_dedup, lm_score, media, packing, quality, sentencepiece_dropout, token_counts

QUERIES = {
    "op1_sentencepiece_dropout": sentencepiece_dropout.op1_sentencepiece_dropout,
    "op2_token_counts": token_counts.op2_token_counts,
    "op3_quality_rules": quality.op3_quality_rules,
    "op4_lm_scoring": lm_score.op4_lm_scoring,
    "op5_media_sniffing": media.op5_media_sniffing,
    "op6_jaccard_join": jaccard_join.op6_jaccard_join,
    "op7_best_fit_packing": packing.op7_best_fit_packing,
    "op8_chat_formatting": chat_format.op8_chat_formatting,
    "op9_line_dedup": line_dedup.op9_line_dedup,
    "op10_language_id": language_id.op10_language_id,
}
ORACLES = {
    "op3_quality_rules": quality.SQL,
    "op6_jaccard_join": jaccard_join.SQL,
    "op9_line_dedup": line_dedup.SQL,
}

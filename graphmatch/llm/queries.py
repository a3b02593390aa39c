"""Queries of the text operators and their SQL."""

from graphmatch.llm import chain, chat, decontam, langid, neardup, packing, pii, toxicity, vafile, winnow

QUERIES = {
    "op1_fuzzy_passages": chain.op1_fuzzy_passages,
    "op2_exact_topk": vafile.op2_exact_topk,
    "op3_line_dedup": winnow.op3_line_dedup,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_decontamination": decontam.op5_decontamination,
    "op6_near_duplicates": neardup.op6_near_duplicates,
    "op7_packing": packing.op7_packing,
    "op8_pii": pii.op8_pii,
    "op9_chat_format": chat.op9_chat_format,
    "op10_language_spans": langid.op10_language_spans,
}
ORACLES = {"op2_exact_topk": vafile.OP2_SQL, "op3_line_dedup": winnow.OP3_SQL, "op9_chat_format": chat.OP9_SQL}

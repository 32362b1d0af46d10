"""Queries and SQL of this subpackage."""

from rowbridge.llm import bpe, chat, mixing, ordinal, partenum, quality, suffixtree, topk, toxicity, warc

QUERIES = {
    "op1_warc": warc.op1_warc,
    "op2_mixing": mixing.op2_mixing,
    "op3_chat": chat.op3_chat,
    "op4_ngram_jaccard": partenum.op4_ngram_jaccard,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_quality_rules": quality.op6_quality_rules,
    "op7_bpe": bpe.op7_bpe,
    "op8_suffix_tree": suffixtree.op8_suffix_tree,
    "op9_ordinal": ordinal.op9_ordinal,
    "op10_topk": topk.op10_topk,
}
SQL = {"op1_warc": warc.OP1_SQL, "op2_mixing": mixing.OP2_SQL, "op3_chat": chat.OP3_SQL, "op4_ngram_jaccard": partenum.OP4_SQL, "op10_topk": topk.OP10_SQL}

"""The operators' queries by name, their SQL where there is one, and the pipeline's."""

from __future__ import annotations

from . import chat, exact_dedup, jaccard, mixing, packing, quality, secrets, sharding, toxicity, warc

QUERIES = {
    "op1_mixing": mixing.op1_mixing,
    "op2_exact_dedup": exact_dedup.op2_exact_dedup,
    "op3_sharding": sharding.op3_sharding,
    "op4_packing": packing.op4_packing,
    "op5_ngram_jaccard": jaccard.op5_ngram_jaccard,
    "op6_secret_scans": secrets.op6_secret_scans,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_quality_rules": quality.op8_quality_rules,
    "op9_chat_formatting": chat.op9_chat_formatting,
    "op10_warc": warc.op10_warc,
}

ORACLE_SQL = {
    "op1_mixing": mixing.OP1_SQL,
    "op2_exact_dedup": exact_dedup.OP2_SQL,
    "op5_ngram_jaccard": jaccard.OP5_SQL,
    "op9_chat_formatting": chat.OP9_SQL,
    "op10_warc": warc.OP10_SQL,
}

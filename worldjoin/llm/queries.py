"""Queries op1 to op10 and the SQL of those that SQL can express."""

from __future__ import annotations

from worldjoin.llm.chat import CHAT_SQL, op9_chat_formatting
from worldjoin.llm.decontaminate import op4_decontamination
from worldjoin.llm.jaccard import op6_ngram_jaccard
from worldjoin.llm.pieces import op2_sentencepiece
from worldjoin.llm.quality import QUALITY_SQL, op10_quality_rules
from worldjoin.llm.sharding import op1_sharding
from worldjoin.llm.suffix import op8_suffix_dedup
from worldjoin.llm.tokens import op5_token_counts
from worldjoin.llm.toxicity import op3_toxicity
from worldjoin.llm.windows import op7_substring_dedup

QUERIES = {
    "op1_sharding": op1_sharding,
    "op2_sentencepiece": op2_sentencepiece,
    "op3_toxicity": op3_toxicity,
    "op4_decontamination": op4_decontamination,
    "op5_token_counts": op5_token_counts,
    "op6_ngram_jaccard": op6_ngram_jaccard,
    "op7_substring_dedup": op7_substring_dedup,
    "op8_suffix_dedup": op8_suffix_dedup,
    "op9_chat_formatting": op9_chat_formatting,
    "op10_quality_rules": op10_quality_rules,
}
#: Sharding shuffles arrays, the others score, merge or hash bytes: no SQL for them; they are tested against brute force.
ORACLES = {"op9_chat_formatting": CHAT_SQL, "op10_quality_rules": QUALITY_SQL}

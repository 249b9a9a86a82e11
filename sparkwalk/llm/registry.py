"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from sparkwalk.llm.decontamination import OP1_SQL, op1_decontamination
from sparkwalk.llm.exact_dedup import OP7_SQL, op7_exact_dedup
from sparkwalk.llm.jaccard_join import op9_jaccard_join
from sparkwalk.llm.language_id import op5_language_id
from sparkwalk.llm.lm_scoring import op4_lm_scoring
from sparkwalk.llm.mixing import OP3_SQL, op3_mixing
from sparkwalk.llm.resharding import op6_resharding
from sparkwalk.llm.token_counts import op8_token_counts
from sparkwalk.llm.toxicity import op2_toxicity
from sparkwalk.llm.warc import OP10_SQL, op10_warc

QUERIES = {
    "op1_decontamination": op1_decontamination,
    "op2_toxicity": op2_toxicity,
    "op3_mixing": op3_mixing,
    "op4_lm_scoring": op4_lm_scoring,
    "op5_language_id": op5_language_id,
    "op6_resharding": op6_resharding,
    "op7_exact_dedup": op7_exact_dedup,
    "op8_token_counts": op8_token_counts,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_warc": op10_warc,
}

ORACLES = {"op1_decontamination": OP1_SQL, "op3_mixing": OP3_SQL, "op7_exact_dedup": OP7_SQL, "op10_warc": OP10_SQL}

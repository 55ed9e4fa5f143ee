"""The queries of this subpackage and the SQL that checks them."""

from __future__ import annotations

from namefold.llm import neardup, warc
from namefold.llm.decontaminate import op7_decontamination
from namefold.llm.ivfpq import op8_neighbours
from namefold.llm.langid import op3_language
from namefold.llm.linealign import op10_line_dedup
from namefold.llm.lmscore import op4_lm_scores
from namefold.llm.mixing import op5_mixing
from namefold.llm.repeats import op6_repeats
from namefold.llm.wordpiece import op2_token_counts

QUERIES = {
    "op1_near_duplicates": neardup.op1_near_duplicates,
    "op2_token_counts": op2_token_counts,
    "op3_language": op3_language,
    "op4_lm_scores": op4_lm_scores,
    "op5_mixing": op5_mixing,
    "op6_repeats": op6_repeats,
    "op7_decontamination": op7_decontamination,
    "op8_neighbours": op8_neighbours,
    "op9_warc": warc.op9_warc,
    "op10_line_dedup": op10_line_dedup,
}

ORACLES: dict[str, str] = {
    "op1_near_duplicates": neardup.ORACLE,
    "op9_warc": warc.ORACLE,
}

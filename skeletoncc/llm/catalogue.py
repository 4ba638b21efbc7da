"""Registered queries of the training-data operators and their DuckDB equivalents."""

from __future__ import annotations

from skeletoncc.llm.bpe import op7_bpe
from skeletoncc.llm.knn import OP3_SQL, op3_topk
from skeletoncc.llm.line_crf import op9_line_crf
from skeletoncc.llm.line_dedup import op10_line_dedup
from skeletoncc.llm.masked_lm import op5_masked_lm
from skeletoncc.llm.mixing import op8_mixing
from skeletoncc.llm.quality_rules import OP4_SQL, op4_quality_rules
from skeletoncc.llm.secret_scan import op6_secrets
from skeletoncc.llm.simhash import op1_simhash
from skeletoncc.llm.substrings import OP2_SQL, op2_substrings

QUERIES = {
    "op1_simhash": op1_simhash,
    "op2_substrings": op2_substrings,
    "op3_topk": op3_topk,
    "op4_quality_rules": op4_quality_rules,
    "op5_masked_lm": op5_masked_lm,
    "op6_secrets": op6_secrets,
    "op7_bpe": op7_bpe,
    "op8_mixing": op8_mixing,
    "op9_line_crf": op9_line_crf,
    "op10_line_dedup": op10_line_dedup,
}
ORACLES: dict[str, str] = {
    "op2_substrings": OP2_SQL,
    "op3_topk": OP3_SQL,
    "op4_quality_rules": OP4_SQL,
}

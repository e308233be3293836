"""Queries and oracle SQL of this subpackage, by registered name."""

from __future__ import annotations

import corpus_pipeline
from gausplit.llm.chat import OP8_SQL, op8_chat_format
from gausplit.llm.ctw import op2_ctw
from gausplit.llm.decontam import op6_decontam
from gausplit.llm.jaccard_join import op4_jaccard_join
from gausplit.llm.line_dedup import OP1_SQL, op1_line_dedup
from gausplit.llm.packing import op3_packing
from gausplit.llm.pii import op10_pii
from gausplit.llm.quality_fm import op7_quality_fm
from gausplit.llm.quality_rules import op9_quality_rules
from gausplit.llm.suffix_dedup import op5_suffix_dedup

QUERIES = {
    "op1_line_dedup": op1_line_dedup,
    "op2_ctw": op2_ctw,
    "op3_packing": op3_packing,
    "op4_jaccard_join": op4_jaccard_join,
    "op5_suffix_dedup": op5_suffix_dedup,
    "op6_decontam": op6_decontam,
    "op7_quality_fm": op7_quality_fm,
    "op8_chat_format": op8_chat_format,
    "op9_quality_rules": op9_quality_rules,
    "op10_pii": op10_pii,
    "pipeline": corpus_pipeline.run,
}
ORACLES = {"op1_line_dedup": OP1_SQL, "op8_chat_format": OP8_SQL}
if corpus_pipeline.ORACLE_SQL:
    ORACLES["pipeline"] = corpus_pipeline.ORACLE_SQL

"""Queries of this subpackage and, where SQL can say the same, their SQL."""

from __future__ import annotations

from sharebatch.llm.exact_dedup import OP1_SQL, op1_exact_dedup
from sharebatch.llm.language import op8_language_id
from sharebatch.llm.line_dedup import OP4_SQL, op4_line_dedup
from sharebatch.llm.mixing import op5_mixing
from sharebatch.llm.ngram_join import OP9_SQL, op9_ngram_join
from sharebatch.llm.packing import op7_packing
from sharebatch.llm.pii import op6_pii
from sharebatch.llm.quality import OP2_SQL, op2_quality_rules
from sharebatch.llm.secrets import op3_secret_scans
from sharebatch.llm.sharding import op10_sharding

QUERIES = {
    "op1_exact_dedup": op1_exact_dedup,
    "op2_quality_rules": op2_quality_rules,
    "op3_secret_scans": op3_secret_scans,
    "op4_line_dedup": op4_line_dedup,
    "op5_mixing": op5_mixing,
    "op6_pii": op6_pii,
    "op7_packing": op7_packing,
    "op8_language_id": op8_language_id,
    "op9_ngram_join": op9_ngram_join,
    "op10_sharding": op10_sharding,
}

ORACLE_SQL = {
    "op1_exact_dedup": OP1_SQL,
    "op2_quality_rules": OP2_SQL,
    "op4_line_dedup": OP4_SQL,
    "op9_ngram_join": OP9_SQL,
}

"""The queries of this subpackage and, where SQL can say the same, their SQL."""

from __future__ import annotations

from quarry.llm import op02_license
from quarry.llm.op01_decontaminate import op1_benchmark_leaks
from quarry.llm.op02_license import op2_license_scan
from quarry.llm.op03_bpe import op3_bpe_codec
from quarry.llm.op04_chat import op4_chat_format
from quarry.llm.op05_pii import op5_pii_spans
from quarry.llm.op06_counts import op6_token_counts
from quarry.llm.op07_quality import op7_quality_scores
from quarry.llm.op08_tokens import op8_token_store
from quarry.llm.op09_media import op9_media_alignment
from quarry.llm.op10_setjoin import op10_near_duplicates

QUERIES = {
    "op1_benchmark_leaks": op1_benchmark_leaks,
    "op2_license_scan": op2_license_scan,
    "op3_bpe_codec": op3_bpe_codec,
    "op4_chat_format": op4_chat_format,
    "op5_pii_spans": op5_pii_spans,
    "op6_token_counts": op6_token_counts,
    "op7_quality_scores": op7_quality_scores,
    "op8_token_store": op8_token_store,
    "op9_media_alignment": op9_media_alignment,
    "op10_near_duplicates": op10_near_duplicates,
}

ORACLES: dict[str, str] = {"op2_license_scan": op02_license.oracle()}

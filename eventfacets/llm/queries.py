"""The queries of the text operators and, where SQL can express them, their oracles."""

from __future__ import annotations

from eventfacets.llm.decontam import op7_benchmark_leaks
from eventfacets.llm.html_main import op5_html_main_text
from eventfacets.llm.knn_quality import op9_quality_knn
from eventfacets.llm.mixing import OP2_SQL, op2_mix_sources
from eventfacets.llm.quality import OP1_SQL, op1_quality_rules
from eventfacets.llm.simhash import op6_simhash_near_dedup
from eventfacets.llm.substring import OP3_SQL, op3_substring_dedup
from eventfacets.llm.tokencount import op4_token_counts
from eventfacets.llm.tokenids import op10_token_ids
from eventfacets.llm.toxicity import op8_toxicity

QUERIES = {
    "op1_quality_rules": op1_quality_rules,
    "op2_mix_sources": op2_mix_sources,
    "op3_substring_dedup": op3_substring_dedup,
    "op4_token_counts": op4_token_counts,
    "op5_html_main_text": op5_html_main_text,
    "op6_simhash_near_dedup": op6_simhash_near_dedup,
    "op7_benchmark_leaks": op7_benchmark_leaks,
    "op8_toxicity": op8_toxicity,
    "op9_quality_knn": op9_quality_knn,
    "op10_token_ids": op10_token_ids,
}
ORACLES = {"op1_quality_rules": OP1_SQL, "op2_mix_sources": OP2_SQL, "op3_substring_dedup": OP3_SQL}
